"""Jobs that arrive over time: collected for an interval, planned as a batch, run; and shared continuous jobs.

Every streaming form has a static twin (same expressions on a fixed table), which is what oracles compare with.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from sharebatch.operators.sharing import dispatch_single, tag_tuples
from sharebatch.plans.jobs import JobSpec


def timed(df: DataFrame, ts: str = "ts") -> DataFrame:
    """Streaming operators want a timestamp with zone."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def tumbling(arrivals: DataFrame, interval: str, ts: str = "ts") -> DataFrame:
    return timed(arrivals, ts).groupBy(F.window(ts, interval)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("window_start"), "n")


def sliding(arrivals: DataFrame, interval: str, slide: str, ts: str = "ts") -> DataFrame:
    return timed(arrivals, ts).groupBy(F.window(ts, interval, slide)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("window_start"), "n")


def sessions(arrivals: DataFrame, gap: str, key: str, ts: str = "ts") -> DataFrame:
    """Bursts: a batch closes when nothing has come for ``gap``."""
    grouped = timed(arrivals, ts).groupBy(F.session_window(ts, gap), key).agg(F.count("*").alias("n"))
    return grouped.select(F.col("session_window.start").alias("window_start"), key, "n")


def collect_batches(arrivals: DataFrame, interval: str, templates: str = "event_type", ts: str = "ts") -> DataFrame:
    """(window_start, jobs, merged): requests of an interval, and distinct templates, that is jobs after merging equal ones.

    Exact either way: streams cannot count distinct values but keep the set of an interval's templates as state.
    """
    merged = F.size(F.collect_set(templates)).cast("bigint") if arrivals.isStreaming else F.count_distinct(templates)
    grouped = timed(arrivals, ts).groupBy(F.window(ts, interval)).agg(F.count("*").alias("jobs"), merged.alias("merged"))
    return grouped.select(F.col("window.start").alias("window_start"), "jobs", "merged")


def late_to_next(arrivals: DataFrame, interval_s: int, seen: str = "seen_ts", ts: str = "ts") -> DataFrame:
    """A request that is seen after its interval has closed joins the interval in which it is seen."""
    start = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / interval_s) * interval_s
    return arrivals.withColumn("batch", F.greatest(start(ts), start(seen)))


def with_watermark(arrivals: DataFrame, delay: str, ts: str = "ts") -> DataFrame:
    return timed(arrivals, ts).withWatermark(ts, delay)


def distinct_jobs(arrivals: DataFrame, keys: list[str], ts: str = "ts") -> DataFrame:
    """Resubmitted jobs count once; on a stream within the watermark."""
    return arrivals.dropDuplicatesWithinWatermark(keys) if arrivals.isStreaming else arrivals.dropDuplicates(keys)


def stateful_batcher(arrivals: DataFrame, key: str, size: int, timeout_ms: int) -> DataFrame:
    """(key, batch, jobs): a batch closes when it is full or when its time is over."""

    def run(group: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        number, held = state.get if state.exists else (0, 0)
        out = []
        if state.hasTimedOut:
            if held:
                out.append((group[0], number, held))
            number, held = number + 1, 0
        else:
            for frame in frames:
                held += len(frame)
            while held >= size:
                out.append((group[0], number, size))
                number, held = number + 1, held - size
            state.setTimeoutDuration(timeout_ms)
        state.update((number, held))
        yield pd.DataFrame(out, columns=[key, "batch", "jobs"])

    return arrivals.groupBy(key).applyInPandasWithState(
        run, f"{key} string, batch long, jobs long", "number long, held long", "append", GroupStateTimeout.ProcessingTimeTimeout
    )


def shared_continuous(events: DataFrame, jobs: list[JobSpec], interval: str, ts: str = "ts") -> DataFrame:
    """(window_start, job_id, key, agg): one source, one state store, many tagged jobs; counts and sums."""
    at = timed(events, ts)
    tagged = tag_tuples(at.withColumn("_w", F.window(ts, interval)["start"]), [_with_window(j) for j in jobs])
    grouped = tagged.groupBy(F.col("k_str"), "job_id").agg(F.sum("v").alias("s"), F.count("v").alias("n"))
    kinds = {j.job_id: j.reduce.aggregate for j in jobs}
    counts = [i for i, a in kinds.items() if a == "count"]
    parts = F.split("k_str", "\\|", 2)
    agg = F.when(F.col("job_id").isin(counts), F.col("n")).otherwise(F.col("s")).cast("double")
    return grouped.select(F.timestamp_seconds(parts[0].cast("long")).alias("window_start"), "job_id", parts[1].alias("key"), agg.alias("agg"))


def _with_window(job: JobSpec) -> JobSpec:
    from dataclasses import replace

    key = f"concat(cast(unix_seconds(_w) as string), '|', cast({job.map.key} as string))"
    return replace(job, map=replace(job.map, key=key, key_type="string"))


def run_to_end(stream: DataFrame, name: str, mode: str = "complete", seconds: int | None = None, **options) -> DataFrame:
    """All of a finite stream into a memory table, however long it takes.

    A query with processing-time timeouts never comes to an end by itself; it is stopped after ``seconds``, where given.
    """
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).options(**options).trigger(availableNow=True).start()
    try:
        if seconds is not None:
            query.awaitTermination(seconds)
        else:
            query.awaitTermination()
            if query.isActive:
                raise RuntimeError(f"stream {name} has not come to its end")
    finally:
        query.stop()
    return stream.sparkSession.table(name)


def plan_each_batch(requests: DataFrame, interval: str, plan_and_run: Callable[[DataFrame, int], None], checkpoint: str):
    """Every interval, what has arrived is planned as one batch and run."""
    return requests.writeStream.foreachBatch(plan_and_run).trigger(processingTime=interval).option("checkpointLocation", checkpoint).start()


def event_stream(spark: SparkSession, folder: str, schema, **options) -> DataFrame:
    """File stream of Parquet events."""
    return spark.readStream.schema(schema).options(**options).parquet(folder)


__all__ = [
    "collect_batches", "dispatch_single", "distinct_jobs", "event_stream", "late_to_next", "plan_each_batch", "run_to_end", "sessions", "shared_continuous", "sliding", "stateful_batcher", "tumbling", "with_watermark",
]
