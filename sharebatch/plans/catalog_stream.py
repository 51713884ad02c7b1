"""Queries on arrivals and streams.  Static twins carry the oracle; streams are run to their end and must agree."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from sharebatch.plans.jobs import JobSpec, MapSpec, ReduceSpec
from sharebatch.plans.registry import query
from sharebatch.sources.sinks import scratch_path
from sharebatch.sources.tables import schema_of, table
from sharebatch.streaming import collect as C

JOBS = [
    JobSpec(1, "purchases by user", MapSpec("user_id", "1", ("event_type = 'purchase'",), "int"), ReduceSpec("count"), "events"),
    JobSpec(2, "events by type", MapSpec("event_type", "1", (), "string"), ReduceSpec("count"), "events"),
    JobSpec(3, "large values by type", MapSpec("event_type", "CAST(ROUND(value * 100) AS BIGINT)", ("value > 50",), "string"), ReduceSpec("sum"), "events"),
]
_SECONDS = {"10m": ("10 minutes", 600), "1h": ("1 hour", 3600), "6h": ("6 hours", 21600)}


def _floor(s: int, c: str = "ts") -> str:
    return f"strftime(make_timestamp(CAST(floor(epoch({c}) / {s}) * {s} AS BIGINT) * 1000000), '%Y-%m-%d %H:%M:%S')"


def _text(df, c: str = "window_start"):
    return df.withColumn(c, F.date_format(c, "yyyy-MM-dd HH:mm:ss"))


def _register_batches() -> None:
    for name, (interval, s) in _SECONDS.items():

        def run(spark, sf, interval=interval):
            return _text(C.collect_batches(table(spark, sf, "events"), interval))

        query(f"collect_batches_{name}", f"SELECT {_floor(s)} AS window_start, count(*) AS jobs, count(DISTINCT event_type) AS merged FROM events GROUP BY 1")(run)


_register_batches()


@query("window_tumbling", f"SELECT {_floor(3600)} AS window_start, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return _text(C.tumbling(table(spark, sf, "events"), "1 hour"))


@query(
    "window_sliding",
    f"SELECT w AS window_start, count(*) AS n FROM (SELECT unnest([{_floor(1800)}, {_floor(1800, "(ts - INTERVAL 30 MINUTE)")}]) AS w FROM events) GROUP BY 1",
)
def _(spark, sf):
    return _text(C.sliding(table(spark, sf, "events"), "1 hour", "30 minutes"))


@query(
    "window_session",
    """WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
    s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e)
    SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS window_start, user_id, count(*) AS n FROM s GROUP BY user_id, g""",
)
def _(spark, sf):
    return _text(C.sessions(table(spark, sf, "events"), "2 hours", "user_id"))


@query(
    "late_jobs",
    "SELECT CAST(greatest(floor(epoch(ts) / 3600) * 3600, floor(epoch(ts + INTERVAL 1 MINUTE * (event_id % 97)) / 3600) * 3600) AS BIGINT) AS batch, count(*) AS n FROM events GROUP BY 1",
)
def _(spark, sf):
    ev = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    seen = F.timestamp_micros(F.unix_micros("ts") + (F.col("event_id") % 97) * 60_000_000)
    return C.late_to_next(ev.withColumn("seen_ts", seen), 3600).groupBy("batch").agg(F.count("*").alias("n"))


@query("dedup_jobs", "SELECT event_type, count(DISTINCT user_id) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return C.distinct_jobs(table(spark, sf, "events").select("event_type", "user_id"), ["event_type", "user_id"]).groupBy("event_type").agg(F.count("*").alias("n"))


_SHARED = f"""SELECT {_floor(21600)} AS window_start, 1 AS job_id, CAST(user_id AS VARCHAR) AS key, CAST(count(*) AS DOUBLE) AS agg FROM events WHERE event_type = 'purchase' GROUP BY 1, 3
UNION ALL SELECT {_floor(21600)}, 2, event_type, CAST(count(*) AS DOUBLE) FROM events GROUP BY 1, 3
UNION ALL SELECT {_floor(21600)}, 3, event_type, CAST(CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS DOUBLE) FROM events WHERE value > 50 GROUP BY 1, 3"""


@query("shared_agg_static", _SHARED)
def _(spark, sf):
    return _text(C.shared_continuous(table(spark, sf, "events"), JOBS, "6 hours"))


@query("stream_shared_agg", _SHARED)
def _(spark, sf):
    """The same jobs on a file stream, one source and one state store, run to the end of the stream."""
    folder = scratch_path(spark, "events")
    table(spark, sf, "events").repartition(4).write.parquet(folder)
    stream = C.event_stream(spark, folder, schema_of("events"), maxFilesPerTrigger=2)
    return _text(C.run_to_end(C.shared_continuous(stream, JOBS, "6 hours"), "shared_jobs", checkpointLocation=scratch_path(spark, "state")))


@query("stream_tumbling", f"SELECT {_floor(3600)} AS window_start, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    folder = scratch_path(spark, "events")
    table(spark, sf, "events").repartition(3).write.parquet(folder)
    stream = C.with_watermark(C.event_stream(spark, folder, schema_of("events"), maxFilesPerTrigger=1), "40 days")
    return _text(C.run_to_end(C.tumbling(stream, "1 hour"), "tumbling_jobs", checkpointLocation=scratch_path(spark, "state")))


@query("stream_update_mode", f"SELECT {_floor(3600)} AS window_start, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    """In update mode every micro-batch emits the windows it changed; the last count of each is the whole."""
    folder = scratch_path(spark, "events")
    table(spark, sf, "events").repartition(3).write.parquet(folder)
    stream = C.event_stream(spark, folder, schema_of("events"), maxFilesPerTrigger=1)
    seen = C.run_to_end(C.tumbling(stream, "1 hour"), f"updates_{uuid.uuid4().hex[:8]}", "update", checkpointLocation=scratch_path(spark, "state"))
    return _text(seen.groupBy("window_start").agg(F.max("n").alias("n")))
