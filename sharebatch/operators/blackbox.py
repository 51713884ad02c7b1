"""Wrappers around map and reduce functions that Catalyst cannot look into."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharebatch.plans.jobs import JobSpec


def shared_map_udf(df: DataFrame, jobs: list[JobSpec], columns: list[str]) -> DataFrame:
    """(k, v, occ, mask): every map function runs on a row; equal pairs leave as one tuple.

    Pairs a job emits repeatedly are numbered (``occ``), so that merging keeps multisets.
    """
    maps = [(i, j.map.emit) for i, j in enumerate(jobs)]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            out: list[tuple[str, int, int, int]] = []
            for row in frame.to_dict("records"):
                merged: dict[tuple[str, int, int], int] = {}
                for i, emit in maps:
                    times: dict[tuple[str, int], int] = {}
                    for k, v in emit(row):
                        occ = times[k, v] = times.get((k, v), 0) + 1
                        merged[k, v, occ] = merged.get((k, v, occ), 0) | 1 << i
                out += [(k, v, occ, mask) for (k, v, occ), mask in merged.items()]
            yield pd.DataFrame(out, columns=["k", "v", "occ", "mask"])

    return df.select(*columns).mapInPandas(run, "k string, v bigint, occ bigint, mask bigint")


def shared_reduce_udf(tagged: DataFrame, jobs: list[JobSpec], partitions: int | None = None) -> DataFrame:
    """(job_id, key, agg): a streaming reducer over tuples sorted by key and tag.

    A group is never held as a whole: each job folds its values (``reduce`` is a pair (start, step)), and its state
    goes when the key ends.
    """
    folds = [(j.job_id, *j.reduce.reduce) for j in jobs]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key, states = None, {}

        def close() -> list[tuple[int, str, float]]:
            return [(folds[i][0], key, float(s)) for i, s in sorted(states.items())]

        for frame in frames:
            out: list[tuple[int, str, float]] = []
            for k, v, mask in zip(frame["k"], frame["v"], frame["mask"], strict=True):
                if k != key:
                    out += close()
                    key, states = k, {}
                i = 0
                while mask >> i:
                    if mask >> i & 1:
                        states[i] = folds[i][2](states.get(i, folds[i][1]), v)
                    i += 1
            yield pd.DataFrame(out, columns=["job_id", "key", "agg"])
        yield pd.DataFrame(close(), columns=["job_id", "key", "agg"])

    dealt = tagged.select("k", "v", "mask").repartition(*([partitions] if partitions else []), "k")
    ordered = dealt.sortWithinPartitions("k", (F.bit_count("mask") > 1).asc(), F.col("mask").desc())
    return ordered.mapInPandas(run, "job_id int, key string, agg double")
