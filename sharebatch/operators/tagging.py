"""Tags: which jobs a tuple belongs to.

In plans a tag is ``shared`` (boolean) and ``mask`` (bigint, bit j-1 for job j, jobs 1..63; more jobs take more
words).  The byte form of ``width`` bits keeps its highest bit for "exactly one job" and has room for width - 1 jobs.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def check_width(n: int, width: int = 8) -> None:
    """n jobs need n + 1 bits."""
    if n > width - 1:
        raise ValueError(f"{n} jobs do not fit in tags of {width} bits; use a wider tag or more words")


def tag_single(job: int, width: int = 8) -> int:
    check_width(job, width)
    return 1 << (width - 1) | 1 << (job - 1)


def tag_many(jobs: list[int], width: int = 8) -> int:
    check_width(max(jobs), width)
    mask = 0
    for j in jobs:
        mask |= 1 << (j - 1)
    return tag_single(jobs[0], width) if len(jobs) == 1 else mask


def encode_tag(mask: int, width: int = 8) -> int:
    jobs = [i + 1 for i in range(mask.bit_length()) if mask >> i & 1]
    return tag_many(jobs, width)


def decode_tag(tag: int, width: int = 8) -> tuple[bool, list[int]]:
    """(shared, jobs)."""
    mask = tag & ((1 << (width - 1)) - 1)
    return not tag >> (width - 1), [i + 1 for i in range(width - 1) if mask >> i & 1]


def tag_column(mask: Column, width: int = 8) -> Column:
    """Byte form of a mask column."""
    return F.when(F.bit_count(mask) == 1, mask.bitwiseOR(F.lit(1 << (width - 1)).cast("bigint"))).otherwise(mask)


def shared(mask: Column) -> Column:
    return F.bit_count(mask) > 1


def job_list(mask: Column, jobs: int = 63) -> Column:
    """Jobs of a mask, ascending."""
    numbers = F.sequence(F.lit(1), F.lit(jobs))
    return F.filter(numbers, lambda j: F.getbit(mask, j - 1) == 1)


def order_for_reduce(df: DataFrame, key: str = "k", mask: str = "mask") -> DataFrame:
    """Sort on key and tag; tuples of one job come first, higher jobs first.  Grouping is on the key alone."""
    return df.sortWithinPartitions(F.col(key), shared(F.col(mask)).asc(), F.col(mask).desc())


def _in_group(key: str, mask: str, *ties: str):
    return Window.partitionBy(key).orderBy(shared(F.col(mask)).asc(), F.col(mask).desc(), *ties)


def positions(df: DataFrame, key: str = "k", mask: str = "mask", ties: tuple[str, ...] = ()) -> DataFrame:
    """Add ``pos``: the place of a tuple in its reduce group, from 1."""
    return df.withColumn("pos", F.row_number().over(_in_group(key, mask, *ties)))


def finish_positions(df: DataFrame, jobs: int, key: str = "k", mask: str = "mask", ties: tuple[str, ...] = ()) -> DataFrame:
    """(key, job, last): the last place at which a job gets a tuple; there its state can be dropped."""
    placed = positions(df, key, mask, ties)
    each = placed.select(key, "pos", F.explode(job_list(F.col(mask), jobs)).alias("job"))
    return each.groupBy(key, "job").agg(F.max("pos").alias("last"))


def live_states(df: DataFrame, jobs: int, key: str = "k", mask: str = "mask", ties: tuple[str, ...] = ()) -> DataFrame:
    """(key, pos, live): jobs with a tuple at or before and one at or after a place."""
    placed = positions(df, key, mask, ties)
    each = placed.select(key, "pos", F.explode(job_list(F.col(mask), jobs)).alias("job"))
    spans = each.groupBy(key, "job").agg(F.min("pos").alias("first"), F.max("pos").alias("last"))
    places = placed.select(F.col(key).alias("_k"), F.col("pos"))
    open_now = places.join(spans, (F.col("_k") == F.col(key)) & (F.col("pos") >= F.col("first")) & (F.col("pos") <= F.col("last")))
    return open_now.groupBy(key, "pos").agg(F.count("*").alias("live"))
