"""Operators around shared jobs: joins before a shared aggregation, interval and as-of joins, views of results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Sides below this many bytes are broadcast.
BROADCAST_BYTES = 32 << 20


def size_in_bytes(df: DataFrame) -> int:
    """The planner's estimate, from file sizes for a scan."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def join_dimension(facts: DataFrame, dimension: DataFrame, on: Column | list[str], how: str = "inner") -> DataFrame:
    """Broadcast a dimension whose estimated size is small, else let the planner shuffle."""
    small = size_in_bytes(dimension) <= BROADCAST_BYTES
    return facts.join(F.broadcast(dimension) if small else dimension, on, how)


def theta_tags(rows: DataFrame, predicates: DataFrame, condition: Column) -> DataFrame:
    """Tags from a table of job predicates, for jobs too many for expressions; the job table is broadcast."""
    return join_dimension(rows, predicates, condition)


def interval_join(rows: DataFrame, value: str, intervals: DataFrame, low: str, high: str, width: float) -> DataFrame:
    """Rows with lo <= value <= hi by equal cells of ``width`` and an exact check."""
    cell = lambda c: F.floor(F.col(c) / width).cast("long")
    spread = intervals.withColumn("_cell", F.explode(F.sequence(cell(low), cell(high))))
    met = rows.withColumn("_cell", cell(value)).join(spread, "_cell")
    return met.where((F.col(value) >= F.col(low)) & (F.col(value) <= F.col(high))).drop("_cell")


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str, order: tuple[str, ...] = ()) -> DataFrame:
    """Latest ``value`` of ``right`` at or before each row of ``left``, per key: one sort of both sides, no pairs."""
    marked = left.withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(dict(right.dtypes)[value]))
    other = right.select(key, at, F.col(value).alias("_v"), F.lit(0).alias("_side"))
    both = marked.unionByName(other, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(at, "_side", *order).rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn(f"last_{value}", F.last("_v", ignorenulls=True).over(w))
    return seen.where("_side = 1").drop("_side", "_v")


def top_k(df: DataFrame, by: str, order: list[Column], k: int) -> DataFrame:
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def salted_count(df: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Counts without a combiner where a few keys hold most rows: two levels, the first on key and salt."""
    salted = df.withColumn("_s", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    first = salted.repartition(key, "_s").groupBy(key, "_s").agg(F.count("*").alias("n"))
    return first.groupBy(key).agg(F.sum("n").alias("n"))
