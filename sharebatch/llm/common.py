"""Shared pieces: durable intermediate tables, global row numbers, table access."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
#: ASCII white space, as the contracts define it: space and the code points 9 to 13.
BLANKS = "\\x20\\x09-\\x0D"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a local one only where that is unset (tests on one machine)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        found = spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir is not set: executors and driver need one shared folder")
        found = "file://" + tempfile.mkdtemp(prefix="sharebatch-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def materialise(df: DataFrame, name: str, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back.

    Cuts the lineage like ``checkpoint()``, survives lost executors, is columnar and has a size that
    the planner knows.  The files go when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    writer = df.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    jvm_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jvm_path)
    return spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a table of ``materialise`` or a run that nothing reads any more."""
    jvm_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jvm_path, True)


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of plans that nobody holds any more; else they stay until the driver's next full collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def number_rows(df: DataFrame, order: list[str], name: str) -> tuple[DataFrame, int]:
    """Add ``row_no``: the row's rank from 0 in the total order ``order``; also the number of rows.

    Rows are dealt by range and sorted in each part, so no task sees them all.  Part sizes (one row per
    part) become offsets; the sorted table is written first, so that both see the same parts.
    """
    spark = df.sparkSession
    cols = [F.col(c).asc_nulls_last() for c in order]
    dealt = df.repartitionByRange(shuffle_partitions(spark), *cols).sortWithinPartitions(*cols)
    stored = materialise(dealt.withColumn("_place", F.monotonically_increasing_id()), name)
    part = F.shiftrightunsigned("_place", 33)
    sizes = stored.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_first"))
    total = stored.count()
    # one row per part of the shuffle: bounded by the number of partitions
    numbered = (
        stored.withColumn("_part", part)
        .join(F.broadcast(offsets), "_part")
        .withColumn("row_no", F.col("_first") + F.col("_place").bitwiseAND(F.lit((1 << 33) - 1)))
        .drop("_part", "_first", "_place")
    )
    return numbered, total


def lower_ascii(text: Column) -> Column:
    """A-Z in lower case and nothing else; ``lower`` has a fast path for ASCII only texts."""
    plain = F.octet_length(text) == F.char_length(text)
    return F.when(plain, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


#: Rows of a table of groups that are broadcast whole.
BROADCAST_GROUPS = 100_000


def join_groups(rows: DataFrame, key: str, groups: DataFrame, size: str, total: int, small: int = BROADCAST_GROUPS) -> DataFrame:
    """``rows`` joined with the one row per key of ``groups`` (a stored table), whose column ``size`` counts the key's rows.

    At most ``small`` groups are broadcast.  Of more, a group above total / (4 p) rows is hot, and at most 4 p groups can
    be, p being the number of shuffle partitions: a proven bound, so these are broadcast and their rows stay where they
    are.  All other groups are joined by a shuffle in which no key can fill a task.
    """
    side = groups.withColumnRenamed(key, "_key")
    meets = F.col(key).eqNullSafe(F.col("_key"))
    if groups.limit(small + 1).count() <= small:
        return rows.join(F.broadcast(side), meets).drop("_key")
    limit = max(total // (4 * shuffle_partitions(rows.sparkSession)), 1)
    hot = F.broadcast(side.where(F.col(size) > limit))
    warm = rows.join(hot, meets).drop("_key")
    rest = rows.join(hot.select("_key"), meets, "left_anti")
    return warm.unionByName(rest.join(side.where(F.col(size) <= limit), meets).drop("_key"))
