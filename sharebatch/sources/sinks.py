"""Results of a merged run, written as several outputs."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_outputs(merged: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
    """One write, one folder per job.  Sorted by job inside a task, so that a task holds one file open."""
    merged.sortWithinPartitions("job_id").write.format(fmt).mode(mode).partitionBy("job_id").save(path)


def write_batch(merged: DataFrame, path: str, batch_id: str, fmt: str = "parquet") -> None:
    """Idempotent: a rerun of a batch replaces its own folder and no other."""
    out = merged.withColumn("batch_id", F.lit(batch_id))
    out.write.format(fmt).mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch_id", "job_id").save(path)


def output_of(df: DataFrame, job_id: int) -> DataFrame:
    """One job's rows; the partition filter prunes the other folders."""
    return df.where(F.col("job_id") == job_id).drop("job_id")


def noop(df: DataFrame) -> None:
    """Run a plan and drop its rows, for timing."""
    df.write.format("noop").mode("overwrite").save()


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder of ``spark.checkpoint.dir``; a local one only where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir is not set: executors and driver need one shared folder")
        base = "file://" + tempfile.mkdtemp(prefix="sharebatch-")
        spark.sparkContext.setCheckpointDir(base)
    path = f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)
    return path
