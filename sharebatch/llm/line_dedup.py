"""Line dedup over levelled sorted runs of line hashes.

A run is a table (key, n), bucketed and sorted by key: the 128-bit hash of a line's key and the number of documents
that held it in the batch that first brought it.  Each batch of documents is counted by key and merge-joined with
all runs: keys that no run holds become the batch's own run (a merge-anti-join), the others are kept beside it as repeats.
So runs never share a key, most keys (lines found once) are never summed again, and a key's total is its
first count and its repeats.  ``fanout`` runs of a level are merged into one of the next level before a further batch comes, so
a store of b batches has about log(b) runs.  Buckets are as many as shuffle partitions, hence a run is neither
shuffled nor sorted again when a batch meets it or when runs are merged.

Keys of enough documents (``frequent``) lose their lines in a second pass over the texts.

Defined cases: a null or empty text is one empty line; keys shorter than ``min_chars`` code points never go;
repeated rows count as documents of their own; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.arrow import claim, slices_of_bytes, texts
from sharebatch.llm.common import documents, lower_ascii, materialise, remove, shared_dir, shuffle_partitions

MIN_DOCS = 10
MIN_CHARS = 1
FANOUT = 2
BATCHES = 4
#: Keys that are broadcast at most (16 bytes each); beyond, documents get their keys by a join.
BROADCAST_KEYS = 1_000_000
_WHITE = " \t\n\x0b\x0c\r"
_SORTED_SCANS = "spark.sql.legacy.bucketedTableScan.outputOrdering"


def line_key(line: bytes) -> bytes:
    return line.strip().lower()


def _hash(key: bytes) -> bytes:
    return hashlib.md5(key, usedforsecurity=False).digest()


def _long_enough(key: bytes, min_chars: int) -> bool:
    if len(key) < min_chars:
        return False
    return min_chars <= 1 or len(key.decode("utf-8", "replace")) >= min_chars


def distinct_keys(text: Column, min_chars: int) -> Column:
    """The keys of a text's lines, each once; ``line_key`` in SQL functions."""
    lines = F.split(F.coalesce(text, F.lit("")), "\n", -1)
    keys = F.transform(lines, lambda x: lower_ascii(F.btrim(x, F.lit(_WHITE))))
    return F.array_distinct(F.filter(keys, lambda k: F.char_length(k) >= min_chars))


def hashed(key: Column) -> Column:
    return F.unhex(F.md5(key.cast("binary")))


@contextmanager
def _sorted_scans(spark: SparkSession):
    """Scans of buckets that are one sorted file each count as sorted."""
    before = spark.conf.get(_SORTED_SCANS, "false")
    spark.conf.set(_SORTED_SCANS, "true")
    try:
        yield
    finally:
        spark.conf.set(_SORTED_SCANS, before)


class LineRuns:
    """The levelled store.  ``levels`` holds the tables of each level; ``batches`` those with the repeats of each batch."""

    def __init__(self, spark: SparkSession, fanout: int = FANOUT):
        self.spark, self.fanout, self.buckets = spark, fanout, shuffle_partitions(spark)
        self.levels: list[list[str]] = []
        self.batches: list[str] = []
        self.places: dict[str, str] = {}

    def _write(self, rows: DataFrame) -> str:
        name = f"line_run_{uuid.uuid4().hex}"
        self.places[name] = f"{shared_dir(self.spark)}/{name}"
        rows.write.bucketBy(self.buckets, "key").sortBy("key").option("path", self.places[name]).format("parquet").saveAsTable(name)
        return name

    def _drop(self, names: list[str]) -> None:
        for name in names:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
            remove(self.spark, self.places.pop(name))

    def close(self) -> None:
        self._drop(list(self.places))

    @property
    def runs(self) -> list[DataFrame]:
        """(key, n) of every run; no key is in two of them."""
        return [self.spark.table(name).where("NOT known").select("key", "n") for level in self.levels for name in level]

    @property
    def repeats(self) -> list[DataFrame]:
        return [self.spark.table(name).where("known").select("key", "n") for name in self.batches]

    def _compact(self, level: int) -> None:
        """Full levels become one run of the next; keys are apart, so merging is a full outer merge join."""
        if level >= len(self.levels) or len(self.levels[level]) < self.fanout:
            return
        full, self.levels[level] = self.levels[level], []
        parts = [self.spark.table(name).where("NOT known").select("key", F.col("n").alias(f"n{i}")) for i, name in enumerate(full)]
        merged = reduce(lambda a, b: a.join(b.hint("merge"), "key", "full_outer"), parts)
        counts = F.coalesce(*[F.col(f"n{i}") for i in range(len(full))])
        self._put(self._write(merged.select("key", counts.alias("n"), F.lit(False).alias("known"))), level + 1)
        self._drop([name for name in full if name not in self.batches])
        self._compact(level + 1)

    def _put(self, name: str, level: int) -> None:
        while len(self.levels) <= level:
            self.levels.append([])
        self.levels[level].append(name)

    def _meet(self, rows: DataFrame) -> DataFrame:
        """``rows`` of distinct keys merge-joined with every run: adds ``first``, the key's count there or null."""
        for i, run in enumerate(self.runs):
            rows = rows.join(run.withColumnRenamed("n", f"_n{i}").hint("merge"), "key", "left")
        held = [F.col(f"_n{i}") for i in range(len(self.runs))]
        return rows.withColumn("first", F.coalesce(*held) if held else F.lit(None).cast("long")).drop(*[f"_n{i}" for i in range(len(held))])

    def add(self, counts: DataFrame) -> None:
        """Add a batch of (key, n) with distinct keys: new keys become a run of level 0, the others its repeats."""
        with _sorted_scans(self.spark):
            self._compact(0)
            name = self._write(self._meet(counts).select("key", "n", F.col("first").isNotNull().alias("known")))
        self._put(name, 0)
        self.batches.append(name)

    def novel(self, keys: DataFrame) -> DataFrame:
        """The rows of ``keys`` whose key no run holds, by one merge-anti-join per run."""
        for run in self.runs:
            keys = keys.join(run.hint("merge"), "key", "left_anti")
        return keys

    def frequent(self, min_docs: int) -> DataFrame:
        """(key) found in at least ``min_docs`` documents of all batches, in a table of its own."""
        again = reduce(DataFrame.unionByName, self.repeats).groupBy("key").agg(F.sum("n").alias("n"))
        with _sorted_scans(self.spark):
            summed = self._meet(again).where(F.col("n") + F.col("first") >= min_docs).select("key")
            at_once = [run.where(F.col("n") >= min_docs).select("key") for run in self.runs]
            return materialise(reduce(DataFrame.unionByName, [summed, *at_once]).distinct(), "frequent-lines")


def _keys_of_batches(docs: DataFrame, text_col: str, min_chars: int, batches: int) -> DataFrame:
    """(key, batch), one row for each document and key.  A batch is every ``batches``-th part of the input, as files would arrive."""
    rows = docs.select(F.pmod(F.spark_partition_id(), F.lit(batches)).alias("batch"), F.explode(distinct_keys(F.col(text_col), min_chars)).alias("line"))
    return materialise(rows.select("batch", hashed(F.col("line")).alias("key")), "line-keys", ("batch",))


def _strip(gone_of, min_chars: int):
    """Documents without the lines whose hash is gone; ``gone_of`` gives the sorted hashes for a batch's row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("lines")
        for batch in slices_of_bytes(batches, "text"):
            split = [t.split(b"\n") for t in texts(batch)]
            rows = gone_of(batch, [[line_key(x) for x in lines] for lines in split], min_chars)
            stay = [[x for x, drop in zip(lines, dropped, strict=True) if not drop] for lines, dropped in zip(split, rows, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    pa.array([len(x) for x in split], pa.int64()),
                    pa.array([len(x) - len(y) for x, y in zip(split, stay, strict=True)], pa.int64()),
                    pa.array([b"\n".join(y) for y in stay], pa.binary()).cast(pa.string()),
                ],
                ["doc_id", "n_lines", "n_dropped", "kept_text"],
            )

    return run


def _from_broadcast(shared):
    def gone_of(batch: pa.RecordBatch, keys: list[list[bytes]], min_chars: int) -> list[list[bool]]:
        gone = shared.value
        flat = [k for row in keys for k in row]
        hit = np.zeros(len(flat), bool)
        if len(gone) and flat:
            wanted = np.array([_hash(k) for k in flat], "S16")  # a digest's last zeros are cut on both sides
            at = np.searchsorted(gone, wanted)
            hit = (gone[np.minimum(at, len(gone) - 1)] == wanted) & np.array([_long_enough(k, min_chars) for k in flat])
        out, start = [], 0
        for row in keys:
            out.append(hit[start : start + len(row)].tolist())
            start += len(row)
        return out

    return gone_of


def _from_rows(batch: pa.RecordBatch, keys: list[list[bytes]], min_chars: int) -> list[list[bool]]:
    lists = [frozenset(x or ()) for x in batch.column("gone").to_pylist()]
    return [[_long_enough(k, min_chars) and _hash(k) in gone for k in row] for row, gone in zip(keys, lists, strict=True)]


def drop_frequent_lines(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    min_docs: int = MIN_DOCS,
    min_chars: int = MIN_CHARS,
    batches: int = BATCHES,
    broadcast_keys: int = BROADCAST_KEYS,
) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept_text) for every row."""
    spark = docs.sparkSession
    keys = _keys_of_batches(docs, text_col, min_chars, batches)
    store = LineRuns(spark)
    for number in range(batches):
        store.add(keys.where(F.col("batch") == number).groupBy("key").agg(F.count("*").alias("n")))
    gone = store.frequent(min_docs)
    store.close()
    wanted = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    schema = f"doc_id {dict(wanted.dtypes)['doc_id']}, n_lines long, n_dropped long, kept_text string"
    if gone.count() <= broadcast_keys:  # 16 bytes each
        shared = spark.sparkContext.broadcast(np.sort(np.array(gone.toArrow()["key"].to_pylist(), "S16")))
        return wanted.mapInArrow(_strip(_from_broadcast(shared), min_chars), schema)
    numbered = materialise(wanted.withColumn("row", F.monotonically_increasing_id()), "line-docs")
    lines = numbered.select("row", F.explode(distinct_keys(F.col("text"), min_chars)).alias("line"))
    lists = lines.select("row", hashed(F.col("line")).alias("key")).join(gone, "key", "left_semi").groupBy("row").agg(F.collect_list("key").alias("gone"))
    return numbered.join(lists, "row", "left").drop("row").mapInArrow(_strip(_from_rows, min_chars), schema)


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = drop_frequent_lines(documents(spark, sf_dir))
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


OP4_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rk, doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents
), l AS (
  SELECT rk, doc_id, j, lines[j] AS line,
         translate(regexp_replace(regexp_replace(lines[j], '^[\x20\x09-\x0D]+', ''), '[\x20\x09-\x0D]+$', ''),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT rk, doc_id, lines, unnest(range(1, len(lines) + 1)) AS j FROM d)
), gone AS (
  SELECT k FROM l WHERE k <> '' GROUP BY k HAVING count(DISTINCT rk) >= 10
)
SELECT doc_id, count(*) AS n_lines, count(gone.k) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY j) FILTER (WHERE gone.k IS NULL), '')) AS kept_sha256
FROM l LEFT JOIN gone ON l.k = gone.k GROUP BY rk, doc_id
"""
