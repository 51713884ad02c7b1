"""Exact dedup with two-pass Bloom filtering.

Pass one sets one of ``CELLS_PER_ROW`` cells a row for every text's hash in a Bloom filter with counters and keeps
the cells that were hit at least twice, which is one number of 8 bytes for each text in the exchange, summed before it.  Pass two
looks every text up: a text whose cell was hit once cannot have an equal one and passes straight through; only the others
shuffle, by digest, to be compared exactly.  The text itself is read once; from then on rows of about 100 bytes travel.

The kept cells are broadcast up to ``BROADCAST_CELLS``.  Beyond, no task could hold them: then rows of digests, never
texts, meet the cells by a shuffle, and cells hit by a hot share of all rows are broadcast beforehand.

Defined cases: a null text counts as empty; of equal texts the largest doc_id stays; a null doc_id loses
against any other; rows that repeat both doc_id and text share one verdict (``drop_copies`` leaves one of them);
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.common import BROADCAST_GROUPS, LOWER, UPPER, documents, join_groups, lower_ascii, materialise, shuffle_partitions

CELLS_PER_ROW = 64
#: Cells of 8 bytes that are broadcast at most.
BROADCAST_CELLS = 1 << 21


def filter_cells(rows: int, cells_per_row: int = CELLS_PER_ROW) -> int:
    """Size of the filter, a power of two."""
    cells = 64
    while cells < rows * cells_per_row:
        cells *= 2
    return cells


def _cell(h: Column, cells: int) -> Column:
    return h.bitwiseAND(F.lit(cells - 1))


def repeated_cells(hashes: DataFrame, h: str, cells: int) -> DataFrame:
    """The filter: (cell, hits) of the cells that at least two rows hit."""
    return hashes.groupBy(_cell(F.col(h), cells).alias("cell")).agg(F.count("*").alias("hits")).where("hits > 1")


def look_up(rows: DataFrame, h: str, filled: DataFrame, cells: int, flag: str, total: int, broadcast_cells: int = BROADCAST_CELLS) -> DataFrame:
    """Add ``flag``: whether the hash of the row, one of ``total``, may be there more than once.  ``filled`` is a stored table."""
    tag = uuid.uuid4().hex[:8]
    side = filled.select(F.col("cell").alias(f"_c{tag}"), F.col("hits").alias(f"_n{tag}"))
    meets = _cell(F.col(h), cells) == F.col(f"_c{tag}")
    named = lambda df, column: df.withColumn(flag, column).drop(f"_c{tag}", f"_n{tag}")
    hit = F.col(f"_c{tag}").isNotNull()
    if filled.limit(broadcast_cells + 1).count() <= broadcast_cells:
        return named(rows.join(F.broadcast(side), meets, "left"), hit)
    limit = max(total // (4 * shuffle_partitions(rows.sparkSession)), 1)
    hot = F.broadcast(side.where(F.col(f"_n{tag}") > limit))  # at most 4 p cells
    warm = named(rows.join(hot, meets), F.lit(True))
    rest = rows.join(hot, meets, "left_anti").join(side.where(F.col(f"_n{tag}") <= limit), meets, "left")
    return warm.unionByName(named(rest, hit))


def _digests(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = lower_ascii(F.coalesce(F.col(text_col), F.lit("")))
    keys = docs.select(F.col(id_col).alias("doc_id"), F.sha2(text.cast("binary"), 256).alias("text_sha256"))
    return materialise(keys.withColumn("h", F.xxhash64("text_sha256")), "digests")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_cells: int = BROADCAST_CELLS) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for every row of ``docs``."""
    keys = _digests(docs, id_col, text_col)
    total = keys.count()
    cells = filter_cells(total)
    filled = materialise(repeated_cells(keys, "h", cells), "bloom")
    marked = look_up(keys, "h", filled, cells, "suspect", total, broadcast_cells)
    alone = marked.where("NOT suspect").select(
        "doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "text_sha256"
    )
    suspects = marked.where("suspect").select("doc_id", "text_sha256")
    groups = suspects.groupBy("text_sha256").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    judged = join_groups(suspects, "text_sha256", materialise(groups, "copies"), "group_size", total).select(
        "doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256"
    )
    return alone.unionByName(judged)


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows that stay, all columns.  Suspect rows alone are joined with the ids that stay."""
    keys = _digests(docs, id_col, text_col)
    total = keys.count()
    cells = filter_cells(total)
    filled = materialise(repeated_cells(keys, "h", cells), "bloom")
    suspects = look_up(keys, "h", filled, cells, "suspect", total).where("suspect")
    by_id = suspects.groupBy("text_sha256", "doc_id").agg(F.count("*").alias("n"))
    stay = by_id.groupBy("text_sha256").agg(F.max("doc_id").alias("_keep"), F.sum("n").alias("_n"), F.max_by("n", "doc_id").alias("_same"))
    stay = materialise(stay.where("_n > 1").withColumn("_same", F.coalesce("_same", "_n")), "copies")
    text = lower_ascii(F.coalesce(F.col(text_col), F.lit("")))
    tag = uuid.uuid4().hex[:8]
    digest, keep, size, same = (f"_{x}{tag}" for x in "dkns")
    rows = docs.withColumn(digest, F.sha2(text.cast("binary"), 256))
    groups = stay.select(F.col("text_sha256").alias(digest), F.col("_keep").alias(keep), F.col("_n").alias(size), F.col("_same").alias(same))
    if groups.limit(BROADCAST_GROUPS + 1).count() <= BROADCAST_GROUPS:  # texts stay where they are
        judged = rows.join(F.broadcast(groups), digest, "left")
        passed = judged.where(F.col(size).isNull() | (F.col(id_col).eqNullSafe(F.col(keep)) & (F.col(same) == 1)))
    else:
        rows = look_up(rows.withColumn(f"_h{tag}", F.xxhash64(digest)), f"_h{tag}", filled, cells, f"_f{tag}", total).drop(f"_h{tag}")
        judged = rows.where(f"_f{tag}").drop(f"_f{tag}").join(groups, digest, "left")
        passed = judged.where(F.col(size).isNull() | (F.col(id_col).eqNullSafe(F.col(keep)) & (F.col(same) == 1)))
        passed = passed.unionByName(rows.where(f"NOT _f{tag}").drop(f"_f{tag}"), allowMissingColumns=True)
    if not stay.where("_same > 1").isEmpty():  # rows that repeat id and text
        twins = judged.where(F.col(id_col).eqNullSafe(F.col(keep)) & (F.col(same) > 1)).dropDuplicates([digest])
        passed = passed.unionByName(twins)
    return passed.select(*docs.columns)


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(documents(spark, sf_dir))


OP1_SQL = f"""
WITH d AS (SELECT doc_id, sha256(translate(coalesce(text, ''), '{UPPER}', '{LOWER}')) AS s FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY s) AS keep_id, count(*) OVER (PARTITION BY s) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY s) AS kept, s AS text_sha256
FROM d
"""
