"""Mixing sources to target weights by capped water-filling.

Sources in code point order (null last) carry weights; together they get ``budget`` times all words.  A source
stops at ``max_epochs`` times its own size and what it cannot take is reshared by weight until none is above:
the fixed point is a water level L with target = min(weight * L, cap), found by one pass over the sources sorted
by cap / weight.  A source's target is then sampled as whole repetitions of all its documents and, for the rest,
its documents in the order of a seeded hash until the rest is full; the last one gives only the words needed.
The order is cut into bins of the hash, so that a task sorts the rows of one bin and never a whole source; the plan names
the document at which each source ends, and rows meet the plan alone.

Defined cases: a null text has size 0; a null source is a source; a source of size 0 gets target 0; ties in the hash
go by doc_id and size; equal rows are interchangeable (in ``mixed_documents`` those at the end of a source share what is left
equally); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sharebatch.llm.common import BLANKS, documents, join_groups, materialise

WEIGHTS = (3, 1, 2)
BUDGET = 1.5
MAX_EPOCHS = 2
SEED = 77
BINS = 1024
#: Files of tables with one row per source.
FILES = 8


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(f"[^{BLANKS}]+")), F.lit(0)).cast("long")


def water_fill(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = BUDGET, max_epochs: float = MAX_EPOCHS) -> DataFrame:
    """(source, source_size, ...) with target.  One row per source, so a single task sees sources, not documents."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    rows = sizes.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(float(max_epochs)))
    order = Window.orderBy((F.col("cap") / F.col("weight")), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    rows = (
        rows.withColumn("total", F.sum("source_size").over(everything) * F.lit(float(budget)))
        .withColumn("capped", F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("open", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        # the level if all sources before this one are at their caps and none from here on is
        .withColumn("level", (F.col("total") - F.col("capped")) / F.col("open"))
        .withColumn("fits", F.col("level") * F.col("weight") <= F.col("cap"))
    )
    level = F.min(F.when(F.col("fits"), F.struct(F.col("cap") / F.col("weight"), F.col("level")))).over(everything)["level"]
    target = F.when(level.isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), level * F.col("weight")))
    return rows.withColumn("target", target).drop("weight", "cap", "total", "capped", "open", "level", "fits")


def _placed(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int, bins: int) -> dict[str, Column]:
    mixed = F.xxhash64(F.col(id_col), F.lit(seed))
    return {
        "source": F.col(source_col).cast("string"),
        "size": word_count(F.col(text_col)),
        "h": mixed,
        "bin": F.pmod(F.shiftright(mixed, 20), F.lit(bins)).cast("int"),
        "id": F.col(id_col),
    }


def mix_plan(keys: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = BUDGET, max_epochs: float = MAX_EPOCHS) -> DataFrame:
    """One row per source: (source, members, source_size, target, whole, cut, last, ties, room).

    A fractional repetition takes all documents of the bins below ``cut``, those of bin ``cut`` in the order of (h, id,
    size, tie) below ``last``, and ``room`` further words from the ``ties`` documents that stand at ``last``.
    """
    by_bin = keys.groupBy("source", "bin").agg(F.sum("size").alias("bin_size"), F.count("*").alias("n"))
    sizes = by_bin.groupBy("source").agg(F.sum("bin_size").alias("source_size"), F.sum("n").alias("members"))
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    plan = water_fill(sizes, weights, budget, max_epochs).withColumn("whole", whole)
    plan = plan.withColumn("rest", F.round(F.col("target") - F.col("whole") * F.col("source_size")).cast("long"))
    so_far = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    named = by_bin.select(F.col("source").alias("_b"), "bin", "bin_size", F.coalesce(F.sum("bin_size").over(so_far), F.lit(0)).alias("before"))
    reached = F.struct(F.col("bin").alias("cut"), F.col("before"))
    inside = (F.col("before") < F.col("rest")) & (F.col("before") + F.col("bin_size") >= F.col("rest"))
    cuts = plan.join(named, F.col("source").eqNullSafe(F.col("_b")) & inside, "left").select(*plan.columns, F.when(F.col("bin").isNotNull(), reached).alias("_cut"))
    # a table of one row per source: few files, whatever the number of partitions
    plan = materialise(cuts.withColumn("cut", F.coalesce("_cut.cut", F.lit(-1))).withColumn("room", F.col("rest") - F.coalesce("_cut.before", F.lit(0))).drop("_cut", "rest").repartition(FILES), "mix-targets")

    here = plan.where("cut >= 0").select(F.col("source").alias("_s"), "cut", "room", "members")
    total = plan.agg(F.sum("members")).first()[0] or 0
    at_cut = join_groups(keys, "source", here.withColumnRenamed("_s", "source"), "members", total).where("bin = cut")
    groups = at_cut.groupBy("source", "h", "id", "size", "tie", "room").agg(F.count("*").alias("ties"))
    order = Window.partitionBy("source").orderBy("h", "id", "size", "tie").rowsBetween(Window.unboundedPreceding, -1)
    filled = F.col("size") * F.col("ties")
    left = F.col("room") - F.coalesce(F.sum(filled).over(order), F.lit(0))
    ends = groups.withColumn("left", left).where((F.col("left") > 0) & (filled >= F.col("left")))
    ends = ends.select(F.col("source").alias("_e"), F.struct("h", "id", "size", "tie").alias("last"), "ties", F.col("left").alias("_room"))
    joined = plan.drop("room").join(ends, F.col("source").eqNullSafe(F.col("_e")), "left").drop("_e").withColumnRenamed("_room", "room")
    return materialise(joined.repartition(FILES), "mix-plan")


def _shares(rows: DataFrame, plan: DataFrame, p: str = "") -> DataFrame:
    """Add the plan's columns, ``part`` and ``taken``; names of working columns start with ``p``."""
    total = plan.agg(F.sum("members")).first()[0] or 0
    named = plan.select(F.col("source").alias(f"{p}source"), *[F.col(c).alias(f"{p}{c}") for c in ("members", "source_size", "target", "whole", "cut", "last", "ties", "room")])
    rows = join_groups(rows, f"{p}source", named, f"{p}members", total)
    col = lambda name: F.col(p + name)
    place = F.struct(*[col(x).alias(x) for x in ("h", "id", "size", "tie")])
    at_last = F.when(place < col("last"), col("size")).when(place.eqNullSafe(col("last")), F.least(col("size"), F.floor(col("room") / col("ties")).cast("long")))
    part = F.when(col("bin") < col("cut"), col("size")).when(col("bin") == col("cut"), at_last)
    return rows.withColumn(f"{p}part", F.coalesce(part, F.lit(0)).cast("long")).withColumn(f"{p}taken", col("whole") * col("size") + col("part"))


def mix(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights: tuple[int, ...] = WEIGHTS,
    budget: float = BUDGET,
    max_epochs: float = MAX_EPOCHS,
    seed: int = SEED,
    bins: int = BINS,
) -> DataFrame:
    """(doc_id, source, size, source_size, target, whole, part, taken) for every row.

    ``whole`` counts full repetitions, ``part`` the words of a further repetition that may be cut short.
    """
    placed = _placed(docs, id_col, text_col, source_col, seed, bins)
    keys = materialise(docs.select(*[c.alias(n) for n, c in placed.items()], F.monotonically_increasing_id().alias("tie")), "mix-keys")
    rows = _shares(keys, mix_plan(keys, weights, budget, max_epochs))
    return rows.select(F.col("id").alias("doc_id"), "source", "size", "source_size", "target", "whole", "part", "taken")


def mixed_documents(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    length_col: str | None = None,
    weights: tuple[int, ...] = WEIGHTS,
    budget: float = BUDGET,
    max_epochs: float = MAX_EPOCHS,
    seed: int = SEED,
    bins: int = BINS,
    cut_texts: bool = True,
) -> DataFrame:
    """The mix itself, columns of ``docs``: a row for each repetition, texts stay where they are.

    A source's last, partial repetition keeps the first words of one document, joined by single spaces;
    without ``cut_texts`` it has that document whole, so that a source ends less than one document above its target.
    """
    columns = docs.columns
    placed = _placed(docs, id_col, text_col, source_col, seed, bins)
    placed["tie"] = F.lit(0).cast("long")
    keys = materialise(docs.select(*[c.alias(n) for n, c in placed.items()]), "mix-keys")
    p = f"_{uuid.uuid4().hex[:8]}_"
    rows = docs.withColumns({p + n: c for n, c in placed.items()})
    rows = _shares(rows, mix_plan(keys, weights, budget, max_epochs), p)
    part, size = F.col(f"{p}part"), F.col(f"{p}size")
    words = F.regexp_extract_all(F.col(text_col), F.lit(f"[^{BLANKS}]+"), F.lit(0))
    first = F.when((part == size) | F.lit(not cut_texts), F.col(text_col)).otherwise(F.array_join(F.slice(words, 1, part.cast("int")), " "))
    full = F.array_repeat(F.col(text_col), F.col(f"{p}whole").cast("int"))
    copies = F.when(size > 0, F.when(part > 0, F.concat(full, F.array(first))).otherwise(full)).otherwise(F.array().cast("array<string>"))
    out = rows.withColumn(p, F.explode(copies)).withColumn(text_col, F.col(p))
    if length_col:
        out = out.withColumn(length_col, F.char_length(text_col).cast(dict(docs.dtypes)[length_col]))
    return out.select(*columns)


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken", "whole", "part")
