"""Connected components of a graph given as an edge table, by alternating star contractions.

Each round lets every node point its larger neighbours at its smallest one, then its smaller ones.  A node's minimum
is an aggregate and the edges get it by a join, so no neighbourhood is ever collected in one place.  What is left of a
graph once it has at most ``SMALL_EDGES`` edges goes through one task, a few MB, instead of further rounds.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharebatch.llm.common import materialise, shuffle_partitions


SMALL_EDGES = 200_000


def _solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Roots of a bounded edge table by union-find; the smallest node is the root."""
    root: dict = {}

    def find(x):
        while root.setdefault(x, x) != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    schema = None
    for batch in batches:
        schema = batch.schema
        for u, v in zip(batch.column("u").to_pylist(), batch.column("v").to_pylist(), strict=True):
            x, y = find(u), find(v)
            if x != y:
                root[max(x, y)] = min(x, y)
    if schema is not None:
        moved = [(x, find(x)) for x in root if find(x) != x]
        kind = schema.field("u").type
        yield pa.RecordBatch.from_arrays([pa.array([m[0] for m in moved], kind), pa.array([m[1] for m in moved], kind)], ["node", "root"])


def _large_star(edges: DataFrame) -> DataFrame:
    """Every node u hands its neighbours above u to the smallest of its neighbourhood and itself."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Every node u hands itself and its neighbours below u to the smallest of them (edges have u > v)."""
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u")
    below = moved.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return below.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(pairs: DataFrame, a: str = "a", b: str = "b", rounds: int = 60, small: int = SMALL_EDGES) -> DataFrame:
    """(node, root) for every node that has an edge and is not the smallest of its component."""
    high, low = F.greatest(a, b), F.least(a, b)
    edges = materialise(pairs.where(F.col(a) != F.col(b)).select(high.alias("u"), low.alias("v")).distinct(), "edges")
    before, widest = None, shuffle_partitions(pairs.sparkSession)
    for _ in range(rounds):
        print_of = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if print_of[0] == 0 or print_of == before:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = print_of
        if print_of[0] <= small:
            kind = dict(edges.dtypes)["u"]
            return edges.repartition(1).mapInArrow(_solve, f"node {kind}, root {kind}")
        # few edges go to few files, whatever the number of partitions
        edges = materialise(_small_star(_large_star(edges)).repartition(min(widest, 1 + print_of[0] // 100_000)), "edges")
    raise RuntimeError("components did not settle")
