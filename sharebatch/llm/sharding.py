"""Reproducible shuffle into shards: a keyed permutation of the global row numbers.

Rows are numbered in the order (doc_id, text checksum, size).  A Feistel network over Z_a x Z_b, the smallest near-square
grid that holds n cells, permutes the cells; a result outside 0..n-1 is permuted again (cycle walking) until it
is inside.  From the permuted number p come shard = p mod k and slot = p div k, so anybody can compute the
place of row i, or with the inverse network the row at a place, without the data.

Law ``rows``: shard counts differ by one at most.  Defined cases: a null text has 0 bytes and checksum 0; equal
texts get independent places; rows with null doc_id come last in the numbering; repeated rows each get a
place; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.common import documents, materialise, number_rows

SHARDS = 16
SEED = 20240501
ROUNDS = 6
_MIX = 0x9E3779B1
_MOD = (1 << 31) - 1


def grid(n: int) -> tuple[int, int, int]:
    """Sides of the grid and the most walks that any row can need."""
    a = max(1, math.isqrt(max(n - 1, 0)) + 1)
    b = max(1, -(-n // a))
    return a, b, a * b - n


def round_keys(seed: int, rounds: int = ROUNDS) -> list[int]:
    keys, x = [], seed % _MOD
    for _ in range(rounds):
        x = (x * 48271 + 12345) % _MOD
        keys.append(x)
    return keys


def permute_number(x: int, n: int, seed: int = SEED) -> int:
    """The same permutation in plain Python, for one number."""
    a, b, _ = grid(n)
    while True:
        left, right = x // b, x % b
        for i, key in enumerate(round_keys(seed)):
            if i % 2 == 0:
                left = (left + scramble(right, key)) % a
            else:
                right = (right + scramble(left, key)) % b
        x = left * b + right
        if x < n:
            return x


def unpermute_number(x: int, n: int, seed: int = SEED) -> int:
    """Inverse of ``permute_number``: the row number at place ``x``."""
    a, b, _ = grid(n)
    while True:
        left, right = x // b, x % b
        for i, key in reversed(list(enumerate(round_keys(seed)))):
            if i % 2 == 0:
                left = (left - scramble(right, key)) % a
            else:
                right = (right - scramble(left, key)) % b
        x = left * b + right
        if x < n:
            return x


def scramble(v: int, key: int) -> int:
    h = ((v % _MOD) * _MIX + key) % _MOD
    h = (h * ((h >> 7) % 65521 + 1) + key) % _MOD
    return (h * 48271 + (h >> 11)) % _MOD


def _scramble(v: Column, key: Column) -> Column:
    """``scramble`` for a column; every product stays below 2^63."""
    h = ((v % F.lit(_MOD)) * F.lit(_MIX) + key) % F.lit(_MOD)
    h = (h * (F.shiftright(h, 7) % 65521 + 1) + key) % F.lit(_MOD)
    return (h * 48271 + F.shiftright(h, 11)) % F.lit(_MOD)


def _walk(x: Column, n: int, seed: int, passes: int, first_is_free: bool) -> Column:
    """``passes`` runs of the network, each but a free first one only while the number is outside 0..n-1."""
    a, b, _ = grid(n)
    long = lambda v: F.lit(v).cast("long")
    steps = F.flatten(
        F.array_repeat(
            F.array(
                *[
                    F.struct(long(key).alias("key"), F.lit(i % 2 == 0).alias("left"), F.lit(i == 0 and not first_is_free).alias("test"))
                    for i, key in enumerate(round_keys(seed))
                ]
            ),
            passes,
        )
    )
    start = F.struct(
        ((x - x % long(b)) / long(b)).cast("long").alias("l"), (x % long(b)).alias("r"), F.lit(False).alias("done")
    )

    def step(s: Column, k: Column) -> Column:
        mixed = _scramble(F.when(k["left"], s["r"]).otherwise(s["l"]), k["key"])
        moved = F.struct(
            F.when(k["left"], (s["l"] + mixed) % long(a)).otherwise(s["l"]).alias("l"),
            F.when(k["left"], s["r"]).otherwise((s["r"] + mixed) % long(b)).alias("r"),
            F.lit(False).alias("done"),
        )
        inside = s["done"] | (k["test"] & (s["l"] * long(b) + s["r"] < long(n)))
        return F.when(inside, F.struct(s["l"].alias("l"), s["r"].alias("r"), F.lit(True).alias("done"))).otherwise(moved)

    return F.aggregate(steps, start, step, lambda s: s["l"] * long(b) + s["r"])


def permute(df: DataFrame, row_no: str, out: str, n: int, seed: int = SEED) -> DataFrame:
    """Add ``out``: the permuted ``row_no``.

    A walk visits different cells outside 0..n-1, so no row needs more steps than there are such cells.  On a
    large grid they are a 1/sqrt(n) of all cells and 64 steps are never used up; a row still outside would raise an error.
    """
    if n > 1 << 52:
        raise ValueError("row numbers above 2^52 are not supported")
    n = max(n, 1)
    walks = min(grid(n)[2], 64)
    moved = df.withColumn(out, _walk(F.col(row_no), n, seed, 1, True))
    if walks:
        outside = F.col(out) >= F.lit(n)
        moved = moved.withColumn(out, F.when(outside, _walk(F.col(out), n, seed, walks, False)).otherwise(F.col(out)))
    failed = F.raise_error(F.lit("the cycle walk did not end")).cast("long")
    return moved.withColumn(out, F.when(F.col(out) < F.lit(n), F.col(out)).otherwise(failed))


def shard_rows(docs: DataFrame, shards: int = SHARDS, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard, row_no) for every row."""
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    keys = docs.select(
        F.col(id_col).alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).cast("long").alias("text_crc32")
    )
    numbered, n = number_rows(materialise(keys, "shard-keys"), ["doc_id", "text_crc32", "size"], "shard-rows")
    placed = permute(numbered, "row_no", "_p", n, seed)
    return placed.select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("rows").alias("law"),
        (F.col("_p") % shards).cast("int").alias("shard"),
        F.floor(F.col("_p") / F.lit(shards)).cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
        "row_no",
    )


def op10_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_rows(documents(spark, sf_dir))
