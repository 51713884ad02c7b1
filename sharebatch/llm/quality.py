"""Host-level quality rules.

Every document gets its base figures and a base verdict.  Failures are summed by host, the host's failure
rate is shrunk towards the mean of all hosts by a beta prior whose parameters come from the hosts' rates
(method of moments), and a host whose shrunk rate is above ``max_rate`` takes all its documents with it.

Defined cases: a null text has no words and fails; a null host is one host of its own; with one host, or
hosts of equal rates, the prior is as strong as ``max_strength`` allows; an empty table gives an empty result;
repeated rows count as often as they occur; other columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StructField, StructType

from sharebatch.llm.arrow import claim, slices_of_bytes, texts
from sharebatch.llm.common import documents, join_groups, materialise

MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
MAX_RATE = 0.5
MAX_STRENGTH = 10_000.0
_FIGURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
_SYMBOLS = b"#*$%&|<>"


def repeat_words(words: list[bytes]) -> int:
    """Words that lie in a 3-word window found at least twice."""
    if len(words) < 4:
        return 0
    ids: dict[bytes, int] = {}
    w = np.fromiter((ids.setdefault(x, len(ids)) for x in words), np.int64, len(words))
    if len(ids) == len(words):
        return 0
    pairs = w[:-1] * len(ids) + w[1:]
    if len(ids) > 1_000_000:  # the product of three would not fit in 64 bits
        pairs = np.unique(pairs, return_inverse=True)[1].astype(np.int64)
    windows = pairs[:-1] * len(ids) + w[2:]
    _, where, counts = np.unique(windows, return_inverse=True, return_counts=True)
    twice = counts[where.ravel()] > 1
    covered = np.zeros(len(words), bool)
    for shift in range(3):
        covered[shift : shift + len(twice)] |= twice
    return int(covered.sum())


def figures(text: bytes) -> tuple[int, int, int, int, int]:
    words = text.split()
    lines = [x for x in text.split(b"\n") if x.strip()]
    return (
        len(words),
        len(b"".join(words).decode("utf-8", "replace")),
        len(text) - len(text.translate(None, _SYMBOLS)),
        len(lines) - len(set(lines)),
        repeat_words(words),
    )


def _map_figures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    claim("quality")
    for batch in slices_of_bytes(batches, "text"):
        rows = np.array([figures(t) for t in texts(batch)], np.int64).reshape(-1, len(_FIGURES))
        columns = [pa.array(rows[:, i]) for i in range(len(_FIGURES))]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("host"), *columns], ["doc_id", "host", *_FIGURES])


def host_of_url(column: str):
    """Host of a URL column, for tables that carry addresses instead of sources."""
    return F.parse_url(F.col(column), F.lit("HOST"))


def beta_prior(mean: float | None, variance: float | None, max_strength: float = MAX_STRENGTH) -> tuple[float, float]:
    """Method of moments; strength is kept within 1 .. ``max_strength``."""
    mean = min(max(mean if mean is not None else 0.5, 1e-6), 1 - 1e-6)
    strength = max_strength if not variance or variance <= 0 else mean * (1 - mean) / variance - 1
    strength = min(max(strength, 1.0), max_strength)
    return mean * strength, (1 - mean) * strength


def _shrunk(hosts: DataFrame) -> DataFrame:
    """(host, n, host_rate) from the counts (host, n, bad), by a beta prior fitted to all hosts."""
    hosts = materialise(hosts.withColumn("rate", F.col("bad") / F.col("n")), "hosts")
    moments = hosts.agg(F.avg("rate").alias("mean"), F.var_pop("rate").alias("var")).first()  # two numbers
    alpha, beta = beta_prior(moments["mean"], moments["var"])
    return hosts.select("host", "n", ((F.col("bad") + F.lit(alpha)) / (F.col("n") + F.lit(alpha + beta))).alias("host_rate"))


def _by_host(base: DataFrame) -> DataFrame:
    return base.groupBy("host").agg(F.count("*").alias("n"), F.sum(F.col("base_failed").cast("long")).alias("bad"))


def judge_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", max_rate: float = MAX_RATE) -> DataFrame:
    """(doc_id, host, figures, base_failed, host_rate, kept) for every row."""
    wanted = docs.select(F.col(id_col).alias("doc_id"), F.col(host_col).cast("string").alias("host"), F.col(text_col).alias("text"))
    kind = dict(wanted.dtypes)["doc_id"]
    schema = f"doc_id {kind}, host string, " + ", ".join(f"{x} long" for x in _FIGURES)
    failed = (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MAX_REPEAT_PERCENT)
    base = materialise(wanted.mapInArrow(_map_figures, schema).withColumn("base_failed", failed), "quality")
    shrunk = _shrunk(_by_host(base))
    total = shrunk.agg(F.sum("n")).first()[0] or 0
    joined = join_groups(base, "host", shrunk, "n", total).drop("n")
    return joined.withColumn("kept", ~F.col("base_failed") & (F.col("host_rate") <= max_rate))


def _flag(text_col: str, names: tuple[str, ...], flag: str):
    """The columns ``names`` and the base verdict."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("quality")
        for batch in slices_of_bytes(batches, text_col):
            rows = [figures(t) for t in texts(batch, text_col)]
            failed = pa.array([r[0] < MIN_WORDS or r[4] * 100 > r[0] * MAX_REPEAT_PERCENT for r in rows], pa.bool_())
            yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in names], failed], [*names, flag])

    return run


def keep_good(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", max_rate: float = MAX_RATE) -> DataFrame:
    """The documents that stay, all columns.

    Two passes over the texts, one for the hosts' rates and one for the verdicts, so that no text is shuffled and every row has the
    verdict of its own text and host, whatever its id.
    """
    sized = docs.select(F.col(host_col).cast("string").alias("host"), F.col(text_col).alias("text"))
    base = sized.mapInArrow(_flag("text", ("host",), "base_failed"), "host string, base_failed boolean")
    shrunk = _shrunk(_by_host(base))
    total = shrunk.agg(F.sum("n")).first()[0] or 0
    tag = uuid.uuid4().hex[:8]
    flag, host, size, rate = (f"_{x}{tag}" for x in ("failed", "host", "size", "rate"))
    names = tuple(docs.columns)
    fields = StructType([*docs.schema.fields, StructField(flag, BooleanType())])
    judged = docs.mapInArrow(_flag(text_col, names, flag), fields).where(f"NOT {flag}").withColumn(host, F.col(host_col).cast("string"))
    verdicts = shrunk.select(F.col("host").alias(host), F.col("n").alias(size), F.col("host_rate").alias(rate))
    return join_groups(judged, host, verdicts, size, total).where(F.col(rate) <= max_rate).select(*names)


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_documents(documents(spark, sf_dir)).select("doc_id", *_FIGURES, "base_failed", "kept")


OP2_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rk, doc_id, source, coalesce(text, '') AS text FROM documents
), w AS (
  SELECT rk, doc_id, source, text, list_filter(string_split_regex(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM d
), windows AS (
  SELECT rk, j, count(*) OVER (PARTITION BY rk, a, b, c) AS times
  FROM (SELECT rk, j, words[j] AS a, words[j + 1] AS b, words[j + 2] AS c
        FROM (SELECT rk, words, unnest(range(1, len(words) - 1)) AS j FROM w WHERE len(words) > 2))
), covered AS (
  SELECT rk, count(DISTINCT j + k) AS n FROM windows, (VALUES (0), (1), (2)) AS s(k) WHERE times > 1 GROUP BY rk
), base AS (
  SELECT doc_id, source, len(words)::BIGINT AS n_words,
         coalesce(list_sum(list_transform(words, lambda x: length(x))), 0)::BIGINT AS word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
         coalesce(covered.n, 0)::BIGINT AS n_repeat_words
  FROM (SELECT *, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM w) AS l
  LEFT JOIN covered USING (rk)
), judged AS (
  SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM base
), hosts AS (
  SELECT source, count(*) AS n, sum(base_failed::INT) AS bad, sum(base_failed::INT) / count(*) AS rate FROM judged GROUP BY source
), moments AS (
  SELECT least(greatest(avg(rate), 1e-6), 1 - 1e-6) AS mean, var_pop(rate) AS var FROM hosts
), prior AS (
  SELECT mean, least(greatest(CASE WHEN var > 0 THEN mean * (1 - mean) / var - 1 ELSE 10000.0 END, 1.0), 10000.0) AS strength FROM moments
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND (bad + mean * strength) / (n + strength) <= 0.5 AS kept
FROM judged JOIN hosts ON judged.source IS NOT DISTINCT FROM hosts.source, prior
"""
