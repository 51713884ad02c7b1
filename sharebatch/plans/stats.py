"""Sizes of jobs' map output: one scan for all jobs, samples, history, or syntax."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sharebatch.operators.sharing import MAX_GROUP, WORD_BITS, by_signature, mask_words
from sharebatch.plans.costmodel import CostParams
from sharebatch.plans.grouping import JobStats, stats_from_pages
from sharebatch.plans.jobs import JobSpec

#: Distinct masks that come to the driver; more raise an error.
MAX_MASKS = 200_000


def tuple_size(job: JobSpec) -> Column:
    """Bytes of a job's tuple: its key as it is stored and a value of 8."""
    return (F.octet_length(F.expr(job.map.key).cast("string")) if job.map.key_type == "string" else F.lit(8)) + F.lit(8)


def signature_histogram(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """As ``mask_histogram`` for jobs of any keys and values, in one scan: tuples of different signatures are never shared,
    so each row counts once for each signature, with the bits of that signature's jobs and its own size."""
    everything = []
    for group in by_signature(jobs):
        held = {j.job_id for j in group}
        predicates = {j.job_id: j.predicate if j.job_id in held else F.lit(False) for j in jobs}
        masks = [m.alias(f"mask{i}") for i, m in enumerate(mask_words(jobs, predicates))]
        everything.append(F.struct(*masks, F.coalesce(tuple_size(group[0]), F.lit(8)).cast("bigint").alias("b")))
    kept = df.where(reduce(lambda a, b: a | b, [j.filter for j in jobs]))
    rows = kept.select(F.explode(F.array(*everything)).alias("x")).select("x.*")
    names = [c for c in rows.columns if c.startswith("mask")]
    rows = rows.where(reduce(lambda a, b: a | b, [F.col(n) != 0 for n in names]))
    return rows.groupBy(*names).agg(F.count("*").alias("tuples"), F.sum("b").alias("bytes"))


def file_bytes(df: DataFrame) -> float:
    """Bytes of the input as the scan's metadata gives them; nothing is read."""
    return float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def sample_files(df: DataFrame, share: float) -> tuple[DataFrame, float]:
    """Every k-th input file and the share of the bytes it holds; of a few files, rows by chance."""
    files = sorted(df.inputFiles())
    step = max(1, round(1 / share))
    if len(files) < 2 * step:
        return df.sample(fraction=share, seed=7), share
    picked = df.sparkSession.read.schema(df.schema).parquet(*files[::step])
    return picked, file_bytes(picked) / file_bytes(df)


def mask_histogram(df: DataFrame, jobs: list[JobSpec], size: Column | None = None, weight: Column | None = None) -> DataFrame:
    """(mask0 [, mask1 ...], tuples, bytes) of accepted tuples of one signature, in one scan.

    The union of any set of jobs is a sum over it.  ``weight``: rows that an input row stands for.
    """
    rows = masked(df, jobs, size, weight)
    names = [c for c in rows.columns if c.startswith("mask")]
    rows = rows.where(reduce(lambda a, b: a | b, [F.col(n) != 0 for n in names]))
    return rows.groupBy(*names).agg(F.sum("t").alias("tuples"), F.sum("b").alias("bytes"))


def masked(df: DataFrame, jobs: list[JobSpec], size: Column | None = None, weight: Column | None = None) -> DataFrame:
    """(mask0 [, mask1 ...], b, t): mask, bytes and tuples of every input row.  Rows that no job accepts stay: a filter on the
    masks would move below an aggregation that makes the rows, and patterns would be tested on what that takes in."""
    size = F.lit(8) if size is None else size
    weight = F.lit(1) if weight is None else weight
    masks = [m.alias(f"mask{i}") for i, m in enumerate(mask_words(jobs))]
    return df.select(*masks, (size * weight).cast("bigint").alias("b"), weight.cast("bigint").alias("t"))


def union_bytes(rows: DataFrame, jobs: list[JobSpec], sets: list[frozenset[int]]) -> dict[frozenset[int], float]:
    """Bytes of the unions of sets of job ids, summed in Spark over ``masked`` rows: one number for each set comes to the
    driver, however many distinct masks there are."""
    place = {j.job_id: i for i, j in enumerate(jobs)}
    wanted, out = list(dict.fromkeys(sets)), {}
    for at in range(0, len(wanted), MAX_GROUP):
        part = wanted[at : at + MAX_GROUP]
        sums = rows.agg(*[F.coalesce(F.sum(F.when(_any_bit({place[i] for i in ids}), F.col("b"))), F.lit(0)).alias(f"s{k}") for k, ids in enumerate(part)]).first()
        out |= {ids: float(sums[k]) for k, ids in enumerate(part)}
    return out


def _any_bit(places: set[int]) -> Column:
    words: dict[int, int] = {}
    for i in places:
        words[i // WORD_BITS] = words.get(i // WORD_BITS, 0) | 1 << i % WORD_BITS
    return reduce(lambda a, b: a | b, [F.col(f"mask{w}").bitwiseAND(F.lit(bits).cast("bigint")) != 0 for w, bits in words.items()])


def collect_histogram(hist: DataFrame, column: str = "bytes") -> dict[int, float]:
    """Mask (all words as one number) -> size.  Bounded by ``MAX_MASKS``."""
    rows = hist.limit(MAX_MASKS + 1).collect()
    if len(rows) > MAX_MASKS:
        raise ValueError("too many distinct masks for the driver; use a sharing degree instead")
    words = [c for c in hist.columns if c.startswith("mask")]
    return {sum(r[w] << (WORD_BITS * i) for i, w in enumerate(words)): float(r[column]) for r in rows}


def stats_from_histogram(hist: dict[int, float], jobs: list[JobSpec], input_bytes: float, p: CostParams, origin: str = "exact") -> list[JobStats]:
    pages = {j.job_id: sum(s for m, s in hist.items() if m >> i & 1) / p.page_bytes for i, j in enumerate(jobs)}
    return stats_from_pages(pages, input_bytes / p.page_bytes, p, origin)


def union_pages(hist: dict[int, float], jobs: list[JobSpec], p: CostParams):
    """Pages of the union of a set of job ids."""
    bit = {j.job_id: i for i, j in enumerate(jobs)}

    def of(ids: list[int]) -> float:
        wanted = sum(1 << bit[i] for i in ids)
        return sum(s for m, s in hist.items() if m & wanted) / p.page_bytes

    return of


def ratios(df: DataFrame, jobs: list[JobSpec], size: Column, input_bytes: Column | int) -> DataFrame:
    """(job_id, out_bytes) of all jobs in one scan."""
    sums = df.agg(*[F.coalesce(F.sum(F.when(j.predicate, size)), F.lit(0)).cast("bigint").alias(f"b{i}") for i, j in enumerate(jobs)])
    each = F.array(*[F.struct(F.lit(j.job_id).alias("job_id"), F.col(f"b{i}").alias("out_bytes")) for i, j in enumerate(jobs)])
    return sums.select(F.explode(each).alias("x")).select("x.*")


def sample_by_id(df: DataFrame, id_col: str, mod: int) -> DataFrame:
    """A deterministic share of the rows, for estimates.  At scale, sample files or row groups instead."""
    return df.where(F.pmod(F.col(id_col), F.lit(mod)) == 0)


def ratios_from_history(log: DataFrame) -> DataFrame:
    """Latest ratio per job label of a table (label, run_ts, out_ratio)."""
    return log.groupBy("label").agg(F.max_by("out_ratio", "run_ts").alias("out_ratio"))


def ratios_from_syntax(jobs: list[JobSpec], bounds: dict[str, tuple[float, float]], tuple_share: float) -> list[tuple[int, float]]:
    """Selectivity of range filters under uniform columns, times the share of a tuple in an input row; no scan."""
    from sharebatch.plans.containment import interval

    out = []
    for j in jobs:
        share = 1.0
        for c in j.map.where:
            found = interval(c)
            if found and found[0] in bounds:
                low, high = bounds[found[0]]
                inside = max(0.0, min(high, found[1][2]) - max(low, found[1][0]))
                share *= inside / (high - low) if high > low else 1.0
        out.append((j.job_id, share * tuple_share))
    return out
