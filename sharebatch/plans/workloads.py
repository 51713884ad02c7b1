"""Job series and pairs of the experiments, over the given tables."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.functions.text import tokens
from sharebatch.plans.jobs import JobBatch, JobSpec, MapSpec, Matches, ReduceSpec
from sharebatch.sources.tables import table

# The patterns of the filtered word count series.
SERIES = {
    "W1": ["^....$", "e.*r", "^t", "th"],
    "W2": ["a", "^[a-g]", "^.[aeiou]", "h"],
    "H1": ["u", "^e", "d", "^....$", "e.*r", "^t", "th", "[nr]$", "s", "e.*e", "e.*n", "^.{1,3}$", "[est]$", "r", "i", "a"],
    "H2": ["h", "^[b-n]", "^[n-z]", "^[aeiou]", "^.{1,4}$", "t", "^[^e]*$", "^.[hnr]", "^[a-m]", "n", "[st]", "^.{6,}$", "[aou]", "^[^t]*$", "^.{5,}$", "^[e-t]"],
    "H3": ["[hl]", "^.[hnr]", "^[a-m]", "n", "[io]", "[st]", "^.{6,}$", "^[^n]*$", "[aou]", "e", "^[^t]*$", "^.{5,}$", "[rn]", "^[e-t]", "[ri]", "[ns]"],
    "G2": ["th.*e", "^..$", "re", "in", "^...$", "l", "[,.]$", "^e", "^t", "s", "^[t-z]", "e.*n", "[aeiou]$", "^[h-s]", "a", "[aeiou][aeiou]"],
    "G3": ["^y", "^k", "^z", "^g", "z$", "^f", "g$", "x", "q", "u$", "^l", "er$", "at", "t$", "c", "^o"],
    "G4": ["^g", "l$", "z$", "^m", "f$", "v", "er$", "s$", "ou", "^[A-Z]", "in", "t.*n", "e.*r", "^[n-z]", "^.{6,}$", "^.{5,}$"],
    "LOW": ["^[a-d]", "^[e-h]", "^[i-l]", "^[m-p]", "^[q-t]", "^[u-z]", "^[A-Z]", "^[^a-zA-Z]"],
}
SERIES["G1"] = SERIES["H2"]
SERIES["G5"] = list(dict.fromkeys(SERIES["G1"] + SERIES["G2"] + SERIES["G3"] + SERIES["G4"])) + ["e", "n$", "^th", "er", "r", "o", "i"]


def word_job(job_id: int, pattern: str) -> JobSpec:
    """Words that match, counted per word."""
    return JobSpec(job_id, pattern, MapSpec("word", "1", (Matches("word", pattern),)), ReduceSpec("count"), "tokens")


def ratio_series(name: str, seed: int | None = None, n: int = 16) -> JobBatch:
    """A fixed series, or with a seed ``n`` patterns drawn from all of them."""
    patterns = SERIES[name] if seed is None else random.Random(seed).sample(SERIES["G5"], n)
    return JobBatch.of([word_job(i + 1, p) for i, p in enumerate(patterns)])


CENTS = "CAST(ROUND(l_extendedprice * 100) AS BIGINT)"
_A = ("l_linenumber", "int")
_C = ("CAST(l_quantity AS INT)", "int")
_FLAG = ("l_returnflag", "string")


def _job(job_id: int, key: tuple[str, str], where: tuple[str, ...], aggregate: str, label: str = "") -> JobSpec:
    return JobSpec(job_id, label or f"{aggregate} by {key[0]}", MapSpec(key[0], CENTS, where, key[1]), ReduceSpec(aggregate), "lineitem")


def example_pair(name: str) -> list[JobSpec]:
    """Pairs over lineitem, one for each kind of sharing."""
    return {
        "E1": [_job(1, _A, ("l_quantity > 10",), "sum"), _job(2, _C, ("l_linenumber = 3",), "avg")],
        "E2": [
            _job(1, _A, ("l_linenumber > 2", "l_linenumber < 6"), "sum"),
            _job(2, _A, ("l_extendedprice > 40000", "l_quantity < 35"), "avg"),
        ],
        "E3": [_job(1, _C, ("l_quantity > 10",), "sum"), _job(2, _A, ("l_quantity > 10",), "avg")],
        "E3k": [_job(1, _C, ("l_quantity > 10",), "sum"), _job(2, _C, ("l_quantity > 10",), "avg")],
        "E4": [_job(1, _A, ("l_quantity > 10", "l_linenumber < 5"), "sum"), _job(2, _A, ("l_quantity > 10", "l_quantity < 40"), "avg")],
        "E5": [_job(1, _C, ("l_quantity > 30",), "sum"), _job(2, _C, ("l_quantity > 20",), "avg")],
        "E6": [_job(1, _A, ("l_quantity > 10",), "sum"), _job(2, _FLAG, ("l_quantity > 10",), "sum")],
    }[name]


def mixed_batch() -> list[JobSpec]:
    """Jobs of all kinds together, for the automatic choice of plans."""
    out, number = [], 1
    for name in ("E1", "E2", "E3", "E4", "E5", "E6"):
        for j in example_pair(name):
            out.append(JobSpec(number, f"{name}.{j.job_id}", j.map, j.reduce, j.source))
            number += 1
    return out


def wide_batch(n: int) -> list[JobSpec]:
    """Sums per line number under ``n`` price floors."""
    return [_job(i + 1, _A, (f"l_extendedprice > {1000 * i}",), "sum", f"price above {1000 * i}") for i in range(n)]


def input_of(spark: SparkSession, sf_dir: str, source: str) -> DataFrame:
    return tokens(table(spark, sf_dir, "documents")) if source == "tokens" else table(spark, sf_dir, source)


def wordcount(df: DataFrame, text_col: str = "text") -> DataFrame:
    return tokens(df, text_col).groupBy("word").agg(F.count("*").alias("cnt"))


def arrival_jobs(events: DataFrame, interval: str) -> DataFrame:
    """Requests of an arrival log by collection window; the request's template is its type."""
    at = F.col("ts").cast("timestamp")
    return events.select("event_id", F.window(at, interval)["start"].cast("timestamp_ntz").alias("window_start"), "event_type", "user_id")
