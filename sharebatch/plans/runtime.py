"""From a batch of jobs to results: statistics, grouping, one plan per group, execution, log."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame

from sharebatch.operators.sharing import build_group
from sharebatch.plans import grouping as G
from sharebatch.plans.containment import fold_contained
from sharebatch.plans.costmodel import CostParams
from sharebatch.plans.jobs import JobSpec
from sharebatch.plans.stats import collect_histogram, file_bytes, mask_histogram, ratios_from_syntax, sample_files, signature_histogram, stats_from_histogram
from sharebatch.sources.sinks import noop

POLICIES = ("separate", "merge_all", "segments", "iterated", "gamma", "pass_class")


@dataclass
class Planned:
    grouping: G.Grouping
    stats: list[G.JobStats]
    histogram: dict[int, float]
    input_bytes: float


SOURCES = ("scan", "sample", "history", "syntax")


def batch_stats(
    df: DataFrame,
    jobs: list[JobSpec],
    p: CostParams,
    source: str,
    input_bytes: float,
    size: Column | None = None,
    sample_share: float = 0.05,
    ratios: dict[str, float] | None = None,
    bounds: dict[str, tuple[float, float]] | None = None,
) -> tuple[list[G.JobStats], dict[int, float]]:
    """Statistics of all jobs and the mask histogram, where there is one.

    ``scan`` reads the columns that filters and keys name; ``sample`` a share of the files; ``history`` (ratios by label) and
    ``syntax`` (range filters against column bounds) read nothing.
    """
    if source in ("scan", "sample"):
        part, share = (df, 1.0) if source == "scan" else sample_files(df, sample_share)
        found = collect_histogram(signature_histogram(part, jobs) if size is None else mask_histogram(part, jobs, size))
        histogram = {m: s / share for m, s in found.items()}
        return stats_from_histogram(histogram, jobs, input_bytes, p, "exact" if source == "scan" else "sample"), histogram
    if source == "history":
        share_of = {j.job_id: (ratios or {}).get(j.label, 1.0) for j in jobs}  # a job never seen may keep all of its input
    else:
        share_of = dict(ratios_from_syntax(jobs, bounds or {}, 1.0))
    return G.stats_from_pages({i: r * input_bytes / p.page_bytes for i, r in share_of.items()}, input_bytes / p.page_bytes, p, source), {}


def plan_batch(
    df: DataFrame,
    jobs: list[JobSpec],
    p: CostParams,
    policy: str = "iterated",
    gamma: float | None = None,
    size: Column | None = None,
    input_bytes: float | None = None,
    fold: bool = True,
    source: str = "sample",
    **about_source,
) -> Planned:
    """Statistics of all jobs from ``source``, input size from the files, then arithmetic on the driver."""
    if source not in SOURCES:
        raise ValueError(f"statistics come from one of {SOURCES}")
    if input_bytes is None:
        input_bytes = max(file_bytes(df), 1.0)
    stats, histogram = batch_stats(df, jobs, p, source, input_bytes, size, **about_source)
    folded = fold_contained(jobs) if fold and policy not in ("separate",) else {j.job_id: [j.job_id] for j in jobs}
    leads = [s for s in stats if s.job_id in folded]
    if policy == "separate":
        found = G.plan_separate(stats)
    elif policy == "merge_all":
        found = G.plan_merge_all(stats, p)
    elif policy == "segments":
        found = G.plan_segments(leads, p)
    elif policy == "gamma":
        found = G.plan_segments_iter(leads, p, 0.5 if gamma is None else gamma)
    elif policy == "pass_class":
        found = G.plan_pass_class_dp(leads, p)
    else:
        found = G.plan_segments_iter(leads, p)
    if policy not in ("separate", "merge_all"):
        found = G.Grouping([[k for i in g for k in folded[i]] for g in found.groups], found.savings, found.trace)
    return Planned(found, stats, histogram, input_bytes)


def run_groups(df: DataFrame, jobs: list[JobSpec], grouping: G.Grouping, strategy: str = "auto", combine: bool = True) -> DataFrame:
    """(job_id, key, agg) of all jobs: one plan, one scan for each group."""
    by_id = {j.job_id: j for j in jobs}
    return reduce(DataFrame.unionByName, [build_group(df, [by_id[i] for i in g], strategy, combine) for g in grouping.groups])


def run_concurrently(df: DataFrame, jobs: list[JobSpec], grouping: G.Grouping, sink=noop, workers: int = 4, combine: bool = True, strategy: str = "auto") -> list[tuple[int, float]]:
    """Groups as independent Spark jobs in scheduler pools of their own; (group, seconds)."""
    spark = df.sparkSession
    by_id = {j.job_id: j for j in jobs}

    def one(number: int) -> tuple[int, float]:
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"group-{number}")
        began = time.perf_counter()
        sink(build_group(df, [by_id[i] for i in grouping.groups[number]], strategy, combine))
        return number, time.perf_counter() - began

    with ThreadPoolExecutor(workers) as pool:
        return list(pool.map(one, range(len(grouping.groups))))


def run_in_turn(df: DataFrame, jobs: list[JobSpec], grouping: G.Grouping, strategy: str = "auto", combine: bool = True) -> float:
    """Seconds to run all groups one after another."""
    by_id = {j.job_id: j for j in jobs}
    began = time.perf_counter()
    for g in grouping.groups:
        noop(build_group(df, [by_id[i] for i in g], strategy, combine))
    return time.perf_counter() - began
