"""Measures of a run or a plan."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from sharebatch.plans import costmodel as cm
from sharebatch.plans.costmodel import CostParams
from sharebatch.plans.grouping import JobStats


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString(mode))


def count_nodes(df: DataFrame, name: str) -> int:
    """Nodes of the physical plan whose name starts with ``name``."""
    return len(re.findall(rf"^[\s:+\-*()\d]*{name}\b", df._jdf.queryExecution().executedPlan().toString(), re.M))


def input_scans(df: DataFrame) -> int:
    return count_nodes(df, "FileScan") or count_nodes(df, "Scan")


def scan_share(stats: list[JobStats], p: CostParams) -> float:
    """Share of reading in the modelled time of separate runs: no scan sharing can save more."""
    rest = sum((p.g + 2 * s.passes) * s.ratio for s in stats)
    read = p.f * len(stats)
    return read / (read + rest)


def tag_overhead(hist_tuples: dict[int, float], jobs: int) -> float:
    """Bytes of tags: a flag and as many mask words as the jobs need, on each tuple."""
    words = -(-jobs // 63)
    return sum(hist_tuples.values()) * (1 + 8 * words)


def normalised(p: CostParams, stats: list[JobStats], input_pages: float, groups: list[list[int]], merged: list[float]) -> float:
    apart = cm.cost_separate(p, input_pages, [s.pages for s in stats])
    return sum(cm.cost_merged(p, input_pages, x) for x in merged) / apart if groups else 1.0


def gap(found: float, best: float) -> float:
    """Savings that a heuristic leaves, as a share of the best."""
    return (best - found) / best if best > 0 else 0.0
