"""All queries of the library."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from sharebatch.plans import catalog_planning, catalog_relational, catalog_sharing, catalog_stream  # noqa: F401  they register
from sharebatch.plans.registry import ORACLES, QUERIES, Query


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalog_sharing.auto_mixed(spark, sf_dir)


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracles() -> dict[str, str]:
    return dict(ORACLES)
