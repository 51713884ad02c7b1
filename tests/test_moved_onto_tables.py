"""Queries that once made their data up."""

import duckdb
import pytest
from pyspark.errors import AnalysisException

from sharebatch.plans import catalog


def check(spark, sf, name):
    """Rows of the SQL, and none without the given tables."""
    con = duckdb.connect()
    for t in ("documents", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = catalog.queries()[name](spark, sf)
    result = con.execute(catalog.oracles()[name])
    want = [dict(zip([d[0] for d in result.description], r, strict=True)) for r in result.fetchall()]
    got = [r.asDict() for r in df.collect()]
    by = lambda r: sorted(map(str, r.items()))
    assert sorted(got, key=by) == sorted(want, key=by) and got
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        catalog.queries()[name](spark, f"{sf}/none")
    return got


def test_contained_jobs(spark, sf):
    rows = check(spark, sf, "contained_jobs")
    assert {(r["lead"], r["job_id"]) for r in rows} == {(2, 1), (2, 2)} and all(r["tuples"] == r["shared"] > 0 for r in rows)


def test_gamma_syntax(spark, sf):
    rows = {r["pair"]: (r["gamma"], r["measured"]) for r in check(spark, sf, "gamma_syntax")}
    assert rows["E5"] == (0.0, 0.0) and rows["E6"] == (1.0, 1.0) and rows["E2"][0] == 0.5 and 0 < rows["E2"][1] < 1


def test_money_saved(spark, sf):
    (row,) = check(spark, sf, "money_saved")
    assert (row["hours"], row["usd"]) == (8000, 800) and 0 < row["saved"] < 800


def test_noncontiguous_gap(spark, sf):
    (row,) = check(spark, sf, "noncontiguous_gap")
    assert row["contiguous"] + 0.1 < row["unrestricted"] == row["pass_class"]
