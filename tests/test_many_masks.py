"""Series with more distinct masks than the driver takes."""

import random

import pytest
from pyspark.sql import functions as F

from sharebatch.plans import catalog, metrics
from sharebatch.plans import catalog_planning as C
from sharebatch.plans import grouping as G
from sharebatch.plans import stats as St
from sharebatch.plans import workloads as W


@pytest.fixture
def few_masks(monkeypatch):
    monkeypatch.setattr(St, "MAX_MASKS", 10)


def _histogram(spark, sf, name):
    jobs, stats, hist, n_bytes = C.stats_of(spark, sf, name)
    return jobs, stats, St.union_pages(hist, jobs, C.P), n_bytes / C.P.page_bytes


def test_unions_are_those_of_the_histogram(spark):
    df = spark.createDataFrame([("abc", 3), ("bcd", 1), ("x", 9), ("cz", 2)], "word string, c long")
    jobs = [W.word_job(i + 1, p) for i, p in enumerate(["a", "b", "c", *["q"] * 60, "d", "z"])]
    hist = St.collect_histogram(St.mask_histogram(df, jobs, F.octet_length("word"), F.col("c")))
    sets = [frozenset(x) for x in ([1], [2, 64], [3, 65], [64], [65, 10], [10], range(1, 66))] + [frozenset([i]) for i in range(1, 66)] + [frozenset([1, i]) for i in range(2, 66)]
    got = St.union_bytes(St.masked(df, jobs, F.octet_length("word"), F.col("c")), jobs, sets)
    assert set(got) == set(sets)
    for ids in sets:
        wanted = sum(1 << i - 1 for i in ids)
        assert got[ids] == sum(s for m, s in hist.items() if m & wanted)
    assert got[frozenset([64])] == 3 and got[frozenset([10])] == 0 and got[frozenset(range(1, 66))] == 16


def test_random_series_with_more_masks_than_the_driver_takes(spark, sf, few_masks):
    rows = catalog.queries()["random_series"](spark, sf).collect()
    assert {r["band"] for r in rows} >= {"any", "small"} and len(rows) % 6 == 0
    St.MAX_MASKS = 10**6
    _, stats, _, pages = _histogram(spark, sf, "G5")
    size = {s.job_id: s.pages for s in stats}
    picked = random.Random(3).sample(list(W.ratio_series("G5")), 16)
    drawn = G.stats_from_pages({i + 1: size[j.job_id] for i, j in enumerate(picked)}, pages, C.P)
    want = (metrics.scan_share(drawn, C.P), G.evaluate(G.plan_merge_all(drawn, C.P), drawn, C.P, pages), G.evaluate(G.plan_segments_iter(drawn, C.P), drawn, C.P, pages))
    got = next(r for r in rows if r["band"] == "any" and r["seed"] == 3)
    assert (got["scan_share"], got["merge_all"], got["iterated"]) == tuple(round(x, 6) for x in want)


def test_patterns_are_tested_on_distinct_words(spark, sf):
    with C.MaskedWords(spark, sf, ("G4",)) as words:
        jobs = words.jobs
    tree = metrics.plan_text(St.masked(C._words(spark, sf), jobs), "extended").split("== Optimized Logical Plan ==")[1].split("== Physical Plan ==")[0]
    assert ["RLIKE" in line for line in tree.strip().split("\n")] == [True, False, False, False]


def test_policies_with_more_masks_than_the_driver_takes(spark, sf, few_masks):
    rows = {(r["series"], r["policy"]): r for r in catalog.queries()["policies_by_series"](spark, sf).collect()}
    assert len(rows) == 48
    St.MAX_MASKS = 10**6
    _, stats, union, pages = _histogram(spark, sf, "G5")
    for policy, found in (("iterated", G.plan_segments_iter(stats, C.P)), ("merge_all", G.plan_merge_all(stats, C.P))):
        want = (round(G.evaluate(found, stats, C.P, pages), 6), round(G.evaluate(found, stats, C.P, pages, "actual", union=union), 6))
        assert (rows["G5", policy]["scan_only"], rows["G5", policy]["with_output"]) == want
