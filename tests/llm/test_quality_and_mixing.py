import collections

import pytest
from pyspark.sql import functions as F

from sharebatch.llm import mixing as M
from sharebatch.llm import quality as Q
from tests.llm.conftest import EDGE_ROWS, make


def _figures(t):
    text = t or ""
    words = [w for w in text.encode().split()]
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    times = collections.Counter(windows)
    covered = {i + k for i, w in enumerate(windows) if times[w] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if x.encode().strip()]
    return len(words), sum(len(w.decode()) for w in words), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered)


def test_figures_match_brute_force():
    for _, t, *_ in EDGE_ROWS + [(0, "a b c a b c d a b c", None, None), (0, "x y", None, None), (0, "# * | <é>\n\n# * | <é>", None, None)]:
        assert Q.figures((t or "").encode()) == _figures(t)


def test_judge_edge_cases(edge, empty):
    got = {(r["doc_id"], r["n_words"], r["base_failed"]) for r in Q.judge_documents(edge).collect()}
    assert {(1, 0, True), (2, 0, True), (6, 60001, False)} <= got
    assert Q.judge_documents(edge).count() == len(EDGE_ROWS)
    assert Q.judge_documents(empty).count() == 0 and Q.keep_good(empty).count() == 0
    assert Q.keep_good(edge).columns == edge.columns


def test_bad_host_takes_its_documents_and_small_host_is_shrunk(spark):
    good = " ".join(f"w{i}" for i in range(60))
    rows = [(i, good, None, "clean") for i in range(300)] + [(1000 + i, "short", None, "bad") for i in range(200)]
    rows += [(2000 + i, good, None, "bad") for i in range(20)] + [(3000, "short", None, "tiny"), (3001, good, None, "tiny")]
    kept = {r["doc_id"] for r in Q.judge_documents(make(spark, rows)).where("kept").collect()}
    assert kept == {i for i in range(300)} | {3001}
    assert {r["doc_id"] for r in Q.keep_good(make(spark, rows)).collect()} == kept


def test_beta_prior_bounds():
    a, b = Q.beta_prior(0.2, 0.0)
    assert a / (a + b) == pytest.approx(0.2) and a + b == pytest.approx(Q.MAX_STRENGTH)
    a, b = Q.beta_prior(None, None)
    assert a > 0 and b > 0


def _fill(sizes, weights, budget, cap):
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    top = {s: cap * sizes[s] for s in names}
    target, open_, left = {}, set(names), budget * sum(sizes.values())
    while open_:
        total = sum(w[s] for s in open_)
        over = [s for s in open_ if left * w[s] / total > top[s]]
        if not over:
            target |= {s: left * w[s] / total for s in open_}
            break
        for s in over:
            target[s] = top[s]
            left -= top[s]
            open_.discard(s)
    return target


def _check_mix(df, rows):
    got = M.mix(df).collect()
    assert len(got) == len(rows)
    sizes = collections.Counter()
    for _, t, _, s in rows:
        sizes[s] += len((t or "").encode().split())
    target = _fill(sizes, M.WEIGHTS, M.BUDGET, M.MAX_EPOCHS)
    taken = collections.Counter()
    for r in got:
        assert r["source_size"] == sizes[r["source"]]
        assert r["target"] == pytest.approx(target[r["source"]], abs=1e-6)
        assert 0 <= r["taken"] <= 2 * r["size"]
        taken[r["source"]] += r["taken"]
    for s, t in target.items():
        assert abs(taken[s] - t) <= 0.5 + 1e-6
    return got


def test_mix_matches_water_filling(spark, edge, empty, sf):
    _check_mix(edge, EDGE_ROWS)
    assert M.mix(empty).count() == 0
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r["doc_id"], r["text"], r["lang"], r["source"]) for r in docs.collect()]
    first = _check_mix(docs, rows)
    again = M.mix(docs.repartition(7)).collect()
    key = lambda r: (r["doc_id"], r["taken"])
    assert sorted(map(key, first)) == sorted(map(key, again))  # reruns agree


def test_capped_sources_reshare(spark):
    rows = [(i, "w " * 10, None, "a") for i in range(5)] + [(100 + i, "w " * 10, None, "b") for i in range(200)] + [(1000 + i, "w " * 10, None, "c") for i in range(50)]
    got = {r["source"]: r["target"] for r in _check_mix(make(spark, rows), rows)}
    assert got["a"] == 100.0 and got["c"] == 1000.0  # both at their caps


def test_mixed_documents_are_the_mix(edge, empty):
    plan = {r["doc_id"]: r for r in M.mix(edge.where("doc_id <> 5")).collect()}
    out = M.mixed_documents(edge.where("doc_id <> 5"), length_col="n_chars")
    assert out.columns == edge.columns
    words = collections.Counter()
    for r in out.collect():
        words[r["doc_id"]] += len(r["text"].encode().split())
        assert r["n_chars"] == len(r["text"])
    assert {i: r["taken"] for i, r in plan.items() if r["taken"]} == dict(words)
    assert M.mixed_documents(empty).count() == 0


def test_word_count(edge):
    got = edge.select("doc_id", M.word_count(F.col("text")).alias("n")).collect()
    assert sorted((r["n"] for r in got)) == sorted(len((t or "").encode().split()) for _, t, *_ in EDGE_ROWS)
