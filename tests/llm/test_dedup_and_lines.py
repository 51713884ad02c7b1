import collections
import hashlib
import random

from pyspark.sql import functions as F

from sharebatch.llm import exact_dedup as X
from sharebatch.llm import line_dedup as L
from tests.llm.conftest import EDGE_ROWS, make


def _norm(t):
    return (t or "").encode().lower()


def _want_dedup(rows):
    groups = collections.defaultdict(list)
    for i, t, *_ in rows:
        groups[_norm(t)].append(i)
    out = []
    for i, t, *_ in rows:
        ids = groups[_norm(t)]
        keep = max((x for x in ids if x is not None), default=None)
        out.append((i, keep, len(ids), i == keep, hashlib.sha256(_norm(t)).hexdigest()))
    return out


def _rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def test_exact_dedup_edge_cases(edge, empty):
    assert _rows(X.exact_dedup(edge)) == sorted(_want_dedup(EDGE_ROWS), key=str)
    assert X.exact_dedup(empty).count() == 0


def test_exact_dedup_random_and_shuffled_lookup(spark):
    r = random.Random(1)
    texts = [r.choice(["Abc", "abc", "aBc d", "É", "é", "x"]) * r.randint(1, 3) for _ in range(300)] + ["hot"] * 200
    rows = [(i, t, None, None) for i, t in enumerate(texts)]
    df = make(spark, rows)
    want = sorted(_want_dedup(rows), key=str)
    assert _rows(X.exact_dedup(df)) == want
    assert _rows(X.exact_dedup(df, broadcast_cells=0)) == want  # the filter joined by a shuffle


def test_bloom_filter_has_no_false_negative(spark):
    rows = spark.range(2000).select(F.xxhash64(F.col("id") % 1500).alias("h"))
    cells = X.filter_cells(2000)
    marked = X.look_up(rows, "h", X.repeated_cells(rows, "h", cells), cells, "f", 2000)
    by = {r["h"]: (r["n"], r["f"]) for r in marked.groupBy("h").agg(F.count("*").alias("n"), F.min(F.col("f").cast("int")).alias("f")).collect()}
    assert all(f == 1 for n, f in by.values() if n > 1)
    assert sum(f for n, f in by.values() if n == 1) < 100


def test_drop_copies_keeps_one_row_and_all_columns(edge, empty):
    kept = X.drop_copies(edge)
    assert kept.columns == edge.columns
    got = collections.Counter(_norm(r["text"]) for r in kept.collect())
    assert set(got.values()) == {1} and set(got) == {_norm(t) for _, t, *_ in EDGE_ROWS}
    assert {r["doc_id"] for r in kept.collect()} >= {3, 5, 6}
    assert X.drop_copies(empty).count() == 0


def _want_lines(rows, least):
    df = collections.Counter()
    for _, t, *_ in rows:
        df.update({x.strip().lower() for x in (t or "").encode().split(b"\n")} - {b""})
    out = []
    for i, t, *_ in rows:
        lines = (t or "").encode().split(b"\n")
        stay = [x for x in lines if df[x.strip().lower()] < least]
        out.append((i, len(lines), len(lines) - len(stay), hashlib.sha256(b"\n".join(stay)).hexdigest()))
    return sorted(out, key=str)


def _got_lines(df):
    return _rows(df.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text").cast("binary"), 256)))


def test_line_dedup_matches_brute_force(spark, edge, empty):
    assert _got_lines(L.drop_frequent_lines(edge, min_docs=2)) == _want_lines(EDGE_ROWS, 2)
    assert L.drop_frequent_lines(empty).count() == 0
    r = random.Random(2)
    rows = [(i, "\n".join(r.choice([" Spam ", "spam", "ok", "", "é É", f"own {i}", "rare"]) for _ in range(r.randint(1, 9))), None, None) for i in range(120)]
    for limit in (L.BROADCAST_KEYS, 0):  # keys broadcast, and joined
        assert _got_lines(L.drop_frequent_lines(make(spark, rows), min_docs=10, broadcast_keys=limit)) == _want_lines(rows, 10)


def test_runs_are_levelled_and_merge_anti_join(spark):
    store = L.LineRuns(spark, fanout=2)
    for b in range(5):
        store.add(spark.createDataFrame([(bytes([b]), 1), (b"all", 1)], "key binary, n long"))
    assert [len(level) for level in store.levels] == [1, 0, 1]
    assert [bytes(r["key"]) for r in store.frequent(5).collect()] == [b"all"]
    fresh = store.novel(spark.createDataFrame([(b"all",), (b"new",), (bytes([3]),)], "key binary"))
    assert [bytes(r["key"]) for r in fresh.collect()] == [b"new"]
