"""Repeated ids with different texts, hot keys beyond the broadcast bounds, runs that carry the result."""

import random

from pyspark.sql import functions as F

from sharebatch.llm import common as C
from sharebatch.llm import exact_dedup as X
from sharebatch.llm import language as G
from sharebatch.llm import line_dedup as L
from sharebatch.llm import ngram_join as J
from sharebatch.llm.components import components
from tests.llm.conftest import make
from tests.llm.test_dedup_and_lines import _got_lines, _want_lines
from tests.llm.test_ngram_join import brute


def _words(seed, n=80):
    r = random.Random(seed)
    return [f"w{r.randrange(10**6)}" for _ in range(n)]


def test_one_id_with_two_texts_joins_their_links(spark):
    a, b = _words(1), _words(2)
    rows = [(1, " ".join(a), None, "s"), (1, " ".join(b), None, "s"), (2, " ".join([*a, "x"]), None, "s"), (3, " ".join([*b, "y"]), None, "s"), (4, " ".join(_words(3)), None, "s")]
    rows += [(None, " ".join([*b, "z"]), None, "s"), (None, " ".join(_words(5)), None, "s"), (4, None, None, "s")]
    got = sorted(((r["doc_id"], r["component_id"]) for r in J.near_components(make(spark, rows)).collect()), key=str)
    assert got == sorted([(1, 1), (1, 1), (2, 1), (3, 1), (4, 4), (4, 4), (None, 1), (None, None)], key=str)


def test_groups_beyond_the_broadcast_bound(spark):
    rows = spark.range(1000).select(F.when(F.col("id") < 700, 0).otherwise(F.col("id")).alias("k"), "id").withColumn("k", F.when(F.col("id") == 999, None).otherwise(F.col("k")))
    groups = C.materialise(rows.groupBy("k").agg(F.count("*").alias("n")), "groups")
    for small in (10_000, 0):
        got = C.join_groups(rows, "k", groups, "n", 1000, small).groupBy("n").agg(F.count("*").alias("rows")).collect()
        assert {r["n"]: r["rows"] for r in got} == {700: 700, 1: 300}


def test_copies_beyond_the_broadcast_bound(spark, monkeypatch, edge):
    want = sorted(map(str, X.drop_copies(edge).collect()))
    monkeypatch.setattr(X, "BROADCAST_GROUPS", 0)
    assert sorted(map(str, X.drop_copies(edge).collect())) == want


def test_each_batch_merge_joins_the_sorted_runs(spark):
    r = random.Random(4)
    rows = [(i, "\n".join(r.choice(["spam", "Spam ", "ok", f"own {i}"]) for _ in range(6)), None, None) for i in range(160)]
    keys = L._keys_of_batches(make(spark, rows).repartition(4), "text", 1, 4)
    batch = lambda b: keys.where(F.col("batch") == b).groupBy("key").agg(F.count("*").alias("n"))
    store = L.LineRuns(spark)
    for b in range(3):
        store.add(batch(b))
    with L._sorted_scans(spark):
        plan = store._meet(batch(3))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("SortMergeJoin") == len(store.runs) == 2  # two of the three were merged
    assert plan.count("Exchange hashpartitioning") == 1 and plan.count("Sort [") == 1  # the batch alone; runs are bucketed and sorted
    held = [{bytes(x["key"]) for x in run.collect()} for run in store.runs]
    assert sum(map(len, held)) == len(set.union(*held))  # no key is in two runs
    store.add(batch(3))
    assert len(store.levels[0]) == 2 and len(store.levels[1]) == 1
    whole = {bytes(x["key"]) for x in store.frequent(10).collect()}
    assert {L._hash(b"spam"), L._hash(b"ok")} == whole
    store.levels = [[], []]
    assert store.frequent(10).count() == 0  # without the runs nothing is known to be a repeat
    store.close()
    assert _got_lines(L.drop_frequent_lines(make(spark, rows).repartition(4))) == _want_lines(rows, 10)


def test_a_letter_anywhere_counts():
    assert G.words_of("10 m²") == ["m"]
    assert G.words_of("²x³y 12_3") == ["x", "y"]
    assert G.words_of("² 10 _") == []


def test_pairs_near_the_threshold_all_link(spark, monkeypatch):
    """Small edits of few long texts: many pairs lie just inside or outside the threshold and pairs must share many keys."""
    monkeypatch.setattr(J, "MAX_STARS", 0)
    r = random.Random(11)
    bases = [_words(seed, n) for seed, n in ((1, 60), (2, 120), (3, 200))]
    rows = []
    for d in range(150):
        words = list(r.choice(bases))
        for _ in range(r.randint(0, 8)):
            i = r.randrange(len(words))
            words[i : i + 1] = [f"v{r.randrange(3000)}"]
        rows.append((d, " ".join(words)))
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in J.near_components(spark.createDataFrame(rows, "doc_id long, text string"), width=5, percent=80).collect()}
    assert got == brute(rows, 5, 80)


def test_components_by_rounds_and_in_one_task(spark):
    r = random.Random(3)
    pairs = [(r.randrange(400), r.randrange(400)) for _ in range(260)] + [(i, i + 1) for i in range(500, 560)] + [(7, 7)]
    df = spark.createDataFrame(pairs, "a long, b long")
    solved = [sorted((x["node"], x["root"]) for x in components(df, small=small).collect()) for small in (0, 1000)]
    assert solved[0] == solved[1] and (559, 500) in solved[0]
    assert components(df.limit(0)).count() == 0
