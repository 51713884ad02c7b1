import itertools
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from sharebatch.llm import language as G
from tests.llm.conftest import EDGE_ROWS


def test_forward_backward_is_exact_for_any_block_size():
    r = np.random.default_rng(0)
    field = G.ChainField(["a", "b", "c"], 64)
    field.moves, field.first = r.normal(size=(3, 3)).astype("f4"), r.normal(size=3).astype("f4")
    lengths = np.array([1, 2, 5, 3, 7])
    emit = r.normal(size=(lengths.sum(), 3)).astype("f4")
    want, at = [], 0
    for n in lengths:
        e, total = emit[at : at + n], np.zeros((n, 3))
        for ys in itertools.product(range(3), repeat=int(n)):
            s = field.first[ys[0]] + sum(e[i, y] for i, y in enumerate(ys)) + sum(field.moves[a, b] for a, b in itertools.pairwise(ys))
            for i, y in enumerate(ys):
                total[i, y] += np.exp(s)
        want.append((total / total.sum(1, keepdims=True)).mean(0))
        at += n
    for block in (1, 2, 3, 128):
        assert field.mean_marginals(emit, lengths, block) == pytest.approx(np.array(want), abs=1e-5)


def test_switches_inside_a_sequence_are_found():
    left, right = [f"aa{i}" for i in range(40)], [f"zz{i}" for i in range(40)]
    rows = [(left, 0), (right, 1)] * 20
    field = G.ChainField(["l", "r"])
    field.train(G.training_sequences(rows), epochs=5)
    node, _ = field._expect(field.scores(left[:6] + right[:6])[None])
    assert node[0].argmax(1).tolist() == [0] * 6 + [1] * 6


def test_held_out_accuracy_and_contract(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = G.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(got) == docs.count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 for r in got)
    test = [r for r in got if r["held_out"]]
    assert sum(r["lang"] == r["lang_pred"] for r in test) / len(test) > 0.97


def test_edge_cases(spark, edge, empty):
    got = {(r["doc_id"], r["lang_pred"]) for r in G.identify(edge).collect()}
    assert {(1, "und"), (2, "und"), (3, "und")} <= got
    assert G.identify(edge).count() == len(EDGE_ROWS)
    assert G.identify(empty).count() == 0
    unlabelled = edge.withColumn("lang", F.lit(None).cast("string"))
    assert {r["lang_pred"] for r in G.identify(unlabelled).collect()} == {"und"}
