"""The pipeline over nulls, empty and very long texts, ties, repeated rows, an empty table and clashing columns."""

import collections

import corpus_pipeline as P
from tests.llm.conftest import EDGE_ROWS, make


def _good(seed, n=120):
    return " ".join(f"g{seed}x{k}" for k in range(n))


ROWS = [
    *EDGE_ROWS,
    (100, _good(1), "en", "a"),
    (101, _good(1).upper(), "en", "a"),  # equal up to case: the largest id stays
    (101, _good(1).upper(), "en", "a"),  # a repeated row
    (200, _good(2), "en", "a"),
    (201, _good(2) + " more", "en", None),  # near copies: the smallest id stays
    *[(300 + i, _good(30 + i), None, None) for i in range(4)],  # a null source is a host; two of its six rows fail
    (None, _good(4), "en", "b"),  # without an id
    (400, _good(5, 9000) + "\n" + "z" * 30_000, "de", "b"),  # longer than a sequence
]


def _kept(spark, docs):
    for _, stage in P.STAGES[:3]:
        columns = docs.columns
        docs = stage(spark, docs, "")
        assert docs.columns == columns
    return docs


def test_filters_over_edge_cases(spark):
    left = _kept(spark, make(spark, ROWS))
    ids = sorted((r["doc_id"] for r in left.collect()), key=str)
    # the host of document 6 fails: two of its three rows are short
    assert ids == sorted([101, 200, 300, 301, 302, 303, 400, None], key=str)


def test_whole_run_over_edge_cases_and_an_empty_table(spark, tmp_path):
    for name, rows in (("some", ROWS), ("none", [])):
        make(spark, rows).write.parquet(str(tmp_path / name / "documents.parquet"))
    got = P.run(spark, str(tmp_path / "some")).collect()
    assert {400} <= {r["doc_id"] for r in got} <= {101, 200, 300, 301, 302, 303, 400, None}
    size = collections.Counter()
    for r in got:
        size[r["sequence_id"]] += r["length"]
    assert max(size.values()) <= 4096
    assert P.run(spark, str(tmp_path / "none")).count() == 0
