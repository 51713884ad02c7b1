from sharebatch.llm import quality as Q
from tests.llm.conftest import make


def test_a_failing_row_takes_no_other_row_of_its_id(spark):
    good = lambda i: " ".join(f"g{i}x{k}" for k in range(80))
    rows = [(i, good(i), "en", "s") for i in range(20)]
    rows += [(7, "too short", "en", "s"), (None, good(99), "en", "s"), (None, None, "en", "s"), (None, "", "en", "s")]
    rows += [(8, good(8), "en", None)]
    got = sorted((r["doc_id"] is None, r["doc_id"] or 0, r["text"]) for r in Q.keep_good(make(spark, rows)).collect())
    assert got == sorted([(False, i, good(i)) for i in range(20)] + [(True, 0, good(99)), (False, 8, good(8))])
