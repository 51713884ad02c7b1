from sharebatch.llm import language as G
from tests.llm.conftest import make


def test_runs_without_blanks_count_whole():
    run = "".join(chr(0x4E00 + i) for i in range(1000))
    words = G.words_of(f"one {run} two")
    assert words[0] == "one" and words[-1] == "two" and "".join(words[1:-1]) == run
    assert set(G.features("a" * 40 + "xyz" + "b" * 10)) >= {G._SHORT["xyz"]}


def test_training_words_come_from_all_over_a_text(spark):
    words = [str(i) for i in range(5000)]
    got = G.spread(words, 200)
    assert len(got) <= 200 and got[0] == "0" and got[-1] == "4999" and len(set(got)) == len(got)
    assert got[:24] == words[:24]
    assert G.spread(words[:200], 200) == words[:200] and len(G.spread(words, 5)) == 5 and G.spread(words, 0) == []
    docs = make(spark, [(i, " ".join(["same"] * 300 + [w] * 300), lang, "s") for i in range(1, 60) for lang, w in (("x", "left"), ("y", "right"))])
    asked = make(spark, [(1000, "left " * 50, None, "s"), (1001, "right " * 50, None, "s")])
    got = {r["doc_id"]: r["lang_pred"] for r in G.identify(docs.unionByName(asked)).collect()}
    assert got[1000] == "x" and got[1001] == "y"  # only the second halves of the texts tell
