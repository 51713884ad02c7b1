import corpus_pipeline as P
from sharebatch.llm import mixing as M
from tests.llm.conftest import make


def test_mixed_texts_are_whole(spark):
    texts = {i: "\n".join(f"w{i} line {k}" for k in range(5 + i)) for i in range(40)}
    docs = make(spark, [(i, t, None, "ab"[i % 2]) for i, t in texts.items()])
    plan = M.mix(docs).collect()
    assert any(0 < r["part"] < r["size"] for r in plan)  # some document lies at a cut
    out = P.mix_sources(spark, docs, "").collect()
    assert all(r["text"] == texts[r["doc_id"]] and r["n_chars"] == len(r["text"]) for r in out)
    for source in "ab":
        got = sum(len(r["text"].split()) for r in out if r["source"] == source)
        target = next(r["target"] for r in plan if r["source"] == source)
        assert 0 <= got - target + 0.5 < max(r["size"] for r in plan) + 1
