import collections

import corpus_pipeline as P
from sharebatch.llm import mixing, packing, quality
from tests.llm.test_ngram_join import brute


def test_stages_match_brute_force(spark, sf):
    assert [n for n, _ in P.STAGES] == ["quality rules", "exact dedup", "n-gram Jaccard join", "mixing sources", "best-fit packing"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [r.asDict() for r in docs.collect()]
    # quality: base verdict of each document, hosts by the shrunk rate
    failed = {}
    for r in rows:
        n, _, _, _, repeats = quality.figures((r["text"] or "").encode())
        failed[r["doc_id"]] = n < 50 or 100 * repeats > 50 * n
    hosts = collections.defaultdict(list)
    for r in rows:
        hosts[r["source"]].append(failed[r["doc_id"]])
    rates = [sum(x) / len(x) for x in hosts.values()]
    mean = sum(rates) / len(rates)
    a, b = quality.beta_prior(mean, sum((x - mean) ** 2 for x in rates) / len(rates))
    bad = {h for h, x in hosts.items() if (sum(x) + a) / (len(x) + a + b) > quality.MAX_RATE}
    rows = [r for r in rows if not failed[r["doc_id"]] and r["source"] not in bad]
    # exact copies: largest id stays
    keep = {}
    for r in rows:
        k = r["text"].encode().lower()
        keep[k] = max(keep.get(k, -1), r["doc_id"])
    rows = [r for r in rows if keep[r["text"].encode().lower()] == r["doc_id"]]
    # near copies: smallest id of each component stays
    found = brute([(r["doc_id"], r["text"]) for r in rows], P.NEAR_WIDTH, P.NEAR_PERCENT)
    rows = [r for r in rows if found[r["doc_id"]][1] == r["doc_id"]]
    left = docs
    for number, (_, stage) in enumerate(P.STAGES[:3]):
        left = stage(spark, left, sf)
        assert left.columns == docs.columns, number
    assert sorted(r["doc_id"] for r in left.collect()) == sorted(r["doc_id"] for r in rows)
    taken = {r["doc_id"]: r["taken"] for r in mixing.mix(left).collect()}
    got = P.run(spark, sf).collect()
    by = collections.defaultdict(int)
    for r in got:
        by[r["doc_id"]] += 1
    assert set(by) == {i for i, n in taken.items() if n}
    size = collections.defaultdict(int)
    for r in got:
        size[r["sequence_id"]] += r["length"]
    assert max(size.values()) <= packing.CAPACITY
