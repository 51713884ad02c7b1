import collections
import random
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq

from sharebatch.llm import packing as K
from sharebatch.llm import sharding as D
from tests.llm.conftest import EDGE_ROWS, make


def _best(items, cap):
    best = [len(items)]
    items = sorted(items, reverse=True)

    def place(i, room):
        if len(room) >= best[0]:
            return
        if i == len(items):
            best[0] = len(room)
            return
        for b in {r: n for n, r in enumerate(room) if r >= items[i]}.values():
            room[b] -= items[i]
            place(i + 1, room)
            room[b] += items[i]
        place(i + 1, [*room, cap - items[i]])

    place(0, [])
    return best[0]


def _check(counts, cap):
    patterns, used = K.solve(counts, cap)
    total = collections.Counter()
    for _, n, shape in patterns:
        assert sum(k * p for k, p in shape) <= cap
        for k, p in shape:
            total[k] += p * n
    assert total == collections.Counter(counts)
    return used


def test_packing_small_instances_are_optimal_or_one_off():
    worse = 0
    for seed in range(300):
        r = random.Random(seed)
        cap = r.choice([10, 20, 50])
        items = [r.randint(1, cap) for _ in range(r.randint(0, 9))]
        worse += _check(collections.Counter(items), cap) - _best(items, cap)
    assert worse <= 3


def test_reduction_never_costs_a_sequence():
    for seed in range(200):
        r = random.Random(seed)
        cap = r.choice([12, 30])
        items = sorted((r.randint(1, cap) for _ in range(r.randint(1, 8))), reverse=True)
        left = K.Lengths(collections.Counter(items[1:]))
        partners = K.dominating(left, items[0], cap)
        if partners is not None:
            rest = collections.Counter(items[1:]) - collections.Counter(partners)
            assert 1 + _best(list(rest.elements()), cap) == _best(items, cap)


def test_patterns_do_not_grow_with_the_input():
    r = random.Random(3)
    few = collections.Counter(min(4096, int(r.lognormvariate(6, 1)) + 1) for _ in range(20_000))
    many = {k: v * 1000 for k, v in few.items()}
    used = _check(many, 4096)
    assert used <= 1.002 * -(-sum(k * v for k, v in many.items()) // 4096)
    assert len(K.blocks(many, 4096)) < 60_000


ODD = ["a<|endoftext|>b C's It's ''s don't", "<|ENDOFTEXT|>x", "ÉCOLE ß ſ ŉ ½ ² ª º µ \xad x\u0085y Ÿ Ĳ", "q é ¿que? İ", "\x1c\x1d", "'LL 'Ve ''ve", "12ab 3.4"]


def test_ids_are_the_tokenizers(sf):
    texts = [t or "" for _, t, *_ in EDGE_ROWS] + ODD + pq.read_table(f"{sf}/documents.parquet")["text"].to_pylist()
    encoder = K.ChunkEncoder(K.default_tokenizer())
    want = [e.ids for e in encoder.tokenizer.encode_batch(texts, add_special_tokens=False)]
    ids, ends = encoder.encode(pa.array(texts))
    assert [x.tolist() for x in np.split(ids, ends[:-1])] == want


def test_pack_layout(spark, edge, empty):
    got = K.pack(edge, capacity=512).collect()
    tokenizer = K.ChunkEncoder(K.default_tokenizer()).tokenizer
    want = []
    for i, t, *_ in EDGE_ROWS:
        ids = np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, K.END_ID], "<u4")
        want += [(i, p, s, len(ids[s : s + 512]), zlib.crc32(ids[s : s + 512].tobytes())) for p, s in enumerate(range(0, len(ids), 512))]
    assert sorted((tuple(r[:5]) for r in got), key=str) == sorted(want, key=str)
    by = collections.defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 512
    assert len(by) == -(-sum(x[3] for x in want) // 512)
    assert K.pack(empty).count() == 0


def test_permutation_and_inverse():
    for n in (1, 2, 3, 5, 16, 17, 999, 1024):
        assert sorted(D.permute_number(i, n) for i in range(n)) == list(range(n))
        assert all(D.unpermute_number(D.permute_number(i, n), n) == i for i in range(n))
    assert [D.permute_number(i, 999) for i in range(50)] != [D.permute_number(i, 999, seed=1) for i in range(50)]


def test_shards(spark, edge, empty, sf):
    for df in (edge, spark.read.parquet(f"{sf}/documents.parquet"), make(spark, [(i, "same", None, None) for i in range(100)])):
        n = df.count()
        got = D.shard_rows(df).collect()
        assert sorted((r["shard"], r["slot"]) for r in got) == sorted((i % 16, i // 16) for i in range(n))
        for r in got:
            p = D.permute_number(r["row_no"], n)
            assert (r["shard"], r["slot"]) == (p % 16, p // 16)
        again = D.shard_rows(df.repartition(5)).collect()
        if df is not edge:
            assert {(r["doc_id"], r["shard"], r["slot"]) for r in got} == {(r["doc_id"], r["shard"], r["slot"]) for r in again}
    want = sorted(((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, *_ in EDGE_ROWS), key=str)
    assert sorted(((r["doc_id"], r["size"], r["text_crc32"]) for r in D.shard_rows(edge).collect()), key=str) == want
    assert D.shard_rows(empty).count() == 0
