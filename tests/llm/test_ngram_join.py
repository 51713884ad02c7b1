import collections
import random

import numpy as np
import pytest

from sharebatch.llm import ngram_join as J
from sharebatch.llm.components import components
from tests.llm.conftest import EDGE_ROWS, make


def brute(rows, width=3, percent=90):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = set(zip(*[w[k:] for k in range(width)], strict=False)) if len(w) >= width else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = [i for i in sets if sets[i]]
    for n, a in enumerate(ids):
        for b in ids[:n]:
            if 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


def texts(seed, n=150):
    r = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(40)]
    base = [[r.choice(vocabulary) for _ in range(r.choice([1, 2, 5, 11, 20, 40, 90]))] for _ in range(6)]
    passage = [f"p{i}" for i in range(60)]
    rows = []
    for d in range(n):
        b = list(r.choice(base)) if r.random() < 0.7 else [r.choice(vocabulary) for _ in range(r.randint(0, 60))]
        for _ in range(r.randint(0, 3)):
            if b:
                i = r.randrange(len(b))
                b[i : i + 1] = r.choice([[r.choice(vocabulary)], [b[i], r.choice(vocabulary)], []])
        if r.random() < 0.4:
            b = b[: r.randint(0, 12)] + passage
        rows.append((d, " ".join(b) if r.random() < 0.97 else None))
    return rows


@pytest.mark.parametrize(("seed", "hot", "stars", "width", "percent"), [(0, 4096, 2, 3, 90), (1, 3, 0, 3, 90), (2, 3, 2, 5, 80)])
def test_components_match_brute_force(spark, monkeypatch, seed, hot, stars, width, percent):
    """Also with keys made hot early, so that deletion neighbourhoods carry the pairs."""
    monkeypatch.setattr(J, "MAX_STARS", stars)
    rows = texts(seed)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in J.near_components(spark.createDataFrame(rows, "doc_id long, text string"), width=width, percent=percent, hot=hot).collect()}
    assert got == brute(rows, width, percent)


def test_edge_cases(spark, edge, empty):
    got = collections.Counter((r["doc_id"], r["n_shingles"], r["component_id"]) for r in J.near_components(edge).collect())
    assert got[(1, 0, 1)] == got[(2, 0, 2)] == got[(3, 0, 3)] == 1
    assert got[(5, 3, 4)] == 2 and got[(4, 3, 4)] == 1
    assert sum(got.values()) == len(EDGE_ROWS)
    assert J.near_components(empty).count() == 0
    assert J.keep_one(edge).columns == edge.columns
    assert {r["doc_id"] for r in J.keep_one(edge).collect()} == {1, 2, 3, 4, 6, 7, 8, 9, 10, None}


def test_pigeonhole_holds_for_random_pairs():
    r = np.random.default_rng(1)
    for _ in range(300):
        n = int(r.integers(5, 400))
        x = np.unique(r.integers(0, 2**63, n).astype(np.uint64))
        d = J.difference_bound(len(x), len(x), 90) // 2
        y = np.unique(np.concatenate([x[d:], r.integers(0, 2**63, d).astype(np.uint64)]))
        if not J.linked(x, y, 90) or np.array_equal(x, y):
            continue
        keys = lambda s: {int(k) for own in J.indexed_keys(s, 90) for k in own}
        assert keys(x) & keys(y)
        apart = int(np.bitwise_count(J.parity_sketch(x).view(np.uint64) ^ J.parity_sketch(y).view(np.uint64)).sum())
        assert apart <= len(np.setxor1d(x, y))


def test_components(spark):
    r = random.Random(4)
    pairs = [(r.randint(0, 120), r.randint(0, 120)) for _ in range(70)] + [(200 + i, 201 + i) for i in range(40)]
    got = {x["node"]: x["root"] for x in components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    root = {i: i for p in pairs for i in p}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in pairs:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    assert got == {i: find(i) for i in root if find(i) != i}
