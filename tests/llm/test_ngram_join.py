import random
import re

import numpy as np
import pytest

from rulestep.llm import ngram_join as nj
from rulestep.llm.hashing import Powers, shingle_sets


def shingles(text, width):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
    if len(w) < width:
        return {tuple(w)} if w else set()
    return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)}


def by_hand(rows, width, percent):
    sets = [shingles(t, width) for _, t in rows]
    parent = list(range(len(rows)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                parent[find(i)] = find(j)
    low = {}
    for i, (d, _) in enumerate(rows):
        low[find(i)] = min(low.get(find(i), d), d)
    return sorted((d, len(sets[i]), low[find(i)]) for i, (d, _) in enumerate(rows))


def corpus(seed, n=90):
    rnd = random.Random(seed)
    texts = [None, "", " \t\n", "One", "one", "one Two", "ONE two", "one two three", "É é", "é é", "w " * 5000, "W " * 4000, "a\x1cb c", "a b c"]
    bases = [[f"w{rnd.randint(0, 60)}" for _ in range(rnd.choice([6, 12, 40, 120]))] for _ in range(8)]
    for _ in range(n):
        b = list(rnd.choice(bases))
        for _ in range(rnd.choice([0, 0, 1, 1, 2, 3])):
            k = rnd.randrange(len(b))
            if rnd.random() < 0.5:
                b[k] = f"x{rnd.randint(0, 20)}"
            elif rnd.random() < 0.5:
                del b[k]
            else:
                b.insert(k, "new")
            if not b:
                break
        texts.append(rnd.choice([" ", "\n", "  "]).join(b))
    ids = rnd.sample(range(1000), len(texts))
    return list(zip(ids, texts))


@pytest.mark.parametrize("width, percent, group, wide", [(3, 90, 1000, 1000), (5, 80, 3, 1000), (3, 60, 2, 4)])
def test_components(spark, monkeypatch, width, percent, group, wide):
    monkeypatch.setattr(nj, "GROUP", group)
    monkeypatch.setattr(nj, "WIDE", wide)
    if wide < 1000:
        monkeypatch.setattr(nj, "SKETCH_PART", 3)
        monkeypatch.setattr(nj, "SKETCH_WIDE", 6)
    rows = corpus(width * percent)
    df = spark.createDataFrame([(i, t, "s") for i, t in rows], "doc_id long, text string, sid string").repartition(5)
    got = nj.components(df, width=width, percent=percent).collect()
    assert sorted((r.doc, r.n_shingles, r.component) for r in got) == by_hand(rows, width, percent)


def test_keep_one_and_odd_input(spark):
    rows = corpus(5, 30)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = {d for d, _, c in by_hand(rows, 5, 80) if d == c}
    assert sorted(r.doc_id for r in nj.keep_one(df).collect()) == sorted(want)
    assert nj.components(df.limit(0)).count() == 0
    twice = spark.createDataFrame([(None, "a b c d e f"), (7, "a b c d e f"), (7, "a b c d e f"), (8, None)], "doc_id long, text string")
    assert sorted((r.doc, r.component) for r in nj.components(twice).collect()) == [(-(2**63), -(2**63)), (7, -(2**63)), (7, -(2**63)), (8, 8)]
    assert [r.doc_id for r in nj.keep_one(twice).orderBy("doc_id").collect()] == [None, 8]


def test_similar_sets_share_a_signature():
    rng = np.random.default_rng(4)
    for percent in (80, 90):
        classes = nj.SizeClasses(percent)
        for _ in range(400):
            n = int(rng.integers(1, 300))
            u = np.unique(rng.integers(0, 2**64, n, dtype=np.uint64))
            drop = int(rng.integers(0, len(u) * (100 - percent) // 100 + 1))
            v = np.delete(u, rng.choice(len(u), drop, replace=False))
            extra = np.uint64(rng.integers(0, 2**64, dtype=np.uint64))
            w = np.unique(np.append(v, extra))
            for x in (v, w):
                both = len(np.intersect1d(u, x))
                if len(x) and 100 * both >= percent * (len(u) + len(x) - both):
                    assert set(nj.signatures(u, classes).tolist()) & set(nj.signatures(x, classes).tolist())


def test_shingle_sets_match_plain_sets():
    texts = [t for _, t in corpus(9, 40)]
    data = [(t or "").encode() for t in texts]
    offs = np.cumsum([0] + [len(d) for d in data])
    sets = list(shingle_sets(np.frombuffer(b"".join(data), np.uint8), offs, 3, Powers()))
    plain = [shingles(t, 3) for t in texts]
    for i, s in enumerate(plain):
        assert len(sets[i]) == len(s)
        for j, t in enumerate(plain):
            assert len(np.intersect1d(sets[i], sets[j])) == len(s & t)


def test_components_by_rounds_and_at_once(spark):
    rnd = random.Random(4)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(150)] + [(7, k) for k in range(300, 700)] + [(k, k + 1) for k in range(700, 900)]
    parent = list(range(901))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in edges:
        a, b = sorted((find(a), find(b)))
        parent[b] = a
    want = {i: find(i) for i in range(901) if find(i) != i}
    df = spark.createDataFrame(edges, "a long, b long")
    for at_once in (10**6, 0):
        assert {r.node: r.comp for r in nj.star_components(df, at_once=at_once).collect()} == want
    assert nj.star_components(df.limit(0)).count() == 0
    named = spark.createDataFrame([(1, "a b", 5)], "doc_id long, text string, _k int")
    assert [tuple(r) for r in nj.keep_one(named).collect()] == [(1, "a b", 5)]
