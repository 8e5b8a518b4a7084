import random

import numpy as np
import pytest

from rulestep.llm import suffix_dedup as sd


def by_hand(rows, window=100):
    seen, out = {}, []
    order = sorted(range(len(rows)), key=lambda i: rows[i][0])
    for i in order:
        d, t = rows[i]
        data = (t or "").encode()
        gone = np.zeros(len(data), bool)
        for s in range(len(data) - window + 1):
            w = data[s : s + window]
            if w in seen:
                gone[s : s + window] = True
            else:
                seen[w] = True
        spans = int((np.diff(np.concatenate(([0], gone.astype(int)))) == 1).sum())
        out.append((d, len(data), int(gone.sum()), spans, bytes(np.frombuffer(data, np.uint8)[~gone])))
    return sorted(out)


def corpus(seed, n=60):
    rnd = random.Random(seed)
    word = lambda: rnd.choice(["the", "of", "éa", "th", "ing", "a", "über"]) + str(rnd.randint(0, 99))
    passages = [" ".join(word() for _ in range(rnd.randint(10, 80))) for _ in range(12)]
    texts = [None, "", "x", "ab" * 400, "a" * 700, "a" * 99, "a" * 100, "é" * 50, "é" * 51, "z" * 101]
    for _ in range(n):
        parts = []
        for _ in range(rnd.randint(1, 5)):
            p = rnd.choice(passages)
            if rnd.random() < 0.4:
                k = rnd.randrange(len(p))
                p = p[:k] + rnd.choice(["", "Q", "é", p[k : k + 30]]) + p[k + 1 :]
            parts.append(p if rnd.random() < 0.6 else " ".join(word() for _ in range(30)))
        texts.append(" ".join(parts))
    ids = rnd.sample(range(500), len(texts))
    return list(zip(ids, texts))


@pytest.mark.parametrize("seed, hot", [(1, 60000), (2, 3)])
def test_removed_bytes(spark, seed, hot):
    rows = corpus(seed)
    df = spark.createDataFrame([(i, t, "mine", 1, 2, 3) for i, t in rows], "doc_id long, text string, kept string, doc int, _z int, _marks int").repartition(4)
    got = sd.dedup_substrings(df, hot=hot).collect()
    assert all((r.doc, r._z, r._marks) == (1, 2, 3) for r in got)
    assert sorted((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got) == by_hand(rows)


def test_small_collections_and_odd_input(spark, monkeypatch):
    monkeypatch.setattr(sd, "COLLECTION", 5)
    rows = corpus(3, 40)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(2)
    got = sd.dedup_substrings(df).collect()
    assert sorted((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got) == by_hand(rows)
    assert sd.dedup_substrings(df.limit(0)).count() == 0
    t = rows[20][1] * 2
    twice = spark.createDataFrame([(1, t), (1, t), (None, t)], "doc_id long, text string")
    a, b, c = sorted((r.doc_id or 0, r.n_removed) for r in sd.dedup_substrings(twice).collect())
    assert b == c == (1, len(t.encode())) and 0 < a[1] < b[1]


@pytest.mark.parametrize("external", [False, True])
def test_collection_transform(external):
    rnd = np.random.default_rng(6)
    strings = [rnd.integers(1, 4, rnd.integers(0, 14)).tolist() for _ in range(40)] + [[300, 2], [300, 2], []]
    offs = np.concatenate(([0], np.cumsum([len(s) for s in strings])))
    b, p, store = sd.collection_bwt(np.array([x for s in strings for x in s], np.uint16), offs, external)
    # equal suffixes of different strings keep the order of the strings
    suffixes = sorted(((s[k:], i, k) for i, s in enumerate(strings) for k in range(len(s) + 1)), key=lambda x: (x[0], x[1]))
    assert len(b) == len(suffixes)
    for q, (suf, i, k) in enumerate(suffixes):
        common = 0
        if q:
            prev = suffixes[q - 1][0]
            while common < min(len(prev), len(suf)) and prev[common] == suf[common]:
                common += 1
        assert p[q] == common
    groups = {}
    for q, (suf, i, k) in enumerate(suffixes):
        groups.setdefault(tuple(suf), []).append(q)
    for suf, qs in groups.items():
        assert sorted(int(b[q]) for q in qs) == sorted(strings[suffixes[q][1]][suffixes[q][2] - 1] if suffixes[q][2] else 0 for q in qs)
    store.close()
    string, place, kind = sd.window_classes(np.array([x for s in strings for x in s], np.uint16), offs, 3)
    by = {}
    for s, k, c in zip(string.tolist(), place.tolist(), kind.tolist()):
        by.setdefault(c, set()).add(tuple(strings[s][k : k + 3]))
    assert all(len(v) == 1 for v in by.values()) and len(by) == len({tuple(s[k : k + 3]) for s in strings for k in range(len(s) - 2)})


def test_a_full_collection_goes_through_files(monkeypatch):
    """At production settings: a collection of COLLECTION contexts is over the limit of what stays in memory, and gives the same classes."""
    assert sd.COLLECTION * (sd.WINDOW - sd.CORE + 1) > sd.IN_MEMORY
    rnd, made = np.random.default_rng(3), []
    base = rnd.integers(1, 257, 40_000)
    starts = rnd.integers(0, 39_000, sd.COLLECTION)
    symbols = np.concatenate([base[s : s + 70] for s in starts]).astype(np.uint16)
    offs = np.arange(sd.COLLECTION + 1) * 70
    whole = sd._Store.__init__
    monkeypatch.setattr(sd._Store, "__init__", lambda self, external, size: (made.append(external), whole(self, external, size))[1])
    string, place, kind = sd.window_classes(symbols, offs, 61)
    assert made == [True]
    by = {}
    for s, k, c in zip(string.tolist(), place.tolist(), kind.tolist()):
        by.setdefault(c, set()).add(base[starts[s] + k : starts[s] + k + 61].tobytes())
    assert len(string) == sd.COLLECTION * 10 and all(len(v) == 1 for v in by.values()) and len(by) == len({v for x in by.values() for v in x})
