"""Near-dedup against brute force."""

import random
from collections import Counter

import numpy as np

from derivex.llm import near, shingles


def bag(text, width=5):
    w = (text or "").encode().split()
    return Counter(tuple(w[i : i + width]) for i in range(len(w) - width + 1)) if len(w) >= width else Counter([tuple(w)] if w else [])


def similarity(a, b):
    keys = a | b
    return sum((a & b).values()) / sum(keys.values()) if keys else 0


def corpus():
    rnd = random.Random(8)
    word = lambda: f"w{rnd.randint(0, 3000)}"
    out = [[word() for _ in range(rnd.randint(40, 200))] for _ in range(40)]
    base = list(out)
    for _ in range(160):
        own = list(rnd.choice(base))
        for _ in range(rnd.randint(0, 4)):
            own[rnd.randrange(len(own))] = word()
        out.append(own)
    out += [["x"] * 300, ["x"] * 290, ["x"] * 100, ["a", "b"], ["a", "b"], ["a", "c"], ["é", "b", "c", "d", "e", "f"]]
    texts = [" ".join(x) for x in out] + [None, "", " \n", None]
    return [(i, t) for i, t in enumerate(texts)]


def test_signature_estimates_weighted_jaccard():
    rnd = np.random.default_rng(1)
    n, size = 60, 4096
    w1, w2 = rnd.integers(1, 40, n), rnd.integers(0, 40, n)
    e = shingles.mix(np.arange(1, n + 1, dtype=np.uint64))
    keep = w2 > 0
    sig = near.bag_minhash(np.concatenate([np.zeros(n, int), np.ones(keep.sum(), int)]), np.concatenate([e, e[keep]]), np.concatenate([w1, w2[keep]]), 2, size)
    assert abs((sig[0] == sig[1]).mean() - np.minimum(w1, w2).sum() / np.maximum(w1, w2).sum()) < 0.03


def test_words_are_split_and_hashed_alike():
    h, c = shingles.words(["a bc\t a", "", "bc", "ü a "])
    assert c.tolist() == [3, 0, 1, 2] and h[0] == h[2] == h[5] and h[1] == h[3] and len(set(h.tolist())) == 3


def test_classes_equal_brute_force(spark):
    rows = corpus()
    bags = {i: bag(t) for i, t in rows}
    parent = {i: i for i in bags}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in bags:
        for j in bags:
            if i < j and bags[i] and bags[j] and similarity(bags[i], bags[j]) >= 0.8:
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    docs = spark.createDataFrame([(i, t, "en") for i, t in rows] + [(None, "a b c", "en"), (3, rows[3][1], "en")], "doc_id long, text string, band string").repartition(3)
    got = near.near_groups(docs).collect()
    assert len(got) == len(rows) + 2
    assert {r.doc_id: r.class_id for r in got if r.doc_id is not None} == {i: find(i) for i in bags}
    kept = {r.doc_id for r in near.keep_one(docs).collect()}
    assert kept == {find(i) for i in bags} | {None}


def test_empty(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert near.near_groups(docs).count() == 0 and near.keep_one(docs).count() == 0


def test_recall_of_pairs_between_the_threshold_and_nine_tenths(spark):
    rnd = random.Random(11)
    rows, pairs = [], []
    while len(pairs) < 400:
        words = [f"w{rnd.randint(0, 10**6)}" for _ in range(rnd.randint(60, 160))]
        other = list(words)
        for at in rnd.sample(range(len(words)), rnd.choice((1, 2, 3))):
            other[at] = "x"
        a, b = (Counter(tuple(x[i : i + 5]) for i in range(len(x) - 4)) for x in (words, other))
        if 0.8 <= sum((a & b).values()) / sum((a | b).values()) < 0.9:
            pairs.append((len(rows), len(rows) + 1))
            rows += [(len(rows), " ".join(words)), (len(rows) + 1, " ".join(other))]
    got = {r.doc_id: r.class_id for r in near.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sum(got[b] == a for a, b in pairs) >= 0.99 * len(pairs) and all(got[a] == a for a, _ in pairs)


def test_copies_that_fall_short_of_the_threshold_do_not_meet_pair_by_pair(spark, monkeypatch):
    rnd = random.Random(14)
    base, rows = [f"w{i}" for i in range(120)], []
    for i in range(300):  # four words of their own each: near to the base's signature, but not to each other
        own = list(base)
        for at in (10, 40, 70, 100):
            own[at + rnd.randint(0, 12)] = f"own{i}.{at}"
        rows.append((i, " ".join(own)))
    rows += [(1000 + i, text.rsplit(" ", 1)[0]) for i, text in rows[::60]]
    met, verify = [], near.verify
    monkeypatch.setattr(near, "verify", lambda pairs, *rest: (met.append(pairs.count()), verify(pairs, *rest))[1])
    got = {r.doc_id: r.class_id for r in near.near_groups(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    bags = {i: bag(t) for i, t in rows}
    alike = {(i, j) for i in bags for j in bags if i < j and similarity(bags[i], bags[j]) >= 0.8}
    assert {(i, 1000 + i) for i in range(0, 300, 60)} <= alike
    assert all(got[i] == got[j] for i, j in alike)
    assert sum(met) < 15 * len(rows), met
