"""Held-out accuracy of the scores; the pipeline against a plain composition."""

import base64
import hashlib
import random
from collections import Counter

import numpy as np
from derivex import _tokenizer_assets
import pytest
import tiktoken

import corpus_pipeline
from derivex.llm import bpe, lm, mixing, quality
from derivex.llm.common import table

SF = "/root/testdata/sf0.01"


def test_scores_tell_held_out_documents_apart(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    got = {r.doc_id: r.score for r in lm.cross_entropy_difference(docs, labels, holdout=3).collect()}
    from pyspark.sql import functions as F

    held = labels.where(F.pmod(F.xxhash64("doc_id"), F.lit(3)) == 0).collect()
    good, bad = [got[r.doc_id] for r in held if r.quality], [got[r.doc_id] for r in held if not r.quality]
    auc = np.mean([(g < b) + 0.5 * (g == b) for g in good for b in bad])
    assert len(bad) >= 5 and auc > 0.6


def plain_scores(texts, good):
    """Mean losses per text by nested dictionaries of words and bigrams."""
    split = [(t or "").lower().split() for t in texts]
    models = []
    for keep in (good, [True] * len(texts)):
        own = [w for w, k in zip(split, keep) if k]
        models.append((Counter(x for w in own for x in w), Counter(p for w in own for p in zip([None, *w], w)), sum(bool(w) for w in own)))
    back = models[1]
    if not models[0][0]:
        models[0] = back
    known = {x for x, n in back[0].items() if n >= lm.LEAST}
    size, out = len(known) + 1, []
    for words in split:
        losses = []
        for uni, pairs, starts in models:
            total, loss = max(1, sum(uni.values())), 0.0
            count = lambda x: uni[x] if x in known else sum(uni[y] for y in back[0] if y not in known)
            for before, x in zip([None, *words], words):
                flat = (count(x) / total + lm.SMOOTHING / size) / (1 + lm.SMOOTHING)
                seen = starts if before is None else uni[before] if before in known else 0
                share = min(pairs[before, x] / seen, 1) if seen and back[1][before, x] >= lm.LEAST else 0
                loss -= np.log(lm.BIGRAM_SHARE * share + (1 - lm.BIGRAM_SHARE) * flat if seen else flat)
            losses.append(loss / max(1, len(words)))
        out.append((len(words), *losses))
    return out


@pytest.mark.parametrize("labelled", [True, False])
def test_scores_equal_a_plain_version_both_ways(spark, labelled):
    rnd = random.Random(4)
    texts = ["a b a b", "A c", None, " ", "", "one-off words only here"] + [" ".join(rnd.choice("abcdefgh") + rnd.choice("xyz") for _ in range(rnd.randint(1, 60))) for _ in range(60)]
    good = [labelled and i % 3 == 0 for i in range(len(texts))]
    docs = spark.createDataFrame([(i, t, 9, "clash") for i, t in enumerate(texts)], "doc_id long, text string, key int, row string").repartition(3)
    labels = spark.createDataFrame([(i, int(g)) for i, g in enumerate(good)] + [(None, 1)], "doc_id long, quality int")
    model = lm.fit(docs, labels)
    want = plain_scores(texts, good)
    assert model.rows > 20
    for limit, shards in ((lm.MODEL_ROWS, 1), (max(model.size, -(-model.rows // 3)), 3), (0, 4)):
        got = sorted(lm.score(docs, model, limit, shards).collect(), key=lambda r: r.doc_id)
        assert len(got) == len(texts)
        for r, (n, t, b) in zip(got, want):
            assert r.n_tokens == n and abs(r.loss_target - t) < 1e-6 and abs(r.loss_background - b) < 1e-6 and abs(r.score - (t - b)) < 1e-6


def test_model_grows_with_the_input(spark):
    rows = lambda n: spark.createDataFrame([(i, f"w{i} v{i} w{i} v{i}") for i in range(n)], "doc_id long, text string")
    labels = spark.createDataFrame([(0, 1)], "doc_id long, quality int")
    models = [lm.fit(rows(n), labels) for n in (100, 200)]
    assert [m.rows for m in models] == [100, 200] and [m.size - 1 for m in models] == [200, 400]


def test_rows_that_repeat_score_alike_in_any_number_of_passes(spark):
    docs = spark.createDataFrame([(1, "a b a b c"), (1, "a b a b c"), (1, "a b"), (None, "a b"), (None, None), (2, "b c b c")], "doc_id long, text string")
    model = lm.fit(docs, spark.createDataFrame([(1, 1)], "doc_id long, quality int"))
    key = lambda r: (str(r.doc_id), r.n_tokens, r.score)
    one, many, joined = (sorted(map(key, lm.score(docs, model, *x).collect())) for x in ((100, 1), (max(model.size, 2), 4), (0, 4)))
    assert len(one) == 6 and one == many == joined


def test_lm_empty(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert lm.cross_entropy_difference(docs, spark.createDataFrame([], "doc_id long, quality int")).count() == 0


def similarity(a, b):
    keys = a | b
    return sum((a & b).values()) / sum(keys.values()) if keys else 0


@pytest.mark.parametrize("sf", ["/root/testdata/sf0.001"])
def test_pipeline_is_the_plain_composition(spark, sf):
    rows = {r.doc_id: r for r in table(spark, sf, "documents").collect()}
    kept = {r.doc_id for r in quality.verdicts(table(spark, sf, "documents"), table(spark, sf, "labels")).collect() if r.kept}
    last: dict[str, int] = {}
    for i in kept:
        last[rows[i].text or ""] = max(i, last.get(rows[i].text or "", -1))
    kept = set(last.values())
    bags = {i: Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4)) if len(w := (rows[i].text or "").encode().split()) >= 5 else Counter([tuple(w)] if w else []) for i in kept}
    parent = {i: i for i in kept}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in kept:
        for j in kept:
            if i < j and similarity(bags[i], bags[j]) >= 0.8:
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    kept = {i for i in kept if find(i) == i}
    docs = spark.createDataFrame([rows[i] for i in sorted(kept)], table(spark, sf, "documents").schema)
    copies = Counter()
    for r in mixing.mix(docs).collect():
        copies[r.doc_id] = r.epochs + (2 * r.rest >= max(r.size, 1))
    got = corpus_pipeline.run(spark, sf).collect()
    assert Counter(r.doc_id for r in got) == +copies
    with open(_tokenizer_assets.path(bpe.VOCABULARY), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for r in got:
        assert list(r.ids) == own.encode_ordinary(rows[r.doc_id].text) and r.decoded_sha256 == hashlib.sha256(rows[r.doc_id].text.encode()).hexdigest()


def test_stages_keep_columns(spark):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, "/root/testdata/sf0.001").columns == docs.columns


def test_packed_keys_come_back_from_their_parts():
    rnd = np.random.default_rng(9)
    keys = np.unique(np.concatenate([rnd.integers(0, 2**64, 5000, np.uint64), np.array([0, 1, 2**63, 2**64 - 1], np.uint64)]))
    n = rnd.integers(0, 2**32, len(keys))
    for parts in (1, 3, 1000):
        at, some = lm._cut(keys, parts)
        back = [lm._unpacked(lm._packed(*(x[at[p] : at[p + 1]] for x in (keys, n, n[::-1]))), 2) for p in some]
        assert all(np.array_equal(np.concatenate(x), y) for x, y in zip(zip(*back), (keys, n, n[::-1])))
        assert all(int(k >> np.uint64(32)) * parts >> 32 == p for p, x in zip(some, back) for k in x[0].tolist()[:1] for k in [np.uint64(k)])


def test_a_large_model_is_asked_in_parts_and_chunks(spark, monkeypatch):
    """Beyond what is sent, the documents' words and bigrams are shuffled once, packed, and no shuffle stays behind."""
    monkeypatch.setattr(lm, "PART_BYTES", 2000)
    monkeypatch.setattr(lm, "CHUNK_BYTES", 3000)
    rnd = random.Random(19)
    texts = [" ".join(rnd.choice("abcdefgh") + rnd.choice("uvwxyz") for _ in range(rnd.randint(0, 200))) for _ in range(150)] + [None, "", "once only"]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(3)
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(len(texts))], "doc_id long, quality int")
    model = lm.fit(docs, labels)
    assert lm._parts(docs) > 10
    want = plain_scores(texts, [i % 3 == 0 for i in range(len(texts))])
    joined = lm.score(docs, model, 0, 0)
    got = sorted(joined.collect(), key=lambda r: r.doc_id)
    assert len(got) == len(texts)
    for r, (n, t, b) in zip(got, want):
        assert r.n_tokens == n and abs(r.loss_target - t) < 1e-6 and abs(r.loss_background - b) < 1e-6
    plan = joined._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "HashAggregate" not in plan
