"""Substring dedup against brute force."""

import random

import numpy as np
import pytest

from derivex.llm import suffix


def brute(rows):
    """rows: (doc_id, bytes), distinct ids -> kept bytes and removed ranges by doc_id."""
    seen, out = set(), {}
    for i, text in sorted(rows):
        cover = np.zeros(len(text) + 1, int)
        for s in range(len(text) - 99):
            key = text[s : s + 100]
            if key in seen:
                cover[s] += 1
                cover[s + 100] -= 1
            seen.add(key)
        on = np.cumsum(cover)[: len(text)] > 0
        edges = np.flatnonzero(np.diff(np.concatenate([[0], on.astype(int), [0]])))
        out[i] = [(int(a), int(b)) for a, b in zip(edges[0::2], edges[1::2])]
    return out


def corpus():
    rnd = random.Random(4)
    text = lambda n: "".join(rnd.choice("abcdeé ü") for _ in range(n))
    passage, other = text(240), text(130)
    out = [text(rnd.randint(0, 500)) for _ in range(15)]
    out += [text(60) + passage + text(rnd.randint(0, 90)) for _ in range(12)]
    out += [text(30) + passage[:110] + text(10) + other + passage[100:] for _ in range(6)]
    out += [out[3]] * 4 + [out[17][:150] + "X" + out[17][151:]] * 2
    out += ["a" * 400, "ab" * 200, "a" * 99, "a" * 100, "xyz" * 100, passage + passage, "", " " * 150]
    out += [text(700) + other + text(300) + other]
    return [(i, t) for i, t in enumerate(out)]


@pytest.mark.parametrize("group_rows", [20_000, 2])
def test_equals_brute_force(spark, group_rows):
    rows = corpus()
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows] + [(500, None, 1)], "doc_id long, text string, place int").repartition(4)
    got = {r.doc_id: r for r in suffix.remove_repeats(docs, group_rows).collect()}
    want = brute([(i, t.encode()) for i, t in rows])
    assert len(got) == len(rows) + 1 and got[500].n_bytes == 0
    for i, t in rows:
        data, at = t.encode(), 0
        assert [(x.start, x.end) for x in got[i].removed] == want[i], i
        kept = b""
        for a, b in want[i]:
            kept, at = kept + data[at:a], b
        assert bytes(got[i].kept) == kept + data[at:]


def test_ids_that_repeat(spark):
    rnd = random.Random(1)
    a, b = ("".join(rnd.choice("abcdefgh") for _ in range(150)) for _ in range(2))
    docs = spark.createDataFrame([(7, a), (7, a), (7, b + a), (None, b), (9, a)], "doc_id long, text string")
    got = sorted((str(r.doc_id), r.n_bytes, [(x.start, x.end) for x in r.removed]) for r in suffix.remove_repeats(docs).collect())
    assert got == sorted([("7", 150, []), ("7", 150, []), ("7", 300, [(0, 300)]), ("None", 150, []), ("9", 150, [(0, 150)])])


def test_many_texts_without_id(spark):
    rnd = random.Random(4)
    text = lambda n: "".join(rnd.choice("abcdefghijklmnop") for _ in range(n))
    rows, want = [text(150) for _ in range(5000)], []
    for i in range(0, 5000, 50):
        passage = text(120)
        rows += [passage + text(60), text(70) + passage]
        want.append((rows[-1], [(70, 190)]))
    docs = spark.createDataFrame([(None, x) for x in rows], "doc_id long, text string").repartition(4)
    got = suffix.remove_repeats(docs).collect()
    cut = sorted((r.n_bytes, bytes(r.kept).decode(), [(x.start, x.end) for x in r.removed]) for r in got if r.removed)
    assert len(got) == len(rows) and len(cut) == len(want)
    for (n, kept, spans), (whole, (own,)) in zip(sorted(cut, key=lambda x: x[1][:70]), sorted(want)):
        assert n == 190 and len(spans) == 1 and spans[0] == own and kept == whole[:70]


def test_sort_is_a_suffix_sort():
    rnd = random.Random(2)
    rows = ["".join(rnd.choice("ab") for _ in range(rnd.randint(0, 40))).encode() for _ in range(300)]
    size = [1, 2, 3, 100, 194]
    start = np.repeat(np.cumsum([0, *size[:-1]]), size)
    sides = suffix.Sides(rows, 60)
    order, shared = sides.sorted_rows(start, np.repeat(size, size))
    at = 0
    for n in size:
        assert [rows[i] for i in order[at : at + n]] == sorted(rows[at : at + n])
        at += n
    sides.hashes[:] = 0  # every hash collides: the bytes decide
    again, again_shared = sides.sorted_rows(start, np.repeat(size, size))
    assert [rows[i] for i in again] == [rows[i] for i in order] and again_shared.tolist() == shared.tolist()


def test_empty(spark):
    assert suffix.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0
