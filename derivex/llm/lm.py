"""Cross-entropy difference: a target and a background bigram model over one vocabulary, and each document's difference in loss.

Both models are trained the same way, on counts of words and of bigrams that are gathered over all rows as distributed tables
and grow with the input.  The shared vocabulary is every word that occurs twice or more; words that occur once are one unknown
word.  The bigrams of either model are those that occur twice or more.  The probability of a word is a fixed mixture of its
bigram's share and its smoothed unigram share.  The models are matched: smoothing is in proportion to each model's own number
of tokens, so the smaller target is not blurred more than the background.  The target is the text of documents labelled good,
the background all documents; every row counts in either.  The score of a document is its mean loss per token under the target
model less that under the background model; lower is closer to the target.

The model is two tables of counts, of words and of bigrams.  Up to ``MODEL_ROWS`` bigrams, counted first, are sent to the workers,
in up to ``SHARDS`` passes of a part of the keys each; a larger model stays in parts, and the documents' distinct words and bigrams
are sent to the parts and answered there.  All ways give the same sums.  Words and bigrams are told by 63-bit hashes.

Keys are shuffled as packed blocks, not as rows: a worker sorts the distinct keys of its texts, cuts them into the ranges of the
parts and writes the differences, which take half the bytes of the keys.

Defined results: null and empty texts have no tokens and score 0; labels without doc_id or quality are ignored; without target
documents both models are the background, and all scores are 0; rows that repeat count each time and score alike; empty tables
give empty results; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.ipc  # noqa: F401  (pa.ipc)
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import blocks, checked_broadcast, stash
from derivex.llm.shingles import BASE, mix, words

BIGRAM_SHARE = 0.6
SMOOTHING = 1e-3  # pseudo-tokens of a word, as a share of the model's tokens per word of the vocabulary
LEAST = 2  # occurrences of a word or bigram that is in the model
#: Bigrams (16 bytes each) that are sent to the workers at once, and passes with a part of the bigrams each; a model with more
#: bigrams, or with more words than are sent at once, is joined.
MODEL_ROWS, SHARDS = 4_000_000, 4
#: Labelled ids that are sent to every reader; beyond, the texts are shuffled to them.
BROADCAST_IDS = 1_000_000
#: Tokens whose counts a worker adds up before it hands them on.
FLUSH_TOKENS = 700_000
#: Bytes of text for each part (range of keys) of the counts: about a million and a half keys come to it.
PART_BYTES = 6 << 20
#: Bytes of text that ask for their counts together (one text may have more).
CHUNK_BYTES = 4 << 20

#: What stands before a text's first word.
START = 2


def _tokens(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes of all texts in a row, the hash before each (START at a text's first), and each text's number of words."""
    own, counts = words([x.lower() for x in texts])
    own &= ~np.uint64(1)
    before = np.empty_like(own)
    before[1:] = own[:-1]
    before[(np.cumsum(counts) - counts)[counts > 0]] = START
    return own, before, counts


def _pair_keys(before: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Keys of bigrams are odd, those of words even."""
    return mix(before * np.uint64(BASE) + own) | np.uint64(1)


def _packed(keys: np.ndarray, *counts: np.ndarray) -> bytes:
    """Ascending keys, and counts of 32 bits beside them, as zstandard blocks of byte planes of the keys' differences and the counts."""
    steps = keys.copy()
    steps[1:] -= keys[:-1]
    planes = [np.ascontiguousarray(x.view(np.uint8).reshape(len(keys), -1).T) for x in (steps, *(np.minimum(c, 0xFFFFFFFF).astype(np.uint32) for c in counts))]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(x.tobytes() for x in planes))


def _unpacked(blob: bytes, counts: int) -> tuple[np.ndarray, ...]:
    data = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    n = len(data) // (8 + 4 * counts)
    wide = lambda x, kind: np.ascontiguousarray(x.reshape(-1, n).T).view(kind).ravel()
    return np.cumsum(wide(data[: 8 * n], np.uint64), dtype=np.uint64), *(wide(data[(8 + 4 * i) * n : (12 + 4 * i) * n], np.uint32) for i in range(counts))


def _cut(keys: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of the parts of ascending keys, and the parts that have some."""
    lowest = ((np.arange(parts, dtype=np.uint64) << np.uint64(32)) + np.uint64(parts - 1)) // np.uint64(parts)
    at = np.append(np.searchsorted(keys >> np.uint64(32), lowest), len(keys))
    return at, np.flatnonzero(at[1:] > at[:-1])


def _summed(keys: np.ndarray, good: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct keys in order, and how often they occur in good rows and in all."""
    order = np.argsort(keys)
    ordered = keys[order]
    first = np.flatnonzero(np.append(True, ordered[1:] != ordered[:-1])) if len(keys) else order
    return ordered[first], np.add.reduceat(good[order].astype(np.int64), first) if len(keys) else order, np.diff(np.append(first, len(keys)))


def _counter(parts: int):
    """Partial counts of words, START among these, and of bigrams: packed blocks of key, target, background for each part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []

        def out() -> pa.RecordBatch:
            own, before, good, starts = (np.concatenate(x) for x in zip(*held))
            held.clear()
            # words come again and again, and are added up apart before the two lists are put in order together
            both = [np.concatenate(x) for x in zip(_summed(_pair_keys(before, own), good), _summed(np.concatenate([own, np.full(len(starts), START, np.uint64)]), np.concatenate([good, starts])))]
            order = np.argsort(both[0], kind="stable")
            keys, target, background = (x[order] for x in both)
            at, some = _cut(keys, parts)
            return pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array([_packed(*(x[at[p] : at[p + 1]] for x in (keys, target, background))) for p in some.tolist()], pa.binary())], names=["part", "block"])

        for batch, texts in blocks(batches, "text", 1 << 20):
            own, before, counts = _tokens(texts)
            good = np.array([bool(x) for x in batch.column(batch.schema.get_field_index("good")).to_pylist()], bool)
            held.append((own, before, np.repeat(good, counts), good[counts > 0]))
            if sum(len(x[0]) for x in held) > FLUSH_TOKENS:
                yield out()
        if held:
            yield out()

    return run


def _add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counts of a part's keys.  Words under ``LEAST`` are summed in one row without key, and bigrams under it are not in the model."""
    found = [_unpacked(x, 2) for batch in batches for x in batch.column(batch.schema.get_field_index("block")).to_pylist()]
    if not found:
        return
    keys, target, background = (np.concatenate(x) for x in zip(*found))
    del found
    order = np.argsort(keys)
    keys = keys[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    target, background = (np.add.reduceat(x[order], first, dtype=np.int64) for x in (target, background))
    keys, order = keys[first], None
    is_word, rare = keys & np.uint64(1) == 0, (background < LEAST) & (keys != START)
    for at in range(0, len(keys), 1 << 18):
        kept = np.flatnonzero(~rare[at : at + (1 << 18)]) + at
        yield pa.RecordBatch.from_arrays([pa.array(keys[kept].view(np.int64)), pa.array(is_word[kept]), pa.array(target[kept]), pa.array(background[kept])], names=["key", "is_word", "target", "background"])
    few = rare & is_word
    yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64()), pa.array([True]), pa.array([int(target[few].sum())]), pa.array([int(background[few].sum())])], names=["key", "is_word", "target", "background"])


@dataclass(frozen=True)
class Model:
    """``words`` and ``pairs``: key, target, background (counts); ``rows``: bigrams.  ``totals``: tokens of target and background;
    ``rare``: those of them that are the unknown word; ``size``: words of the vocabulary, the unknown one included."""

    words: DataFrame
    pairs: DataFrame
    rows: int
    totals: tuple[int, int]
    rare: tuple[int, int]
    size: int

    def flat(self, count, side: int):
        """Smoothed unigram share of a count, of numbers or columns."""
        return (count / self.totals[side] + SMOOTHING / self.size) / (1 + SMOOTHING)


def _counted(docs: DataFrame, labels: DataFrame, holdout: int) -> DataFrame:
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    good = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.min("quality") >= 1).alias("good")).where("good")
    if holdout:
        good = good.where(F.pmod(F.xxhash64("doc_id"), F.lit(holdout)) != 0)
    good = stash(good)
    flagged = slim.join(checked_broadcast(good, good.count(), BROADCAST_IDS), "doc_id", "left").select("text", F.coalesce("good", F.lit(False)).alias("good"))
    # a key comes once per FLUSH_TOKENS, so no part is hot
    parts = _parts(slim)
    blocks_ = flagged.mapInArrow(_counter(parts), "part int, block binary").repartitionById(parts, "part")
    return blocks_.mapInArrow(_add_up, "key long, is_word boolean, target long, background long")


def _parts(texts: DataFrame) -> int:
    return max(1, -(-(texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // PART_BYTES))


def fit(docs: DataFrame, labels: DataFrame, holdout: int = 0) -> Model:
    """Train both models over all rows.  With ``holdout`` = n, good documents whose hash falls on 0 of n are left out of the target, for measuring."""
    counted = stash(_counted(docs, labels, holdout))
    rare, word = F.col("key").isNull(), F.col("is_word") & (F.col("key").isNull() | (F.col("key") != START))
    n = counted.agg(*[F.sum(F.when(word, F.col(c))).alias(c) for c in ("target", "background")], F.count_if(word & ~rare).alias("known"),
                    *[F.sum(F.when(rare, F.col(c))).alias(f"rare_{c}") for c in ("target", "background")], F.count_if(~F.col("is_word")).alias("rows")).first()
    target = "target" if n["target"] else "background"
    rows = counted.where(~rare).select("is_word", "key", F.col(target).alias("target"), "background")
    words = rows.where("is_word").drop("is_word")
    return Model(words, rows.where(~F.col("is_word")).drop("is_word"), n["rows"] or 0, (n[target] or 1, n["background"] or 1), (n[f"rare_{target}"] or 0, n["rare_background"] or 0), (n["known"] or 0) + 1)


def _sent_scores(docs: DataFrame, model: Model, shards: int) -> DataFrame:
    """Scores by a model whose bigrams go to every worker, a part of the keys in each of ``shards`` passes.

    A pass scores the tokens whose bigrams' keys fall into its part.  Rows with one doc_id and text score alike, so the passes are
    put together by these, and as many rows come out as went in.
    """

    def arrays(df: DataFrame) -> list[np.ndarray]:
        got = df.select("key", *[F.least(c, F.lit(0x7FFFFFFF)).cast("int").alias(c) for c in ("target", "background")]).toArrow()  # at most MODEL_ROWS rows
        order = np.argsort(got.column("key").to_numpy())
        # a zero past the end stands for what is not found
        return [got.column("key").to_numpy()[order], *(np.append(got.column(c).to_numpy()[order], np.int32(0)) for c in ("target", "background"))]

    of_words = arrays(model.words)
    shares, totals, size = [model.flat(np.float64(x), side) for side, x in enumerate(model.rare)], model.totals, model.size
    rows = docs.withColumn("h", F.xxhash64("text"))

    def one(shard: int) -> DataFrame:
        part = model.pairs.where(F.pmod(F.call_function("shiftright", F.col("key"), F.lit(1)), F.lit(shards)) == shard) if shards > 1 else model.pairs
        sent = docs.sparkSession.sparkContext.broadcast((of_words, arrays(part)))
        scored = rows.mapInArrow(_scorer(sent, shard, shards, shares, totals, size), "doc_id long, h long, n_tokens long, t double, b double")
        if shards == 1:
            return scored
        done = stash(scored)
        sent.destroy()
        return done

    if shards == 1:
        sums = one(0)
    else:
        every = reduce(DataFrame.unionByName, (one(s) for s in range(shards))).groupBy("doc_id", "h").agg(F.max("n_tokens").alias("n_tokens"), F.count("*").alias("n"), F.sum("t").alias("t"), F.sum("b").alias("b"))
        copies = F.col("n") / shards
        sums = every.select("doc_id", "n_tokens", (F.col("t") / copies).alias("t"), (F.col("b") / copies).alias("b"), F.explode(F.sequence(F.lit(1).cast("long"), copies.cast("long"))))
    return _means(sums)


def _means(sums: DataFrame) -> DataFrame:
    mean = lambda c: F.round(F.coalesce(c, F.lit(0.0)) / F.greatest("n_tokens", F.lit(1)), 7)
    return sums.select("doc_id", "n_tokens", mean("t").alias("loss_target"), mean("b").alias("loss_background")).withColumn("score", F.round(F.col("loss_target") - F.col("loss_background"), 7))


def _losses(of_pair: np.ndarray, of_word: np.ndarray, seen: np.ndarray, share: float, total: int, size: int) -> np.ndarray:
    """Losses of tokens by the counts of their bigram, their word (-1: the unknown one) and the word before."""
    unigram = np.where(of_word >= 0, (of_word / total + SMOOTHING / size) / (1 + SMOOTHING), share)
    both = BIGRAM_SHARE * np.minimum(of_pair / np.maximum(seen, 1), 1.0) + (1 - BIGRAM_SHARE) * unigram
    return -np.log(np.where(seen > 0, both, unigram))


def _scorer(sent, shard: int, shards: int, shares: list[float], totals: tuple[int, int], size: int):
    def find(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
        """Places of the wanted keys, or -1; the distinct ones are looked up in order, as neighbours are near in the table."""
        some, at = np.unique(wanted.view(np.int64), return_inverse=True)
        place = np.searchsorted(keys, some)
        if not len(keys):
            return np.full(len(wanted), -1)
        place[keys[np.minimum(place, len(keys) - 1)] != some] = -1
        return place[at]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        word_table, pair_table = sent.value
        for batch, texts in blocks(batches, "text", 1 << 20):
            own, before, counts = _tokens(texts)
            keys, doc = _pair_keys(before, own), np.repeat(np.arange(len(texts)), counts)
            if shards > 1:
                mine = np.flatnonzero(np.mod(keys.view(np.int64) >> 1, shards) == shard)
                own, before, keys, doc = own[mine], before[mine], keys[mine], doc[mine]
            w, c, p = find(word_table[0], own), find(word_table[0], before), find(pair_table[0], keys)
            sums = []
            for side in (0, 1):
                of_word, of_pair = word_table[side + 1], pair_table[side + 1]
                sums.append(np.bincount(doc, _losses(of_pair[p], np.where(w >= 0, of_word[w], -1), of_word[c], shares[side], totals[side], size), len(texts)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(batch.schema.get_field_index("h")), pa.array(counts), *map(pa.array, sums)], names=["doc_id", "h", "n_tokens", "t", "b"])

    return run


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(chunk, body): ids and texts that ask for their counts together, as one compressed Arrow stream."""
    press, number, held, size = zstandard.ZstdCompressor(level=3), 0, [], 0

    def out() -> pa.RecordBatch:
        nonlocal number, size
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, held[0].schema) as stream:
            for x in held:
                stream.write_batch(x)
        row = pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId() << 32 | number]), pa.array([press.compress(sink.getvalue())], pa.binary())], names=["chunk", "body"])
        held.clear()
        number, size = number + 1, 0
        return row

    for batch, texts in blocks(batches, "text", 1 << 20):
        held.append(batch)
        size += sum(map(len, texts))
        if size >= CHUNK_BYTES:
            yield out()
    if held:
        yield out()


def _body(data: bytes) -> tuple[list, list[str]]:
    """Ids and texts of a chunk."""
    whole = pa.ipc.open_stream(zstandard.ZstdDecompressor().decompress(data)).read_all()
    return whole.column("doc_id"), [x or "" for x in whole.column("text").to_pylist()]


def _asked(own: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct keys of bigrams, words and START in order, and which of them each token's bigram and word are."""
    pairs, pair_at = np.unique(_pair_keys(before, own), return_inverse=True)
    some, word_at = np.unique(np.append(own, np.uint64(START)), return_inverse=True)
    keys = np.concatenate([pairs, some])
    order = np.argsort(keys)
    place = np.empty(len(keys), np.int64)
    place[order] = np.arange(len(keys))
    return keys[order], place[pair_at], place[len(pairs) + word_at]


def _ask(parts: int):
    """(part, chunk, block): the keys a chunk asks for, packed for each part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                own, before, _ = _tokens(_body(data)[1])
                keys = _asked(own, before)[0]
                at, some = _cut(keys, parts)
                yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(np.full(len(some), chunk)), pa.array([_packed(keys[at[p] : at[p + 1]]) for p in some.tolist()], pa.binary())], names=["part", "chunk", "block"])

    return run


def _model_blocks(parts: int):
    """(part, chunk, block): the model's keys and counts, packed for each part; they have no chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def out() -> pa.RecordBatch:
            got = pa.Table.from_batches(held)
            held.clear()
            key, target, background = (got.column(c).to_numpy() for c in ("key", "target", "background"))
            order = np.argsort(key.view(np.uint64))
            keys, target, background = key.view(np.uint64)[order], target[order], background[order]
            at, some = _cut(keys, parts)
            return pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.nulls(len(some), pa.int64()), pa.array([_packed(*(x[at[p] : at[p + 1]] for x in (keys, target, background))) for p in some.tolist()], pa.binary())], names=["part", "chunk", "block"])

        for batch in batches:
            held.append(batch)
            if sum(map(len, held)) >= FLUSH_TOKENS:
                yield out()
        if held:
            yield out()

    return run


def _answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(chunk, part, block): target and background counts of the keys that a chunk asked of this part, in their order."""
    model, asks = [], []
    for batch in batches:
        for part, chunk, block in zip(*(batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("part", "chunk", "block"))):
            if chunk is None:
                model.append(_unpacked(block, 2))
            else:
                asks.append((chunk, part, block))
    keys, target, background = (np.concatenate(x) for x in zip(*model)) if model else (np.zeros(0, np.uint64), *[np.zeros(0, np.uint32)] * 2)
    model = None
    order = np.argsort(keys)
    keys, target, background = keys[order], np.append(target[order], np.uint32(0)), np.append(background[order], np.uint32(0))
    press = zstandard.ZstdCompressor(level=3)
    for at in range(0, len(asks), 100):
        out = []
        for _, _, block in asks[at : at + 100]:
            wanted = _unpacked(block, 0)[0]
            place = np.searchsorted(keys, wanted)
            if len(keys):
                place[keys[np.minimum(place, len(keys) - 1)] != wanted] = -1  # the zero past the end
            out.append(press.compress(b"".join(np.ascontiguousarray(x[place].view(np.uint8).reshape(-1, 4).T).tobytes() for x in (target, background))))
        yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in asks[at : at + 100]]), pa.array([x[1] for x in asks[at : at + 100]], pa.int32()), pa.array(out, pa.binary())], names=["chunk", "part", "block"])


def _with_answers(shares: list[float], totals: tuple[int, int], size: int):
    """Losses of the documents of chunks; a chunk's rows follow each other by part, its body (part -1) first."""

    def finished(data: bytes, answers: list[bytes]) -> pa.RecordBatch:
        ids, texts = _body(data)
        own, before, counts = _tokens(texts)
        _, pair_at, word_at = _asked(own, before)
        start, word_at = word_at[-1], word_at[:-1]
        before_at = np.append(start, word_at[:-1])[: len(own)]
        before_at[before == START] = start
        unpack = zstandard.ZstdDecompressor().decompress
        sides = [np.frombuffer(unpack(x), np.uint8).reshape(2, 4, -1) for x in answers]
        doc, sums = np.repeat(np.arange(len(texts)), counts), []
        found = [np.concatenate([np.ascontiguousarray(x[side].T).view(np.uint32).ravel() for x in sides] or [np.zeros(0, np.uint32)]) for side in (0, 1)]
        known = found[1][word_at] > 0
        for side in (0, 1):
            losses = _losses(found[side][pair_at], np.where(known, found[side][word_at].astype(np.int64), -1), found[side][before_at], shares[side], totals[side], size)
            sums.append(np.bincount(doc, losses, len(texts)))
        return pa.RecordBatch.from_arrays([pa.concat_arrays(ids.chunks), pa.array(counts), *map(pa.array, sums)], names=["doc_id", "n_tokens", "t", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        body, answers = None, []
        for batch in batches:
            for part, block in zip(batch.column(batch.schema.get_field_index("part")).to_pylist(), batch.column(batch.schema.get_field_index("block")).to_pylist()):
                if part < 0:
                    if body is not None:
                        yield finished(body, answers)
                    body, answers = block, []
                else:
                    answers.append(block)
        if body is not None:
            yield finished(body, answers)

    return run


def _joined_scores(docs: DataFrame, model: Model) -> DataFrame:
    """Scores by a model of any size: chunks of documents ask the parts of the model for the counts of their keys.

    Keys are asked for once per chunk, so no part is hot; the answers go back in the keys' order and name no key.  Chunks are
    fixed by being written.
    """
    parts = _parts(docs)
    chunks = stash(docs.mapInArrow(_chunks, "chunk long, body binary"))
    kind = "part int, chunk long, block binary"
    asks = chunks.mapInArrow(_ask(parts), kind).union(model.pairs.union(model.words).mapInArrow(_model_blocks(parts), kind))
    answers = stash(asks.repartitionById(parts, "part").mapInArrow(_answer, "chunk long, part int, block binary"))
    rows = chunks.select("chunk", F.lit(-1).alias("part"), F.col("body").alias("block")).union(answers).repartition("chunk").sortWithinPartitions("chunk", "part")
    shares = [float(model.flat(np.float64(x), side)) for side, x in enumerate(model.rare)]
    return _means(rows.mapInArrow(_with_answers(shares, model.totals, model.size), "doc_id long, n_tokens long, t double, b double"))


def score(docs: DataFrame, model: Model, model_rows: int = MODEL_ROWS, shards: int = SHARDS) -> DataFrame:
    """doc_id, n_tokens, loss_target, loss_background and score (their difference) of every row."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    passes = -(-max(1, model.rows) // max(1, model_rows))
    if passes > shards or model.size > model_rows:
        return _joined_scores(slim, model)
    return _sent_scores(slim, model, passes)


def cross_entropy_difference(docs: DataFrame, labels: DataFrame, holdout: int = 0) -> DataFrame:
    return score(docs, fit(docs, labels, holdout))
