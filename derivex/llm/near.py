"""Near-dedup by weighted Jaccard similarity of word shingles, with BagMinHash signatures.

A text is a bag of five-word shingles.  Its signature has ``BANDS * ROWS`` components; two texts agree in a component with
the probability of their weighted Jaccard similarity.  Weights are cut at 1, 2, 4, ... into dyadic ranges.  A shingle has a
Poisson process of (time, component, level) points on each range, seeded by shingle and range, at a rate of the range's
width; the points whose level is below the shingle's weight count, and a component's value is its earliest point.  Whole
ranges below the weight need no levels, so heavy shingles cost the logarithm of their weight.

Texts with one word sequence are put together first.  Within a band's bucket, every text is compared with a leader, in
two rounds of different leaders, and at last with all texts of its buckets that are not yet in its class and share one of the
first tokens of the two bags, the rarest first.  Bags that meet the threshold share one of these always.  So no candidate pair
between different classes that can meet the threshold is left out, while copies that each differ in words of their own, and
fall short of it, do not meet pair by pair.  Pairs whose bags' sizes rule out the threshold, or whose signatures differ by more than similar texts' do in one pair of ten million,
are not read again.  Pairs count if their bags' overlap (sum of minima over sum of maxima) is ``THRESHOLD`` or more, counted exactly on 64-bit shingle hashes.

Defined results: null and empty texts are alone in their classes; texts of one to four words are one shingle; rows with one
doc_id are one document; rows without doc_id are kept and not compared; empty tables give empty results; further columns
are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import blocks, checked_broadcast, stash
from derivex.llm.shingles import WIDTH, mix, sequence_hashes, shingles, words

BANDS, ROWS = 32, 7
#: Four bits of each component, packed.  At the threshold 42 of 224 nibbles differ, with a deviation of 5.8; pairs beyond the limit,
#: more than five deviations above, are not read again.  A pair at the threshold itself meets that once in ten million, which is
#: nothing beside the bands' own miss of one in two thousand.
NIBBLES_LIMIT = 75
WORDS = -(-BANDS * ROWS // 16)
#: Rounds of leaders of buckets, before documents meet over the first tokens of their bags.
LEADER_ROUNDS = 2
#: Slots in which tokens are counted to order them (a power of two); slots shared by chance only make the order less even.
ORDER_SLOTS = 1 << 20
#: Ids of documents in buckets that are sent to every reader; beyond, the texts are shuffled to them.
BROADCAST_IDS = 1_000_000
THRESHOLD = 0.8
_GOLDEN = 0x9E3779B97F4A7C15
_GOLD = np.uint64(_GOLDEN)


def _step(k: int) -> np.uint64:
    return np.uint64(k * _GOLDEN & 0xFFFFFFFFFFFFFFFF)


def bags(hashes: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (text, shingle) with weights: owner, shingle, weight, by owner."""
    owner = np.repeat(np.arange(len(counts)), counts)
    order = np.lexsort((hashes, owner))
    h, o = hashes[order], owner[order]
    first = np.ones(len(h), bool)
    first[1:] = (h[1:] != h[:-1]) | (o[1:] != o[:-1])
    at = np.flatnonzero(first)
    return o[at], h[at], np.diff(np.append(at, len(h)))


def bag_minhash(owner: np.ndarray, element: np.ndarray, weight: np.ndarray, texts: int, size: int) -> np.ndarray:
    """Signatures (texts, size) of bags; texts without elements keep infinity."""
    out = np.full((texts, size), np.inf)
    total = np.bincount(owner, weights=weight, minlength=texts)
    todo = total > 0
    reach = size * (math.log(size) + 4.0)
    while todo.any():
        limit = np.where(todo, reach / np.maximum(total, 1), 0.0)
        flat = out.reshape(-1)
        for level in range(int(weight.max()).bit_length() + 1):
            low = 0 if level == 0 else 1 << (level - 1)
            width = 1 if level == 0 else 1 << (level - 1)
            at = np.flatnonzero((weight > low) & todo[owner])
            if not len(at):
                break
            own, top, cap, seed = owner[at], weight[at], limit[owner[at]], mix(element[at] + _step(level + 1))
            time, k = np.zeros(len(at)), 0
            while len(own):
                k += 1
                draw = mix(seed + _step(k))
                time = time - np.log(((draw >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / width
                live = time < cap
                own, top, cap, seed, time = own[live], top[live], cap[live], seed[live], time[live]
                if not len(own):
                    break
                second = mix(draw[live] ^ np.uint64(0xD6E8FEB86659FD93))
                place = (second % np.uint64(size)).astype(np.int64)
                y = low + ((second >> np.uint64(32)).astype(np.float64) * 2.0**-32 * width).astype(np.int64)
                good = y < top
                np.minimum.at(flat, own[good] * size + place[good], time[good])
        todo &= np.isinf(out).any(axis=1)
        out[todo] = np.inf
        reach *= 2
    return out


def band_values(signature: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """A hash of each band, the band's number included."""
    bits = signature.view(np.uint64).reshape(len(signature), bands, rows)
    out = np.arange(1, bands + 1, dtype=np.uint64)[None, :] * _GOLD + np.zeros((len(signature), 1), np.uint64)
    for i in range(rows):
        out = mix(out + bits[:, :, i])
    return out


def signature_nibbles(signature: np.ndarray) -> np.ndarray:
    """Four bits of each component, packed in ``WORDS`` 64-bit words."""
    nibbles = (mix(signature.view(np.uint64)) & np.uint64(15)).astype(np.uint8)
    padded = np.zeros((len(nibbles), WORDS * 16), np.uint8)
    padded[:, : nibbles.shape[1]] = nibbles
    return np.ascontiguousarray(padded[:, 0::2] << 4 | padded[:, 1::2]).view(np.int64)


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, texts in blocks(batches, "text", 1 << 20):
        hashes, counts = words(texts)
        one, two = sequence_hashes(hashes, counts)
        own, number = shingles(hashes, counts)
        signature = bag_minhash(*bags(own, number), len(texts), BANDS * ROWS) if len(own) else np.zeros((len(texts), BANDS * ROWS))
        lists = [pa.ListArray.from_arrays(pa.array(np.arange(0, (len(texts) + 1) * x.shape[1], x.shape[1], dtype=np.int32)), pa.array(x.reshape(-1).view(np.int64))) for x in (band_values(signature), signature_nibbles(signature))]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts), pa.array(one.view(np.int64)), pa.array(two.view(np.int64)), *lists], names=["doc_id", "n_words", "seq1", "seq2", "bands", "bits"])


def _bag_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Bags as sets: the n-th occurrence of a shingle gets a hash of its own."""
    for batch, texts in blocks(batches, "text", 1 << 20):
        own, number = shingles(*words(texts))
        owner = np.repeat(np.arange(len(number)), number)
        order = np.lexsort((own, owner))
        h, o = own[order], owner[order]
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (o[1:] != o[:-1])
        start = np.maximum.accumulate(np.where(new, np.arange(len(h)), 0)) if len(h) else np.zeros(0, np.int64)
        keys = mix(h + (np.arange(len(h)) - start).astype(np.uint64) * _GOLD)
        offsets = np.concatenate([[0], np.cumsum(number)]).astype(np.int32)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys.view(np.int64)))], names=["doc_id", "bag"])


def bag_table(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """Bags of the wanted documents, written once.  Their ids go to the readers while their counted number allows it."""
    ids = stash(wanted.distinct())
    kept = docs.join(checked_broadcast(ids, ids.count(), BROADCAST_IDS), "doc_id", "left_semi")
    return stash(kept.mapInArrow(_bag_keys, "doc_id long, bag array<long>").dropDuplicates(["doc_id"]))


def verify(pairs: DataFrame, bag: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The pairs (a, b) whose bags overlap enough."""
    left = bag.select(F.col("doc_id").alias("a"), F.col("bag").alias("bag_a"))
    right = bag.select(F.col("doc_id").alias("b"), F.col("bag").alias("bag_b"))
    both = pairs.join(right, "b").join(left, "a")
    shared = F.size(F.array_intersect("bag_a", "bag_b"))
    return both.where(shared >= threshold * (F.size("bag_a") + F.size("bag_b") - shared)).select("a", "b")


def _differing(x: str, y: str) -> Column:
    """Differing nibbles of two rows' packed signatures."""

    def one(i: int) -> Column:
        d = F.col(x)[i].bitwiseXOR(F.col(y)[i])
        d = d.bitwiseOR(F.shiftrightunsigned(d, 2))
        return F.bit_count(d.bitwiseOR(F.shiftrightunsigned(d, 1)).bitwiseAND(0x1111111111111111))

    return sum((one(i) for i in range(1, WORDS)), one(0))


def _ordered(wide: Broadcast):
    """Bags as rows (doc, token, place): the first tokens of each bag, the rarest first, that a bag similar to it cannot all lack."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, threshold = wide.value
        for batch in batches:
            bag = batch.column(batch.schema.get_field_index("bag"))
            number = np.asarray(pa.compute.list_value_length(bag)).astype(np.int64)
            token = np.asarray(pa.compute.list_flatten(bag))
            owner = np.repeat(np.arange(len(number)), number)
            order = np.lexsort((token, seen[token & (ORDER_SLOTS - 1)], owner))
            place = np.arange(len(order)) - np.repeat(np.cumsum(number) - number, number)
            first = np.flatnonzero(place <= (number - np.ceil(threshold * number - 1e-9))[owner])
            yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index("doc_id")).take(pa.array(owner[first])), pa.array(token[order[first]]), pa.array(place[first])], names=["doc", "token", "place"])

    return run


def first_tokens(bag: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(doc, token, place) of the tokens that lead each bag.  All bags order tokens by how often their slot is met, then by hash.

    The least token that two bags share stands at ``place`` in both; behind it either has too few tokens for the threshold, unless
    its places are within both bags' first ones.  Any order gives the same links; this one makes the first tokens rare.
    """
    slots = bag.select(F.explode("bag").alias("token")).groupBy(F.col("token").bitwiseAND(ORDER_SLOTS - 1).alias("slot")).count().toArrow()  # at most ORDER_SLOTS rows
    seen = np.zeros(ORDER_SLOTS, np.int64)
    seen[slots.column("slot").to_numpy()] = slots.column("count").to_numpy()
    return bag.mapInArrow(_ordered(bag.sparkSession.sparkContext.broadcast((seen, threshold))), "doc long, token long, place long")


def link_buckets(buckets: DataFrame, bag: DataFrame, threshold: float = THRESHOLD) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) that join all classes which candidate pairs join, and the classes (id, label).  ``buckets``: band, doc, bits, bands, size.

    First rounds take one leader of every bucket (the smallest document, then one by hash) and verify it against the bucket's
    documents of other classes.  Then documents meet over the first tokens of their bags, which bags that are similar enough
    cannot lack: once with the document that has a token earliest, at last all pairs between different classes.
    """
    label, tested, every = None, None, None
    fits = (F.col("size") >= threshold * F.col("other_size")) & (F.col("other_size") >= threshold * F.col("size"))
    tokens = None
    for k in range(LEADER_ROUNDS + 2):
        if label is None:
            named = buckets.withColumn("label", F.col("doc"))
        else:
            named = buckets.join(label, buckets.doc == label.id, "left").select("band", "doc", "bits", "bands", "size", F.coalesce("label", "doc").alias("label"))
            split = named.groupBy("band").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("band")
            named = stash(named.join(split, "band"))
        if k < LEADER_ROUNDS:
            rank = F.col("doc") if k == 0 else F.xxhash64("doc", F.lit(k))
            lead = named.groupBy("band").agg(F.min_by(F.struct("doc", "label", "bits", "size"), rank).alias("l")).select("band", F.col("l.doc").alias("other"), F.col("l.label").alias("other_label"), F.col("l.bits").alias("other_bits"), F.col("l.size").alias("other_size"))
            near = named.join(lead, (named.band == lead.band) & (named.label != lead.other_label) & fits & (_differing("bits", "other_bits") <= NIBBLES_LIMIT))
        else:
            open_ = named.groupBy("doc").agg(F.first("label").alias("label"), F.first("bits").alias("bits"), F.first("bands").alias("bands"), F.first("size").alias("size"))
            if tokens is None:
                tokens = stash(first_tokens(bag.join(open_.select(F.col("doc").alias("doc_id")), "doc_id", "left_semi"), threshold))
            held = tokens.join(open_.select("doc", "label", "size"), "doc")
            split = held.groupBy("token").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("token")
            held = stash(held.join(split, "token"))
            own = [F.col("token").alias("other_token"), F.col("doc").alias("other"), *[F.col(c).alias(f"other_{c}") for c in ("label", "size", "place")]]
            if k == LEADER_ROUNDS:
                lead = held.groupBy("token").agg(F.min_by(F.struct("doc", "label", "size", "place"), F.struct("place", "doc")).alias("l")).select("token", "l.*").select(*own)
                apart = held.label != lead.other_label
            else:
                lead = held.select(*own)
                apart = held.label < lead.other_label
            least = F.ceil(threshold / (1 + threshold) * (F.col("size") + F.col("other_size")) - 1e-9)  # tokens that similar bags share
            leads = (F.col("place") <= F.col("size") - least) & (F.col("other_place") <= F.col("other_size") - least)
            # signatures are met after the tokens: comparing them within the join would cost every pair that shares a token
            met = held.join(lead, (held.token == lead.other_token) & apart & fits & leads).select("doc", "other").distinct()
            signed = lambda side: open_.select(F.col("doc").alias(side), F.col("bits").alias(f"{side}_bits"), F.col("bands").alias(f"{side}_bands"))
            near = met.join(signed("doc"), "doc").join(signed("other"), "other").where((_differing("doc_bits", "other_bits") <= NIBBLES_LIMIT) & F.arrays_overlap("doc_bands", "other_bands"))
        pairs = near.select(F.least("doc", "other").alias("a"), F.greatest("doc", "other").alias("b")).distinct()
        pairs = stash(pairs if tested is None else pairs.join(tested, ["a", "b"], "left_anti"))
        if pairs.isEmpty() and k:
            continue
        tested = pairs if tested is None else tested.union(pairs)
        found = stash(verify(pairs, bag, threshold))
        every = found if every is None else every.union(found)
        label = components(found) if label is None else merged(label, found)
    return every, label


def merged(label: DataFrame, links: DataFrame) -> DataFrame:
    """Components after further links: only the classes that the links join are walked again."""
    name = lambda side: label.select(F.col("id").alias(f"id_{side}"), F.col("label").alias(f"label_{side}"))
    between = links.join(name("a"), F.col("a") == F.col("id_a"), "left").join(name("b"), F.col("b") == F.col("id_b"), "left").select(F.coalesce("label_a", "a").alias("a"), F.coalesce("label_b", "b").alias("b")).where("a <> b").distinct()
    moved = components(between).select(F.col("id").alias("from"), F.col("label").alias("to"))
    ids = label.unionByName(moved.select(F.col("from").alias("id"), F.col("from").alias("label")).join(label, "id", "left_anti"))
    return stash(ids.join(moved, ids.label == F.col("from"), "left").select("id", F.coalesce("to", "label").alias("label")))


def components(edges: DataFrame) -> DataFrame:
    """(id, label): the smallest id of each id's connected component.  Labels jump to their labels, so rounds are logarithmic."""
    both = stash(edges.select("a", "b").union(edges.select("b", "a")).where("a <> b").distinct())
    labels = both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("label"))
    while True:
        labels = stash(labels)
        near = both.join(labels, both.b == labels.id).groupBy("a").agg(F.min("label").alias("other"))
        low = labels.join(near, labels.id == near.a).select("id", F.col("label").alias("was"), F.least("label", "other").alias("label"))
        up = labels.select(F.col("id").alias("up_id"), F.col("label").alias("up_label"))
        new = stash(low.join(up, low.label == up.up_id, "left").select("id", "was", F.least("label", F.coalesce("up_label", "label")).alias("label")))
        if new.where("was <> label").isEmpty():
            return new.select("id", "label")
        labels = new.select("id", "label")


def near_groups(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row per row of ``docs``: doc_id, class_id (smallest doc_id of its class), class_size (documents), kept (doc_id = class_id)."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    known = slim.where("doc_id is not null")
    signed = stash(known.mapInArrow(_sign, "doc_id long, n_words long, seq1 long, seq2 long, bands array<long>, bits array<long>"))
    worded = signed.where("n_words > 0")
    # copies of one word sequence: pre-aggregated, so a group of any size is one row after the shuffle
    reps = stash(worded.groupBy("seq1", "seq2").agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands"), F.first("bits").alias("bits"), F.greatest(F.first("n_words") - WIDTH + 1, F.lit(1)).alias("size")))
    many = stash(worded.groupBy("doc_id").agg(F.countDistinct("seq1", "seq2").alias("n")).where("n > 1").select("doc_id"))
    held = reps.select(F.col("rep").alias("doc"), F.explode("bands").alias("band"))
    shared = held.groupBy("band").count().where("count > 1").select("band")
    met = stash(held.join(shared, "band", "left_semi"))
    buckets = stash(met.join(reps.select(F.col("rep").alias("doc"), "bits", "bands", "size"), "doc"))
    _, label = link_buckets(buckets, bag_table(known, met.select(F.col("doc").alias("doc_id"))), threshold)
    # rows of one doc_id with several word sequences join their classes
    owner = worded.join(reps.select("seq1", "seq2", "rep"), ["seq1", "seq2"]).select("doc_id", "rep")
    if not many.isEmpty():
        label = merged(label, owner.join(many, "doc_id", "left_semi").select(F.col("rep").alias("a"), F.col("doc_id").alias("b")).distinct())
    classed = owner.join(label, owner.rep == label.id, "left").select("doc_id", F.coalesce("label", "rep").alias("class_id")).groupBy("doc_id").agg(F.min("class_id").alias("class_id"))
    lone = signed.where("n_words = 0").select("doc_id").distinct().join(classed, "doc_id", "left_anti").withColumn("class_id", F.col("doc_id"))
    every = stash(classed.unionByName(lone))
    sizes = every.groupBy("class_id").agg(F.count("*").alias("class_size"))
    rows = slim.select("doc_id").join(every.join(sizes, "class_id"), "doc_id", "left")
    return rows.select("doc_id", "class_id", F.coalesce("class_size", F.lit(1)).cast("long").alias("class_size"), F.coalesce(F.col("doc_id") == F.col("class_id"), F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` without the documents that are near copies of a kept one."""
    gone = stash(near_groups(docs, threshold).where("not kept").select(F.col("doc_id").alias("__gone")).distinct())
    return docs.join(gone, docs.doc_id == gone["__gone"], "left_anti")
