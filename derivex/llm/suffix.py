"""Exact substring dedup over all documents by hash-compared suffix sorting around anchors.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts earlier (in a smaller doc_id, or earlier in the same
document).  Sorting the suffixes of all bytes would move many times the input, so suffixes are sorted only where strings can
repeat.  Every string has an anchor that its own bytes decide: the place of its smallest hashed ``GRAM``-byte gram.  Equal
strings have equal anchors at equal offsets, so strings are compared only among the anchors of one gram, about one in forty
positions, and grams that occur once are dropped after one aggregation.  An anchor stands for the run of strings it decides,
its context.

Anchors with one context are copies of its first place.  Where a gram has several contexts, they are suffix-sorted to the
right of the anchor and, reversed, to its left: a mergesort, all groups at once, whose comparisons find the common extension
by binary search over prefix polynomial hashes.  Neighbours' common extensions cut the two orders into classes of equal
strings at every offset.  Hash matches that the sort used are checked byte by byte; a chunk with a collision is sorted by its
bytes.  Grams with more than ``GROUP_ROWS`` contexts are not gathered: their strings are hashed and the first place of each is
an aggregation, combined before the shuffle.

Defined results: null text is empty; texts under 100 bytes lose nothing; a null doc_id is smaller than all others; equal rows
of one doc_id are one document, and different texts of one doc_id are ordered by start, then by hash; empty tables give empty
results; further columns are ignored; long texts are processed whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import blocks, stash
from derivex.llm.shingles import mix, powers, prefix_hashes, span_hashes

LENGTH, GRAM = 100, 20
GRAMS = LENGTH - GRAM + 1
GROUP_ROWS = 20_000
CHUNK_ROWS = 20_000
NO_ID = -(1 << 63)
_PLACE_BITS = np.uint64(31)
_PLACE_MASK = np.uint64((1 << 31) - 1)

ANCHOR = pa.schema([("h", pa.int64()), ("ctx", pa.int64()), ("doc", pa.int64()), ("part", pa.int64()), ("place", pa.int64())])
ANCHOR_DDL = "h long, ctx long, doc long, part long, place long"


def sliding_min(keys: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every window of ``width``, by block-wise running minima from both sides."""
    n = len(keys)
    padded = np.full(-(-n // width) * width, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = keys
    grid = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(grid, axis=1).reshape(-1)
    back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(back[: n - width + 1], ahead[width - 1 : n])


def anchors(data: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, ...]:
    """Anchors of the strings of joined documents: gram hash, context hash, document, anchor, first and last string's offset before it."""
    none = tuple(np.zeros(0, np.int64) for _ in range(6))
    if len(data) < LENGTH:
        return none
    prefix = prefix_hashes(data)
    _, down = powers(len(prefix))
    grams = mix((prefix[GRAM:] - prefix[:-GRAM]) * down[: len(prefix) - GRAM])
    at = np.arange(len(grams), dtype=np.uint64)
    lowest = sliding_min((grams & ~_PLACE_MASK) | at, GRAMS)
    anchor = (lowest & _PLACE_MASK).astype(np.int64)
    ends = np.cumsum(lengths)
    owner = np.repeat(np.arange(len(lengths)), lengths)[: len(anchor)]
    start = np.arange(len(anchor))
    whole = np.flatnonzero(start + LENGTH <= ends[owner])
    if not len(whole):
        return none
    anchor, owner = anchor[whole], owner[whole]
    new = np.ones(len(whole), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (owner[1:] != owner[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(whole)) - 1
    a, doc = anchor[first], owner[first]
    s, e = whole[first], whole[last]
    ctx = mix(span_hashes(prefix, s, e + LENGTH) + (a - s).astype(np.uint64))
    return grams[a].view(np.int64), ctx.view(np.int64), doc, a - (ends - lengths)[doc], a - s, a - e


def _anchor_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, texts in blocks(batches, "text", 1 << 20):
        raw = [x.encode() for x in texts]
        lengths = np.array([len(x) for x in raw], np.int64)
        h, ctx, doc, a, lo, hi = anchors(np.frombuffer(b"".join(raw), np.uint8), lengths)
        if len(h):
            parts = batch.column(2).to_numpy(zero_copy_only=False).astype(np.int64)
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(ctx), pa.array(ids[doc]), pa.array(parts[doc]), pa.array(a << 28 | lo << 8 | hi)], schema=ANCHOR)


# --- suffix sort of contexts ---------------------------------------------------------------------------------------------


class Sides:
    """Byte strings of rows as a padded matrix with prefix hashes; all comparisons are between whole columns of rows."""

    def __init__(self, rows: list[bytes], width: int) -> None:
        self.lengths = np.array([len(x) for x in rows], np.int64)
        self.bytes = np.zeros((len(rows), width + 1), np.uint8)
        inside = np.arange(width + 1)[None, :] < self.lengths[:, None]
        self.bytes[inside] = np.frombuffer(b"".join(rows), np.uint8)
        up, _ = powers(width + 1)
        self.hashes = np.zeros((len(rows), width + 2), np.uint64)
        np.cumsum((self.bytes.astype(np.uint64) + np.uint64(1)) * up, axis=1, out=self.hashes[:, 1:])

    def common(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Length of the common extension of rows x and y, by binary search on prefix hashes."""
        low, high = np.zeros(len(x), np.int64), np.minimum(self.lengths[x], self.lengths[y])
        for _ in range(int(self.hashes.shape[1]).bit_length()):
            mid = (low + high + 1) >> 1
            same = self.hashes[x, mid] == self.hashes[y, mid]
            low, high = np.where(same, mid, low), np.where(same, high, np.maximum(mid - 1, low))
        return low

    def compare(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        t = self.common(x, y)
        ended = (t >= self.lengths[x]) | (t >= self.lengths[y])
        return np.where(ended, np.sign(self.lengths[x] - self.lengths[y]), np.sign(self.bytes[x, t].astype(np.int64) - self.bytes[y, t]))

    def sort(self, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Rows in order within their groups (rows of a group are neighbours): bottom-up mergesort over all groups at once."""
        order = np.arange(len(start))
        run = 1
        while run < size.max(initial=0):
            at = np.flatnonzero(size > run)
            base, n, x = start[at], size[at], order[at]
            q = at - base
            own = q // run
            other = (own ^ 1) * run
            low, high = np.minimum(other, n), np.minimum(other + run, n)
            begin = low.copy()
            left = own % 2 == 0
            while len(live := np.flatnonzero(low < high)):
                mid = (low[live] + high[live]) >> 1
                c = self.compare(x[live], order[base[live] + mid])
                right = np.where(left[live], c > 0, c >= 0)
                low[live], high[live] = np.where(right, mid + 1, low[live]), np.where(right, high[live], mid)
            out = order.copy()
            out[base + np.minimum(own, own ^ 1) * run + (q - own * run) + (low - begin)] = x
            order, run = out, run * 2
        return order

    def neighbours(self, order: np.ndarray, start: np.ndarray) -> np.ndarray:
        """Common extension of each sorted row with the one before it; -1 at a group's first."""
        out = self.common(order, np.roll(order, 1))
        out[start == np.arange(len(start))] = -1
        return out

    def sorted_rows(self, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = self.sort(start, size)
        shared = self.neighbours(order, start)
        before = np.roll(order, 1)
        used = np.arange(self.bytes.shape[1])[None, :] < shared[:, None]
        if ((self.bytes[order] != self.bytes[before]) & used).any():  # a hash collision: sort by the bytes
            text = [self.bytes[i, : n].tobytes() for i, n in enumerate(self.lengths)]
            order = np.array(sorted(range(len(text)), key=lambda i: (start[i], text[i])), np.int64)
            before = np.roll(order, 1)
            limit = np.minimum(self.lengths[order], self.lengths[before])
            differ = (self.bytes[order] != self.bytes[before]) | (np.arange(self.bytes.shape[1])[None, :] >= limit[:, None])
            shared = np.argmax(differ, axis=1)
            shared[start == np.arange(len(start))] = -1
        return order, shared


def repeated_strings(group: np.ndarray, doc: np.ndarray, part: np.ndarray, place: np.ndarray, contexts: list[bytes]) -> np.ndarray:
    """For rows sorted by group: does the string at offset o before the anchor also start earlier?  (rows, offsets)."""
    n = len(group)
    lo, hi = place >> 8 & 255, place & 255
    new = np.ones(n, bool)
    new[1:] = group[1:] != group[:-1]
    first = np.flatnonzero(new)
    number = np.cumsum(new) - 1
    start, size = first[number], np.diff(np.append(first, n))[number]
    right = Sides([c[k:] for c, k in zip(contexts, lo)], LENGTH)
    left = Sides([c[:k][::-1] for c, k in zip(contexts, lo)], GRAMS)
    r_order, r_shared = right.sorted_rows(start, size)
    l_order, l_shared = left.sorted_rows(start, size)
    rank = np.lexsort((part, place >> 28, doc))
    flagged = np.zeros((n, GRAMS), bool)
    r_class, l_class = np.empty(n, np.int64), np.empty(n, np.int64)
    for o in range(GRAMS):
        inside = (hi <= o) & (o <= lo)
        if not inside.any():
            continue
        r_class[r_order] = np.cumsum(r_shared < LENGTH - o)
        l_class[l_order] = np.cumsum(l_shared < o)
        rows = rank[inside[rank]]
        keys = r_class[rows] * (n + 1) + l_class[rows]
        later = np.ones(len(rows), bool)
        later[np.unique(keys, return_index=True)[1]] = False
        flagged[rows[later], o] = True
    return flagged


SPAN_DDL = "doc long, part long, s long, e long"


def _runs(doc: np.ndarray, part: np.ndarray, place: np.ndarray, flagged: np.ndarray) -> pa.RecordBatch:
    """Covered byte ranges of flagged strings: one per run of neighbouring starts."""
    edge = np.diff(np.pad(flagged.astype(np.int8), ((0, 0), (1, 1))), axis=1)
    row, low = np.nonzero(edge == 1)
    _, high = np.nonzero(edge == -1)  # in the same order: by row, then by offset
    a = (place >> 28)[row]
    return pa.RecordBatch.from_arrays([pa.array(doc[row]), pa.array(part[row]), pa.array(a - (high - 1)), pa.array(a - low + LENGTH)], names=["doc", "part", "s", "e"])


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (h, doc, part, place, context) sorted by h, in chunks of whole groups."""
    held: list[pa.RecordBatch] = []

    def done(rows: pa.Table) -> pa.RecordBatch:
        h, doc, part, place = (rows.column(i).to_numpy() for i in range(4))
        order = np.lexsort((place, part, doc, h))
        once = np.ones(len(h), bool)  # rows that repeat in the table bring their contexts once
        once[1:] = (np.diff(h[order]) != 0) | (np.diff(doc[order]) != 0) | (np.diff(part[order]) != 0) | (np.diff(place[order]) != 0)
        rows = rows.take(order[once])
        h, doc, part, place = (rows.column(i).to_numpy() for i in range(4))
        return _runs(doc, part, place, repeated_strings(h, doc, part, place, rows.column(4).to_pylist()))

    for batch in batches:
        held.append(batch)
        if sum(map(len, held)) >= CHUNK_ROWS:
            rows = pa.Table.from_batches(held)
            h = rows.column(0).to_numpy()
            cut = int(np.searchsorted(h, h[-1]))  # the last group may go on
            if cut:
                yield done(rows.slice(0, cut))
                held = rows.slice(cut).combine_chunks().to_batches()
    if held and sum(map(len, held)):
        yield done(pa.Table.from_batches(held))


def _strings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All strings of contexts, as two hashes with their places."""
    for batch in batches:
        for at in range(0, len(batch), 2000):
            rows = batch.slice(at, 2000)
            contexts = rows.column(4).to_pylist()
            place = rows.column(3).to_numpy()
            lengths = np.array([len(x) for x in contexts], np.int64)
            data = np.frombuffer(b"".join(contexts), np.uint8)
            prefix = prefix_hashes(data)
            number = lengths - LENGTH + 1
            row = np.repeat(np.arange(len(rows)), number)
            off = np.arange(len(row)) - np.repeat(np.cumsum(number) - number, number)
            s = (np.cumsum(lengths) - lengths)[row] + off
            one = span_hashes(prefix, s, s + LENGTH)
            two = mix(span_hashes(prefix, s, s + LENGTH // 2) + mix(span_hashes(prefix, s + LENGTH // 2, s + LENGTH)))
            start = ((place >> 28) - (place >> 8 & 255))[row] + off
            yield pa.RecordBatch.from_arrays([pa.array(one.view(np.int64)), pa.array(two.view(np.int64)), pa.array(rows.column(1).to_numpy()[row]), pa.array(start), pa.array(rows.column(2).to_numpy()[row])], names=["s1", "s2", "doc", "start", "part"])


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    unpack = zstandard.ZstdDecompressor().decompress
    for batch in batches:
        out: list[list] = [[] for _ in range(6)]
        for doc, part, blob, wanted in zip(*(batch.column(batch.schema.get_field_index(x)).to_pylist() for x in ("doc", "part", "blob", "wanted"))):
            text = unpack(blob)
            for x in wanted:
                a, lo, hi = x["place"] >> 28, x["place"] >> 8 & 255, x["place"] & 255
                for column, value in zip(out, (x["h"], doc, part, x["place"], text[a - lo : a - hi + LENGTH], x["hot"])):
                    column.append(value)
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.bool_()))], names=["h", "doc", "part", "place", "context", "hot"])


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    press = zstandard.ZstdCompressor(level=3).compress
    for batch, texts in blocks(batches, "text"):
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([press(x.encode()) for x in texts], pa.binary())], names=["doc", "part", "blob"])


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    unpack = zstandard.ZstdDecompressor().decompress
    for batch in batches:
        out: list[list] = [[], [], [], []]
        for doc, blob, spans in zip(*(batch.column(batch.schema.get_field_index(x)).to_pylist() for x in ("doc", "blob", "spans"))):
            text = unpack(blob)
            merged: list[list[int]] = []
            for x in sorted((x["s"], x["e"]) for x in spans or ()):
                if merged and x[0] <= merged[-1][1]:
                    merged[-1][1] = max(merged[-1][1], x[1])
                else:
                    merged.append([*x])
            edges = [0, *(i for x in merged for i in x), len(text)]
            for column, value in zip(out, (None if doc == NO_ID else doc, len(text), [{"start": a, "end": b} for a, b in merged], b"".join(text[i:j] for i, j in zip(edges[0::2], edges[1::2])))):
                column.append(value)
        spans_type = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], spans_type), pa.array(out[3], pa.binary())], names=["doc_id", "n_bytes", "removed", "kept"])


def repeated_spans(keyed: DataFrame, packed: DataFrame, group_rows: int = GROUP_ROWS) -> DataFrame:
    """Byte ranges (doc, part, s, e) covered by strings that also start earlier."""
    rows = keyed.mapInArrow(_anchor_rows, ANCHOR_DDL)
    # written, so that the join's sides are both plain shuffles and a hot gram's rows can be split
    shared = stash(rows.groupBy("h").count().where("count > 1").select("h"))
    dup = stash(rows.join(shared, "h", "left_semi").withColumn("offsets", F.col("place").bitwiseAND(0xFFFF)))
    me = F.struct("doc", "place", "part")  # of one context and offsets: by start, then by part
    first = dup.groupBy("h", "ctx", "offsets").agg(F.min(me).alias("first"), F.count("*").alias("n"))
    first = stash(first)
    copies = dup.join(first.where("n > 1").drop("n"), ["h", "ctx", "offsets"]).where(me > F.col("first"))
    a = F.call_function("shiftright", F.col("place"), F.lit(28))
    lo, hi = F.call_function("shiftright", F.col("place"), F.lit(8)).bitwiseAND(255), F.col("place").bitwiseAND(255)
    whole = copies.select("doc", "part", (a - lo).alias("s"), (a - hi + LENGTH).alias("e"))
    many = first.groupBy("h").agg(F.count("*").alias("contexts")).where("contexts > 1")
    reps = first.join(many, "h").select("h", F.col("first.doc").alias("doc"), F.col("first.part").alias("part"), F.col("first.place").alias("place"), (F.col("contexts") > group_rows).alias("hot"))
    wanted = reps.groupBy("doc", "part").agg(F.collect_list(F.struct("h", "place", "hot")).alias("wanted"))
    found = stash(packed.join(wanted, ["doc", "part"]).mapInArrow(_contexts, "h long, doc long, part long, place long, context binary, hot boolean"))
    cool = found.where("not hot").select("h", "doc", "part", "place", "context").repartition("h").sortWithinPartitions("h").mapInArrow(_compare, SPAN_DDL)
    strings = found.where("hot").select("h", "doc", "part", "place", "context").mapInArrow(_strings, "s1 long, s2 long, doc long, start long, part long")
    mine = F.struct("doc", "start", "part")
    earliest = strings.groupBy("s1", "s2").agg(F.min(mine).alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    hot = strings.join(earliest, ["s1", "s2"]).where(mine > F.col("first")).select("doc", "part", F.col("start").alias("s"), (F.col("start") + LENGTH).alias("e"))
    return whole.unionByName(cool).unionByName(hot)


def remove_repeats(docs: DataFrame, group_rows: int = GROUP_ROWS) -> DataFrame:
    """doc_id, n_bytes, removed (maximal byte ranges) and the kept bytes of every row."""
    slim = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    hashed = slim.select("doc", F.xxhash64("text").alias("th"))
    several = stash(hashed.groupBy("doc").agg(F.min("th").alias("x"), F.max("th").alias("y")).where("x <> y").select("doc"))
    if several.isEmpty():
        keyed = slim.withColumn("part", F.lit(0).cast("long"))
    else:
        keyed = slim.withColumn("part", F.xxhash64("text"))  # texts of one id are told by their hashes: nothing is numbered
    packed = keyed.mapInArrow(_pack, "doc long, part long, blob binary")
    spans = repeated_spans(keyed, packed, group_rows).groupBy("doc", "part").agg(F.collect_list(F.struct("s", "e")).alias("spans"))
    return packed.join(spans, ["doc", "part"], "left").mapInArrow(_cut, "doc_id long, n_bytes long, removed array<struct<start:long,end:long>>, kept binary")
