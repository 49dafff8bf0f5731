"""Byte-level BPE: encoding by DuckDB recursive queries per partition, decoding by ordered aggregation.

A worker splits texts with the tokenizer's pattern.  Pieces it has not met are laid out as (word, position, token) rows;
a recursive query joins neighbouring rows to the merge table and contracts each word's leftmost pair of minimum rank until
no pair is left.  Results are kept per worker in a bounded memory of pieces.  Decoding joins (document, position, id) rows
to the vocabulary and concatenates in order of position.

A piece of more than ``SQL_PIECE`` bytes without a break would make the recursion quadratic in its length; such pieces are
contracted with a heap, by the same rule.  Defined results: null text is empty and has no ids; empty tables give empty
results; rows that repeat are encoded alike; further columns are ignored; an id that is not in the vocabulary is an error.
"""

from __future__ import annotations

import base64
import ctypes
import heapq
from collections.abc import Iterator
from functools import cache

import duckdb
import numpy as np
from derivex import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import blocks

VOCABULARY = "byte_bpe_multi_50k.tiktoken"
SQL_PIECE = 256
MEMORY_PIECES = 300_000
CHUNK = 20_000

MERGE_SQL = """
WITH RECURSIVE state AS (
  SELECT 0 AS round, word, pos, token FROM seed
  UNION ALL
  SELECT best.round + 1, state.word, (CASE WHEN state.pos > best.at THEN state.pos - 1 ELSE state.pos END)::INT, CASE WHEN state.pos = best.at THEN best.merged ELSE state.token END
  FROM state JOIN (
    SELECT word, any_value(round) AS round, (min((merged::BIGINT << 32) | pos) & 4294967295)::INT AS at, (min((merged::BIGINT << 32) | pos) >> 32)::INT AS merged
    FROM (SELECT a.round, a.word, a.pos, a.token AS l, b.token AS r FROM state a JOIN state b ON b.word = a.word AND b.pos = a.pos + 1) JOIN merges USING (l, r)
    GROUP BY word) best ON state.word = best.word
  WHERE state.pos <> best.at + 1)
SELECT word, list(token ORDER BY pos)::INT[] AS ids FROM state JOIN (SELECT word, max(round) AS round FROM state GROUP BY word) USING (word, round) GROUP BY word ORDER BY word
"""
# The connection has one thread, so the aggregate takes the sorted rows in order; sorting once is a third of the cost of sorting
# inside each group.  Bytes stand as the characters 0 to 255.
DECODE_SQL = "SELECT doc, string_agg(chars, '') AS chars FROM (SELECT doc, pos, chars FROM encoded LEFT JOIN vocabulary USING (id) ORDER BY doc, pos) GROUP BY doc"


class Codec:
    """Merge table, vocabulary and known pieces of one worker."""

    def __init__(self, path: str, pattern: str) -> None:
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.split = regex.compile(pattern).findall
        self.bytes = np.array([self.ranks[bytes([i])] for i in range(256)], np.int32)
        merges = [(self.ranks[t[:i]], self.ranks[t[i:]], r) for t, r in self.ranks.items() for i in range(1, len(t)) if t[:i] in self.ranks and t[i:] in self.ranks]
        self.base = duckdb.connect(config={"threads": 1, "memory_limit": "300MB", "temp_directory": ""})
        left, right, merged = (pa.array(x, pa.int32()) for x in zip(*merges))
        self._table("merges", pa.table({"l": left, "r": right, "merged": merged}))
        self._table("vocabulary", pa.table({"id": pa.array(self.ranks.values(), pa.int32()), "chars": [x.decode("latin-1") for x in self.ranks]}))
        self.known: dict[str, bytes] = {}

    def _table(self, name: str, data: pa.Table) -> None:
        self.base.register("incoming", data)
        self.base.execute(f"CREATE TABLE {name} AS SELECT * FROM incoming")
        self.base.unregister("incoming")

    def merge(self, pieces: list[bytes]) -> list[bytes]:
        """Ids of pieces, as bytes of int32, by the recursive query."""
        out: list[bytes] = []
        for k in range(0, len(pieces), CHUNK):
            own = pieces[k : k + CHUNK]
            lengths = np.array([len(x) for x in own])
            token = self.bytes[np.frombuffer(b"".join(own), np.uint8)]
            word = np.repeat(np.arange(len(own), dtype=np.int32), lengths)
            pos = (np.arange(len(token)) - np.repeat(np.cumsum(lengths) - lengths, lengths)).astype(np.int32)
            self.base.register("seed", pa.table({"word": word, "pos": pos, "token": token}))
            ids = self.base.sql(MERGE_SQL).to_arrow_table().column("ids").combine_chunks()
            data = np.asarray(ids.values, np.int32).tobytes()
            ends = (np.asarray(ids.offsets) * 4).tolist()
            out += [data[i:j] for i, j in zip(ends, ends[1:])]
        return out

    def merge_long(self, piece: bytes) -> list[int]:
        """Ids of one long piece: linked tokens and a heap of (rank, place)."""
        token: list[bytes | None] = [piece[i : i + 1] for i in range(len(piece))]
        after, before = [*range(1, len(piece) + 1)], [*range(-1, len(piece) - 1)]
        heap = [(r, i) for i in range(len(piece) - 1) if (r := self.ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            rank, i = heapq.heappop(heap)
            if token[i] is None or (j := after[i]) >= len(piece) or self.ranks.get(token[i] + token[j]) != rank:
                continue
            token[i], token[j] = token[i] + token[j], None
            after[i] = after[j]
            if after[i] < len(piece):
                before[after[i]] = i
            for a in (before[i], i):
                if a >= 0 and after[a] < len(piece) and (r := self.ranks.get(token[a] + token[after[a]])) is not None:
                    heapq.heappush(heap, (r, a))
        return [self.ranks[x] for x in token if x is not None]

    def learn(self, pieces: set[str]) -> None:
        raw = {x: x.encode() for x in pieces}
        short = []
        for text, data in raw.items():
            if data in self.ranks:  # a piece that is a token stays whole
                self.known[text] = np.int32(self.ranks[data]).tobytes()
            elif len(data) > SQL_PIECE:
                self.known[text] = np.array(self.merge_long(data), np.int32).tobytes()
            else:
                short.append(text)
        self.known.update(zip(short, self.merge([raw[x] for x in short])))

    def forget(self) -> None:
        """Workers outlive tasks: give the pieces' memory back when a task ends."""
        self.known = {}
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):  # another C library frees on its own
            pass

    def encode(self, texts: list[str]) -> pa.Array:
        pieces = [self.split(x) for x in texts]
        if len(self.known) > MEMORY_PIECES:
            self.known = {}
        if new := {p for own in pieces for p in own} - self.known.keys():
            self.learn(new)
        get = self.known.__getitem__
        ids = [b"".join(map(get, own)) for own in pieces]
        offsets = np.concatenate([[0], np.cumsum([len(x) // 4 for x in ids])]).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(offsets), pa.Array.from_buffers(pa.int32(), int(offsets[-1]), [None, pa.py_buffer(b"".join(ids))]))

    def decode(self, ids: pa.Array) -> list[bytes]:
        lengths = np.asarray(pa.compute.fill_null(pa.compute.list_value_length(ids), 0))
        flat = pa.compute.list_flatten(ids)
        self.base.register("encoded", pa.table({"doc": np.repeat(np.arange(len(ids), dtype=np.int32), lengths), "pos": np.arange(len(flat), dtype=np.int32), "id": flat}))
        found = self.base.sql(DECODE_SQL).to_arrow_table()
        out = [b""] * len(ids)
        for doc, chars in zip(found.column("doc").to_pylist(), found.column("chars").to_pylist()):
            out[doc] = chars.encode("latin-1")
        return out


@cache
def codec(path: str, pattern: str) -> Codec:
    return Codec(path, pattern)


def encode(docs: DataFrame, path: str | None = None, pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """doc_id and ids (array of int) of every row; one pass, no shuffle."""
    where = path or _tokenizer_assets.path(VOCABULARY)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(where, pattern)
        for batch, texts in blocks(batches, "text", 1 << 20):
            yield pa.RecordBatch.from_arrays([batch.column(0), own.encode(texts)], names=["doc_id", "ids"])
        own.forget()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str | None = None, pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """doc_id, ids and the decoded bytes (``data``) of every row of ``encoded`` (doc_id, ids); null ids are empty."""
    where = path or _tokenizer_assets.path(VOCABULARY)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(where, pattern)
        for batch in batches:
            sizes = np.asarray(pa.compute.fill_null(pa.compute.list_value_length(batch.column(1)), 0)) if len(batch) else []
            start, held = 0, 0
            for i, n in enumerate([*sizes, 1 << 20]):
                if i > start and held + n > 500_000:
                    part = batch.slice(start, i - start)
                    yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(own.decode(part.column(1)), pa.binary())], names=["doc_id", "ids", "data"])
                    start, held = i, 0
                held += int(n)

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, ids array<int>, data binary")


def round_trip(docs: DataFrame, path: str | None = None, pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """doc_id, ids and the bytes decoded from them, in one pass of one worker; the same rows as ``decode(encode(docs))``."""
    where = path or _tokenizer_assets.path(VOCABULARY)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(where, pattern)
        for batch, texts in blocks(batches, "text", 1 << 20):
            ids = own.encode(texts)
            yield pa.RecordBatch.from_arrays([batch.column(0), ids, pa.array(own.decode(ids), pa.binary())], names=["doc_id", "ids", "data"])
        own.forget()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, ids array<int>, data binary")
