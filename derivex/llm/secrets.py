"""Secret scan: fixed patterns, and novelty of strings in sensitive contexts measured with a primed zstandard compressor.

A candidate is a long token whose line, or a neighbouring line, names something sensitive, on either side of the name and at any
distance within the lines; lines that hold nothing but one candidate hand the context on, so the body of a key block is covered.
Its novelty is what it adds to the compressed size of the text around it, with the compressor primed by a dictionary of
identifiers: words and paths add little, keys and passwords add nearly all their bytes.  The dictionary holds the identifiers
that occur most often in the scanned rows, counted over all of them, after a short fixed list.  Candidates above the threshold
are reported as kind ``novel`` unless a pattern has reported the place already.

Offsets count code points, ends are exclusive.  Defined results: null text is empty and has no spans; rows that repeat are
scanned alike; empty tables give empty results; further columns are ignored; texts of any length are scanned whole.
"""

from __future__ import annotations

import bisect
import hashlib
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import blocks, most_frequent

# Patterns and least lengths of the base kinds, in their order.
ASSIGN = re.compile(r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")  # a run of fewer characters fails whole, so this finds the runs that pass
ASSIGN_LEAST, ACCESS_LEAST = 8, 16
KINDS = ["assign", "access", "hex", "novel"]

SENSITIVE = re.compile(r"(?:password|passwd|pwd|secret|token|api_?key|credential|auth|bearer|private|signature|access_key|client_id)", re.IGNORECASE | re.ASCII)
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
NAME = re.compile(r"[A-Za-z_][A-Za-z0-9_]{3,39}")
#: Characters of text on either side of a candidate that go to the compressor with it.
CONTEXT = 200
NOVELTY = 0.7
#: Identifiers in the dictionary, and names that a worker holds before it hands its counts on.
NAMES, FLUSH_NAMES = 2000, 200_000
IDENTIFIERS = """import from class def return public static void private protected string const function let var null none true false
config configuration settings environment variable export default database connection username password secret token
authorization bearer header content-type application/json request response client server endpoint http https www example
localhost api_key access_key secret_key private_key public_key client_id client_secret session cookie signature certificate
abcdefghijklmnopqrstuvwxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 0123456789abcdef 00000000 xxxxxxxxxxxxxxxx your-token-here
the of and to in is that for with was this are not have from they which one you had her all there would their"""

SCHEMA = pa.schema([("doc_id", pa.int64()), ("spans", pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("novelty", pa.float64())])))])
DDL = "doc_id long, spans array<struct<kind:string,start:long,end:long,novelty:double>>"


class Novelty:
    """Marginal compressed bytes of a string against its surroundings, per byte."""

    def __init__(self, names: list[str] | None = None, level: int = 3) -> None:
        # the end of a dictionary is the cheapest to refer to, so the most frequent names come last
        primer = " ".join([*reversed(names or []), IDENTIFIERS])
        self.press = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(primer.encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_content_size=False)

    def __call__(self, before: str, own: str, after: str) -> float:
        around = (before + "\n" + after).encode()
        with_it = (before + "\n" + after + own).encode()
        return (len(self.press.compress(with_it)) - len(self.press.compress(around))) / max(1, len(own.encode()))


def _count_names(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: Counter[str] = Counter()

    def out() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.string()), pa.array(seen.values(), pa.int64())], names=["word", "n"])

    for _, texts in blocks(batches, "text"):
        for text in texts:
            seen.update(NAME.findall(text))
        if len(seen) > FLUSH_NAMES:
            yield out()
            seen.clear()
    if seen:
        yield out()


def identifiers(docs: DataFrame, size: int = NAMES) -> list[str]:
    """The identifiers that occur most often, counted over all rows; ties by the name."""
    counted = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(_count_names, "word string, n long")
    return most_frequent(counted, size)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's place in KINDS, end) of the passing base matches, sorted."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def sensitive_zones(text: str) -> list[tuple[int, int]]:
    """Ranges of whole lines where candidates count: lines that name something sensitive, their neighbours, and the lines
    of one candidate alone that follow on these."""
    zones: list[tuple[int, int]] = []
    at = 0
    while m := SENSITIVE.search(text, at):
        start = text.rfind("\n", 0, m.start()) + 1
        start = text.rfind("\n", 0, start - 1) + 1 if start else 0
        stop = text.find("\n", m.end())
        if stop >= 0:
            stop = text.find("\n", stop + 1)
        while 0 <= stop < len(text):
            end = text.find("\n", stop + 1)
            end = len(text) if end < 0 else end
            if not CANDIDATE.fullmatch(text[stop + 1 : end].strip()):
                break
            stop = end
        stop = len(text) if stop < 0 else stop
        if zones and start <= zones[-1][1]:
            zones[-1] = zones[-1][0], max(stop, zones[-1][1])
        else:
            zones.append((start, stop))
        # a later name on this line adds nothing; names on the next lines move the end
        at = text.find("\n", m.end())
        if at < 0:
            break
    return zones


def novel_spans(text: str, base: list[tuple[int, int, int]], measure: Novelty, least: float = NOVELTY) -> list[tuple[int, int, int, float]]:
    out = []
    starts = [s for s, _, _ in base]
    reach = []  # furthest end of the base spans up to each
    for _, _, e in base:
        reach.append(max(e, reach[-1] if reach else 0))
    for start, stop in sensitive_zones(text):
        for m in CANDIDATE.finditer(text, start, stop):
            a, b = m.span()
            at = bisect.bisect_left(starts, b)
            if at and reach[at - 1] > a:
                continue
            score = measure(text[max(0, a - CONTEXT) : a], text[a:b], text[b : b + CONTEXT])
            if score >= least:
                out.append((a, 3, b, score))
    return out


def scan(docs: DataFrame, names: list[str] | None = None) -> DataFrame:
    """doc_id and all spans (kind, start, end, novelty) of every row, by start and then kind.

    Two passes without a shuffle of texts: one counts the identifiers (unless ``names`` has them), one scans.
    """
    primer = identifiers(docs) if names is None else names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        measure = Novelty(primer)
        for batch, texts in blocks(batches, "text"):
            rows = []
            for text in texts:
                base = base_spans(text)
                found = sorted([(s, k, e, None) for s, k, e in base] + novel_spans(text, base, measure), key=lambda x: x[:3])
                rows.append([{"kind": KINDS[k], "start": s, "end": e, "novelty": v} for s, k, e, v in found])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, SCHEMA.field("spans").type)], schema=SCHEMA)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, DDL)


def digest(spans: list[tuple[int, int, int]]) -> str:
    return hashlib.sha256(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans).encode()).hexdigest()
