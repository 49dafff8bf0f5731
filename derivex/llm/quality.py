"""Quality rules with risk-controlled cutoffs.

Every document gets counted features.  A rule rejects a document whose feature lies beyond a cutoff.  Cutoffs are set per
stratum on labelled documents in two steps, on two parts of the labels told apart by a hash of doc_id.

On the smaller part a path of ever stricter rule sets is laid out: at its step t, each rule has the strictest cutoff of a fixed
grid that rejects at most the share ``STEPS[t]`` of that part's good documents, and rules that reject no larger share of the
bad than of the good documents stay out.  On the larger part, which the path has not seen, the steps are tested in their order,
from mild to strict: a step passes if the exact (Clopper-Pearson) upper bound on the share of good documents that its rules
reject together is within the risk, and the first step that fails ends the test.  Testing in a fixed order needs no correction
for the number of steps or rules; the confidence is divided by the number of strata, so all guarantees hold together.  The
rules of the last step that passed are the stratum's.  Good documents that the base rule rejects anyhow are not counted.

Defined results: null text counts as empty (0 words, base rule fails); null strata form one stratum of their own;
a stratum without labels, or with too few to prove any step, gets no learnt rule; repeated rows are judged alike;
an empty table gives an empty result; further columns of the input are ignored.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from derivex.llm.common import blocks, stash

WHITE = " \t\n\v\f\r"
SYMBOLS = "#*$%&|<>"
WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30

FEATURES = pa.schema([
    ("doc_id", pa.int64()), ("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()),
    ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("n_lines", pa.int64()), ("n_capitals", pa.int64()),
    ("n_distinct", pa.int64()), ("n_marks", pa.int64()),
])
FEATURES_DDL = ", ".join(f"{f.name} long" for f in FEATURES)

#: Rules: name, expression over the counted features, and on which side of the cutoff a document is rejected.
RULES: list[tuple[str, str, str]] = [
    ("repeat_share", "n_repeat_words / greatest(n_words, 1)", "high"),
    ("dup_line_share", "n_dup_lines / greatest(n_lines, 1)", "high"),
    ("symbol_share", "n_symbols / greatest(word_chars, 1)", "high"),
    ("capital_share", "n_capitals / greatest(word_chars, 1)", "high"),
    ("mark_share", "n_marks / greatest(n_words, 1)", "high"),
    ("mean_word_high", "word_chars / greatest(n_words, 1) / 40", "high"),
    ("mean_word_low", "word_chars / greatest(n_words, 1) / 40", "low"),
    ("distinct_low", "n_distinct / greatest(n_words, 1)", "low"),
]
#: Cutoffs between 0 and 1, the same for every rule (means of word lengths are scaled by 1/40).
BINS = 200
GRID = [i / BINS for i in range(1, BINS)]
#: Shares of good documents that each rule may reject in the first part of the labels, from the mildest step on.
STEPS = [0.0, 0.0005, 0.001, 0.002, 0.003, 0.004, 0.005, 0.0075, 0.01, 0.015, 0.02, 0.03]
#: One labelled document in so many lays out the path; the others prove it.
PATH_SHARE = 4


def repeated_words(words: np.ndarray, width: int = WINDOW) -> int:
    """Words inside windows of ``width`` words that occur twice or more in one text; exact, by ranking windows of doubled width."""
    n = len(words)
    if n <= width:
        return 0
    ranks, have = np.unique(words, return_inverse=True)[1].astype(np.int64), 1
    while have < width:
        step = min(have, width - have)
        keys = ranks[: len(ranks) - step] * (n + 1) + ranks[step:]
        ranks, have = np.unique(keys, return_inverse=True)[1].astype(np.int64), have + step
    hit = np.bincount(ranks)[ranks] > 1
    cover = np.zeros(n + 1, np.int64)
    starts = np.flatnonzero(hit)
    np.add.at(cover, starts, 1)
    np.add.at(cover, starts + width, -1)
    return int((np.cumsum(cover)[:n] > 0).sum())


def _maybe_repeats(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """For each document of a block: can a window occur twice?  Decided on hashes of windows; a yes is checked exactly."""
    suspects = np.zeros(len(counts), bool)
    if len(hashes) <= WINDOW:
        return suspects
    rolled = np.zeros(len(hashes) - WINDOW + 1, np.uint64)
    for i in range(WINDOW):
        rolled = rolled * np.uint64(0x9E3779B97F4A7C15) + hashes[i : i + len(rolled)]
    doc = np.repeat(np.arange(len(counts)), counts)
    inside = doc[: len(rolled)] == doc[WINDOW - 1 :]
    keyed = (rolled ^ (doc[: len(rolled)].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)))[inside]
    owner = doc[: len(rolled)][inside]
    order = np.argsort(keyed, kind="stable")
    same = keyed[order][1:] == keyed[order][:-1]
    suspects[owner[order][1:][same]] = True
    return suspects


def _dup_lines(text: str) -> tuple[int, int]:
    lines = [x for x in text.split("\n") if x.strip(WHITE)]
    return len(lines), len(lines) - len(set(lines))


def count_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, texts in blocks(batches, "text", 1 << 20):
        words = [x.encode().split() for x in texts]
        counts = np.array([len(x) for x in words], np.int64)
        hashes = np.fromiter((hash(w) for x in words for w in x), np.int64, int(counts.sum())).view(np.uint64)
        suspects = _maybe_repeats(hashes, counts)
        lines = [_dup_lines(x) for x in texts]
        ends = np.cumsum(counts)
        repeats = [0] * len(texts)
        for i in np.flatnonzero(suspects):
            ids: dict[bytes, int] = {}
            repeats[i] = repeated_words(np.array([ids.setdefault(w, len(ids)) for w in words[i]], np.int64))
        capitals = [int(np.count_nonzero((b >= 65) & (b <= 90))) for b in (np.frombuffer(x.encode(), np.uint8) for x in texts)]
        distinct = [len(np.unique(hashes[e - c : e])) for c, e in zip(counts, ends)]
        yield pa.RecordBatch.from_arrays([
            batch.column(0).cast(pa.int64()), pa.array(counts),
            pa.array([len(x) - sum(map(x.count, WHITE)) for x in texts], pa.int64()),
            pa.array([sum(map(x.count, SYMBOLS)) for x in texts], pa.int64()),
            pa.array([b for _, b in lines], pa.int64()), pa.array(repeats, pa.int64()),
            pa.array([a for a, _ in lines], pa.int64()), pa.array(capitals, pa.int64()),
            pa.array(distinct, pa.int64()), pa.array([x.count("!") + x.count("?") for x in texts], pa.int64()),
        ], schema=FEATURES)


def beta_cdf(x: float, a: float, b: float) -> float:
    """Regularised incomplete beta function by its continued fraction (modified Lentz)."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - beta_cdf(1 - x, b, a)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) / a
    tiny, c, d = 1e-300, 1.0, 1 - (a + b) * x / (a + 1)
    d = 1 / (d if abs(d) > tiny else tiny)
    out = d
    for m in range(1, 10_000):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 / (1 + num * d if abs(1 + num * d) > tiny else tiny)
            c = 1 + num / c if abs(1 + num / c) > tiny else tiny
            out *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return front * out


def upper_bound(k: int, n: int, delta: float) -> float:
    """Exact one-sided binomial bound: with confidence 1 - delta the true rate is at most this after k of n events."""
    if k >= n:
        return 1.0
    low, high = 0.0, 1.0
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if beta_cdf(mid, k + 1, n - k) < 1 - delta else (low, mid)
    return high


def lay_out(counts: pd.DataFrame) -> pd.DataFrame:
    """The path of one stratum: step, rule, bin.  ``counts``: rule, bin, good, bad; bin b holds the values between cutoff b and b + 1.

    A document is beyond the cutoff if its bin is above ``bin`` (high side) or not above it (low side).
    """
    out = []
    for name, _, side in RULES:
        own = counts[counts.rule == name]
        good, bad = np.zeros(BINS, np.int64), np.zeros(BINS, np.int64)
        np.add.at(good, own.bin.to_numpy(), own.good.to_numpy())
        np.add.at(bad, own.bin.to_numpy(), own.bad.to_numpy())
        n, m = max(1, int(good.sum())), max(1, int(bad.sum()))
        # rejected by the cutoff after bin i: everything above it, or everything up to it
        lost, caught = (x.sum() - np.cumsum(x)[:-1] if side == "high" else np.cumsum(x)[:-1] for x in (good, bad))
        for step, share in enumerate(STEPS):
            fits = np.flatnonzero((lost <= share * n) & (caught / m > lost / n))
            if len(fits):
                out.append((step, name, int(fits[0] if side == "high" else fits[-1])))
    return pd.DataFrame(out, columns=["step", "rule", "bin"])


def prove(counts: pd.DataFrame, risk: float, delta: float) -> int:
    """The last step of the path that passes, or -1.  ``counts``: step (first step that rejects the documents), good, bad."""
    good, bad = np.zeros(len(STEPS) + 1, np.int64), np.zeros(len(STEPS) + 1, np.int64)
    np.add.at(good, counts.step.to_numpy(), counts.good.to_numpy())
    np.add.at(bad, counts.step.to_numpy(), counts.bad.to_numpy())
    n, passed = int(good.sum()), -1
    for step in range(len(STEPS)):
        if not n or upper_bound(int(good[: step + 1].sum()), n, delta) > risk:
            break
        passed = step
    return passed


def _bin(value: Column) -> Column:
    """Grid cutoffs below the value (a value equal to a cutoff is not beyond it on the high side)."""
    return F.least(F.greatest(F.ceil(value * BINS) - 1, F.lit(0)), F.lit(BINS - 1)).cast("int")


def _named(text: str, prefix: str = "") -> Column:
    """A rule's expression over features whose columns carry a prefix."""
    return F.expr(re.sub(r"\bn_|\bword_chars", lambda m: prefix + m[0], text))


def _base(prefix: str = "") -> Column:
    return _named(f"n_words < {MIN_WORDS} or 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words", prefix)


def cutoffs(feats: DataFrame, labels: DataFrame, risk: float = 0.02, delta: float = 0.05, prefix: str = "") -> DataFrame:
    """Proven cutoffs (stratum, rule, bin, step) from the labelled rows of ``feats``; all labels count, none are sampled."""
    known = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.min("quality") >= 1).alias("good"))
    bins = [_bin(_named(e, prefix)).alias(n) for n, e, _ in RULES]
    rows = stash(feats.where(~_base(prefix)).join(known, "doc_id").select("stratum", "good", (F.pmod(F.xxhash64("doc_id"), F.lit(PATH_SHARE)) == 0).alias("path"), *bins))
    both = (F.sum(F.col("good").cast("long")).alias("good"), F.sum((~F.col("good")).cast("long")).alias("bad"))
    exploded = rows.where("path").select("stratum", "good", F.explode(F.array(*[F.struct(F.lit(n).alias("rule"), F.col(n).alias("bin")) for n, _, _ in RULES])).alias("x"))
    # at most BINS rows per rule and stratum
    laid = stash(exploded.groupBy("stratum", "x.rule", "x.bin").agg(*both).groupBy("stratum").applyInPandas(lambda pdf: lay_out(pdf).assign(stratum=pdf.stratum.iloc[0])[["stratum", "step", "rule", "bin"]], "stratum string, step int, rule string, bin int"))
    first = laid.groupBy("stratum").agg(F.collect_list(F.struct("step", "rule", "bin")).alias("laid"))
    value = F.create_map(*[x for n, _, _ in RULES for x in (F.lit(n), F.col(n))])
    high = F.array(*[F.lit(n) for n, _, side in RULES if side == "high"])
    beyond = lambda x: F.when(F.array_contains(high, x["rule"]), F.element_at("value", x["rule"]) > x["bin"]).otherwise(F.element_at("value", x["rule"]) <= x["bin"])
    step = F.array_min(F.transform(F.filter("laid", beyond), lambda x: x["step"]))
    tested = rows.where("not path").withColumn("value", value).join(first, "stratum").select("stratum", "good", F.coalesce(step, F.lit(len(STEPS))).alias("step")).groupBy("stratum", "step").agg(*both)
    strata = max(1, laid.select("stratum").distinct().count())
    passed = tested.groupBy("stratum").applyInPandas(lambda pdf: pd.DataFrame({"stratum": [pdf.stratum.iloc[0]], "step": [prove(pdf, risk, delta / strata)]}), "stratum string, step int")
    return laid.join(passed, ["stratum", "step"]).select("stratum", "rule", "bin", "step")


def with_features(docs: DataFrame) -> DataFrame:
    """Every column of ``docs`` with the counted features appended as ``__q_*``; one pass, no shuffle, texts unchanged."""
    schema = T.StructType([*docs.schema.fields, *[T.StructField(f"__q_{f.name}", T.LongType()) for f in list(FEATURES)[1:]]])
    text = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            thin = pa.RecordBatch.from_arrays([pa.nulls(len(whole), pa.int64()), whole.column(text)], names=["doc_id", "text"])
            at = 0
            for got in count_features(iter([thin])):
                part = whole.slice(at, got.num_rows)
                at += got.num_rows
                yield pa.RecordBatch.from_arrays([*part.columns, *got.columns[1:]], names=[*part.schema.names, *[f"__q_{f.name}" for f in FEATURES][1:]])

    return docs.mapInArrow(run, schema)


def judge(rows: DataFrame, stratum: str, found: DataFrame, prefix: str = "") -> DataFrame:
    """``rows`` with ``base_failed`` and ``kept``.  The cutoffs have one row per stratum; AQE broadcasts them while small."""
    wide = found.groupBy(F.col("stratum").alias("__q_stratum")).agg(F.map_from_entries(F.collect_list(F.struct("rule", "bin"))).alias("__q_cut"))
    joined = rows.join(wide, F.coalesce(F.col(stratum).cast("string"), F.lit("")) == F.col("__q_stratum"), "left")
    beyond = F.lit(False)
    for name, expr, side in RULES:
        at, value = F.col("__q_cut")[name], _bin(_named(expr, prefix))
        beyond = beyond | F.coalesce(value > at if side == "high" else value <= at, F.lit(False))
    return joined.withColumns({"base_failed": _base(prefix), "kept": ~_base(prefix) & ~beyond}).drop("__q_stratum", "__q_cut")


def verdicts(docs: DataFrame, labels: DataFrame, stratum: str = "lang", risk: float = 0.02, delta: float = 0.05) -> DataFrame:
    """Features, ``base_failed`` and ``kept`` of every row of ``docs`` (doc_id, text, stratum column).

    The stratum travels with the features, which are written once and read twice; texts are never shuffled.
    """
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.col(stratum).cast("string"), F.lit("")).alias("stratum"))
    rows = stash(with_features(slim).select("doc_id", "stratum", *[F.col(f"__q_{f.name}").alias(f.name) for f in list(FEATURES)[1:]]))
    found = stash(cutoffs(rows, labels, risk, delta))
    return judge(rows, "stratum", found)


def keep_good(docs: DataFrame, labels: DataFrame, stratum: str = "lang", risk: float = 0.02, delta: float = 0.05) -> DataFrame:
    """The rows of ``docs`` that the rules keep, all columns as they are.  Features are counted once and written with the rows."""
    rows = stash(with_features(docs))
    feats = rows.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col(stratum).cast("string"), F.lit("")).alias("stratum"), *[f"__q_{f.name}" for f in list(FEATURES)[1:]])
    found = stash(cutoffs(feats, labels, risk, delta, "__q_"))
    return judge(rows, stratum, found, "__q_").where("kept").select(*docs.columns)
