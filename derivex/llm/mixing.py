"""Mixing sources to target token counts.

Rows get hash-random keys and are range-sorted by key within their source: since keys are uniform, fixed ranges of the key
are balanced, so each (source, range) is one small sort and the prefix sum over a source is the sum over its earlier ranges
plus a running sum inside the range.  A source whose target is e epochs and a rest takes every document e times and cuts
the last epoch where its budget ends.

Defined results: null or empty texts have size 0 and take 0; the null source is a source of its own, last in order; rows
that repeat are separate rows; ties of keys are broken by doc_id and size; empty tables give empty results; further columns
are ignored.  All keys are md5 of (seed, doc_id), so reruns and retried tasks agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.llm.common import WORD_PATTERN, stash

WEIGHTS = (1, 2, 3)
MAX_EPOCHS = 3
#: Documents in one key range of a source, on average.
RANGE_ROWS = 4096
SALTS = 16


def words_in(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def random_key(doc_id: Column, seed: int) -> Column:
    """32 random bits of a document, the same in every run and engine."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(doc_id.cast("string"), F.lit("-")))), 1, 8), 16, 10).cast("long")


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = MAX_EPOCHS) -> DataFrame:
    """Per source: source, source_size, n_docs, target.

    Shares by weight of the total, at most ``cap`` times the source's size each, what is over reshared by weight.  At the
    fixpoint the capped sources are those with the smallest size per weight; so one sort finds the level: with sources in
    that order, source i is capped iff its cap is below weight_i times (total - caps before it) / (weights from it on).
    """
    totals = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_docs"))
    place = (F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1) % len(weights)
    weighed = totals.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (place + 1).cast("int")).cast("double"))
    order = W.orderBy(F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last())
    before = order.rowsBetween(W.unboundedPreceding, -1)
    every = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    ranked = weighed.withColumns({
        "all": F.sum("source_size").over(every), "w_all": F.sum("weight").over(every),
        "cap_before": F.coalesce(F.sum(cap * F.col("source_size")).over(before), F.lit(0)), "w_before": F.coalesce(F.sum("weight").over(before), F.lit(0.0)),
    }).withColumn("level", (F.col("all") - F.col("cap_before")) / (F.col("w_all") - F.col("w_before")))
    capped = ranked.withColumn("capped", cap * F.col("source_size") < F.col("weight") * F.col("level"))
    # the level that holds is that of the first source that is not capped
    final = capped.withColumn("final", F.min(F.when(~F.col("capped"), F.struct((F.col("source_size") / F.col("weight")).alias("at"), "level"))).over(every)["level"])
    return final.select("source", "source_size", "n_docs", F.when(F.col("capped"), (cap * F.col("source_size")).cast("double")).otherwise(F.col("weight") * F.col("final")).alias("target"))


def mix(docs: DataFrame, seed: int = 7, weights: tuple[int, ...] = WEIGHTS, cap: int = MAX_EPOCHS) -> DataFrame:
    """Per row: doc_id, source, size, source_size, target, taken (words, repeats counted), ``epochs`` whole repeats.

    Only (doc_id, source, size, key) is shuffled, never texts.  A source with a third of all rows spreads over its key
    ranges; the small table of sources joins over (source, salt).
    """
    sized = stash(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), words_in(F.col("text").cast("string")).alias("size")))
    goal = stash(targets(sized, weights, cap)).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).withColumnRenamed("source", "goal_source")
    keyed = sized.withColumn("key", random_key(F.col("doc_id"), seed)).withColumn("salt", (F.col("key") % SALTS).cast("int"))
    rows = keyed.join(goal, F.col("source").eqNullSafe(F.col("goal_source")) & (keyed.salt == goal.salt)).drop("salt", "goal_source")
    rows = rows.withColumn("range", F.floor(F.col("key") / F.lit(float(1 << 32)) * F.greatest(F.lit(1), F.ceil(F.col("n_docs") / RANGE_ROWS))).cast("long"))
    rows = stash(rows)
    earlier = W.partitionBy("source").orderBy("range").rowsBetween(W.unboundedPreceding, -1)
    ranges = rows.groupBy("source", "range").agg(F.sum("size").alias("in_range")).select(F.col("source").alias("r_source"), F.col("range").alias("r_range"), F.coalesce(F.sum("in_range").over(earlier), F.lit(0)).alias("offset"))
    inside = W.partitionBy("source", "range").orderBy("key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    summed = rows.withColumn("running", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    placed = summed.join(ranges, F.col("source").eqNullSafe(F.col("r_source")) & (F.col("range") == F.col("r_range")))
    whole = F.when(F.col("source_size") > 0, F.floor(F.floor("target") / F.col("source_size"))).otherwise(0).cast("long")
    rest = F.floor("target").cast("long") - F.col("epochs") * F.col("source_size")
    part = F.least(F.greatest(rest - F.col("offset") - F.col("running"), F.lit(0)), F.col("size"))
    return placed.withColumn("epochs", whole).select("doc_id", "source", "size", "source_size", "target", (F.col("epochs") * F.col("size") + part).cast("long").alias("taken"), "epochs", part.cast("long").alias("rest"))


def mixed_documents(docs: DataFrame, seed: int = 7) -> DataFrame:
    """The mix as rows: each document as often as it is taken, whole; the document at the cut comes in if half of it or more is within the budget.

    Counts are joined back by doc_id, size and source; rows that agree in all three are interchangeable, so their counts
    are dealt out by number.
    """
    counts = mix(docs, seed).select("doc_id", "source", "size", (F.col("epochs") + (2 * F.col("rest") >= F.greatest("size", F.lit(1))).cast("long")).alias("copies"))
    same = W.partitionBy("doc_id", "source", "size")
    dealt = counts.withColumn("nth", F.row_number().over(same.orderBy(F.col("copies").desc()))).select(F.col("doc_id").alias("__id"), F.col("source").alias("__source"), F.col("size").alias("__size"), F.col("nth").alias("__nth"), "copies").withColumnRenamed("copies", "__copies").where("__copies > 0")
    sized = docs.withColumn("__words", words_in(F.col("text").cast("string")))
    numbered = sized.withColumn("__n", F.row_number().over(W.partitionBy("doc_id", "source", "__words").orderBy("text")))
    joined = numbered.join(dealt, F.col("doc_id").eqNullSafe(F.col("__id")) & F.col("source").eqNullSafe(F.col("__source")) & (F.col("__words") == F.col("__size")) & (F.col("__n") == F.col("__nth")))
    return joined.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).select(*docs.columns)


def oracle(seed: int = 7) -> str:
    """DuckDB text of the same mix over the view ``documents``."""
    return f"""
    WITH d AS (
      SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^ \\t\\n\\v\\f\\r]+')), 0)::BIGINT AS size,
             ('0x' || substr(md5('{seed}:' || coalesce(doc_id::VARCHAR, '-')), 1, 8))::BIGINT AS key FROM documents),
    s AS (
      SELECT source, sum(size)::BIGINT AS source_size, ((row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3 + 1)::DOUBLE AS weight FROM d GROUP BY source),
    l AS (
      SELECT *, ((SELECT sum(source_size) FROM s) - coalesce(sum(3 * source_size) OVER b, 0))::DOUBLE / ((SELECT sum(weight) FROM s) - coalesce(sum(weight) OVER b, 0)) AS level
      FROM s WINDOW b AS (ORDER BY source_size / weight, encode(source) NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
    t AS (
      SELECT source, source_size, CASE WHEN 3 * source_size < weight * level THEN 3.0 * source_size
             ELSE weight * (SELECT arg_min(level, source_size / weight) FROM l WHERE NOT 3 * source_size < weight * level) END::DOUBLE AS target FROM l),
    p AS (
      SELECT d.*, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN floor(floor(t.target) / t.source_size)::BIGINT ELSE 0 END AS epochs,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS running
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
    SELECT doc_id, size, source_size, target, (epochs * size + least(greatest(floor(target)::BIGINT - epochs * source_size - running, 0), size))::BIGINT AS taken FROM p
    """
