"""Evaluating steps over operand rows, level by level; all samples in one plan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.graph.ops import forward, linear_ops
from derivex.graph.trace import Parts, backward_trace
from derivex.io import cut

KEYS = ["graph_id", "sample_id"]


def apply_steps(rows: DataFrame) -> DataFrame:
    """One row per (graph, sample, step output): value, or ``gone`` if the step vanished.

    ``rows``: graph_id, sample_id, op_id, out_vid, op, params, missing, pos, grp, coef, value (null where the operand is
    excluded or gone).  Sums of products are first multiplied within each product; the other operators pass that stage by.
    """
    by = [*KEYS, "op_id", "out_vid", "op", "missing"]
    products = rows.where("op = 'SumProd'").groupBy(*by, "grp").agg(F.product("value").alias("value"), F.first("coef").alias("coef"), F.first("params").alias("params"), F.sum(F.col("value").isNull().cast("int")).alias("lost"))
    folded = products.select(*by, "params", F.col("grp").alias("pos"), F.lit(1.0).alias("coef"), F.when(F.col("lost") == 0, F.col("value") * F.col("coef")).alias("value"))
    plain = rows.where("op <> 'SumProd'").select(*by, "params", "pos", "coef", "value")
    have = F.col("value").isNotNull()
    grouped = plain.unionByName(folded).groupBy(*by).agg(forward().alias("value"), F.sum(have.cast("int")).alias("has"), F.count("*").alias("had"))
    gone = (F.col("has") == 0) | ((F.col("missing") == "annihilate") & (F.col("has") < F.col("had")))
    return grouped.select(*KEYS, F.col("out_vid").alias("vid"), F.when(~gone, F.col("value")).alias("value"), gone.alias("gone"))


def evaluate(graph: Graph, samples: DataFrame | None = None) -> DataFrame:
    """(graph_id, sample_id, vid, value) of every vertex: a full run over all steps, nothing reused.

    ``samples``: graph_id, sample_id, vid, value of changed roots; without it, one sample 0 with the stored roots.
    """
    roots = graph.vertices.where("sub in ('Input', 'Parameter')").select("graph_id", "vid", "value")
    if samples is None:
        values = roots.select("graph_id", F.lit(0).cast("long").alias("sample_id"), "vid", "value")
    else:
        ids = samples.select(*KEYS).distinct()
        every = roots.join(ids, "graph_id")
        new = samples.select(*KEYS, "vid", F.col("value").alias("new"))
        values = every.join(new, [*KEYS, "vid"], "left").select(*KEYS, "vid", F.coalesce("new", "value").alias("value"))
    wide, known = graph.wide(), Parts(values)
    for level in range(1, graph.depth() + 1):
        here = wide.where(F.col("level") == level).join(known.all().select(*KEYS, F.col("vid").alias("src"), "value"), ["graph_id", "src"])
        known.add(apply_steps(here).select(*KEYS, "vid", "value"))
    return known.all()


def filled(graph: Graph) -> Graph:
    """The graph with every vertex's value stored: inference with its log."""
    got = evaluate(graph).select("graph_id", "vid", F.col("value").alias("got"))
    vertices = graph.vertices.join(got, ["graph_id", "vid"], "left").withColumn("value", F.coalesce("got", "value")).select(*graph.vertices.columns)
    return Graph(graph.steps, graph.operands, cut(vertices), graph.max_level)


def overlay(graph: Graph, samples: DataFrame, excluded: DataFrame | None = None, within: DataFrame | None = None) -> DataFrame:
    """Changed values per sample: (graph_id, sample_id, vid, value, gone), base values stay as they are.

    ``samples``: changed vertices; ``excluded``: (graph_id, sample_id, eid) operand edges that a sample leaves out; ``within``:
    (graph_id, vid) outputs of steps that may be evaluated.  A step is evaluated for a sample only if one of its operands
    changed in that sample; all other operands are read from the log.
    """
    changed = Parts(samples.select(*KEYS, "vid", "value", F.lit(False).alias("gone")))
    wide = graph.wide()
    if within is not None:
        wide = wide.join(within.select("graph_id", F.col("vid").alias("out_vid")), ["graph_id", "out_vid"], "left_semi")
    base = graph.base().withColumnRenamed("vid", "src")
    for level in range(1, graph.depth() + 1):
        here = wide.where(F.col("level") == level)
        over = changed.all().select(*KEYS, F.col("vid").alias("src"), F.col("value").alias("new"), "gone")
        touched = here.join(over, ["graph_id", "src"]).select(*KEYS, "op_id")
        if excluded is not None:
            touched = touched.unionByName(here.join(excluded, ["graph_id", "eid"]).select(*KEYS, "op_id"))
        rows = here.join(touched.distinct(), ["graph_id", "op_id"]).join(over, [*KEYS, "src"], "left").join(base, ["graph_id", "src"])
        value = F.when(F.coalesce("gone", F.lit(False)), F.lit(None)).otherwise(F.coalesce("new", "base"))
        if excluded is not None:
            rows = rows.join(excluded.withColumn("cut", F.lit(True)), [*KEYS, "eid"], "left")
            value = F.when(F.coalesce("cut", F.lit(False)), F.lit(None)).otherwise(value)
        changed.add(apply_steps(rows.withColumn("value", value)))
    return changed.all()


def deltas(graph: Graph, samples: DataFrame, within: DataFrame | None = None) -> DataFrame:
    """Like ``overlay``, but linear steps take the sum of their operands' differences and never read unchanged operands."""
    base = graph.base()
    diff = Parts(samples.join(base, ["graph_id", "vid"]).select(*KEYS, "vid", (F.col("value") - F.col("base")).alias("d")))
    wide = graph.wide()
    if within is not None:
        wide = wide.join(within.select("graph_id", F.col("vid").alias("out_vid")), ["graph_id", "out_vid"], "left_semi")
    for level in range(1, graph.depth() + 1):
        here = wide.where(F.col("level") == level)
        over = diff.all().select(*KEYS, F.col("vid").alias("src"), "d")
        weight: Column = F.when(F.col("op") == "Scale", F.get("params", F.lit(0))).when(F.col("op") == "Affine", F.col("coef")).otherwise(1.0)
        moved = here.where(F.col("op").isin(linear_ops())).join(over, ["graph_id", "src"]).groupBy(*KEYS, F.col("out_vid").alias("vid")).agg(F.sum(weight * F.col("d")).alias("d"))
        other = here.where(~F.col("op").isin(linear_ops()))
        touched = other.join(over, ["graph_id", "src"]).select(*KEYS, "op_id").distinct()
        rows = other.join(touched, ["graph_id", "op_id"]).join(over, [*KEYS, "src"], "left").join(base.withColumnRenamed("vid", "src"), ["graph_id", "src"]).withColumn("value", F.col("base") + F.coalesce("d", F.lit(0.0)))
        redone = apply_steps(rows).join(base, ["graph_id", "vid"]).select(*KEYS, "vid", (F.col("value") - F.col("base")).alias("d"))
        diff.add(moved.unionByName(redone))
    return diff.all().join(base, ["graph_id", "vid"]).select(*KEYS, "vid", (F.col("base") + F.col("d")).alias("value"))


def outputs(graph: Graph, out: DataFrame, ids: DataFrame, changed: DataFrame) -> DataFrame:
    """(graph_id, sample_id, vid, value) of the explained outputs for every sample; a vanished output counts 0, an untouched one keeps its base."""
    gone = F.col("gone") if "gone" in changed.columns else F.lit(False)
    new = changed.withColumn("gone", gone)
    every = ids.select(*KEYS).distinct().join(out.select("graph_id", "vid").distinct(), "graph_id").join(graph.base(), ["graph_id", "vid"])
    return every.join(new, [*KEYS, "vid"], "left").select(*KEYS, "vid", F.when(F.coalesce("gone", F.lit(False)), 0.0).otherwise(F.coalesce("value", "base")).alias("value"))


def within_trace(graph: Graph, out: DataFrame) -> DataFrame:
    return backward_trace(graph, out).select("graph_id", "vid").distinct()
