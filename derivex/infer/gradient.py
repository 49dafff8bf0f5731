"""Derivatives by a reverse sweep, contributions by removal, and importance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.graph.ops import partial
from derivex.graph.trace import Parts, traced
from derivex.infer.evaluate import KEYS, outputs, overlay, within_trace
from derivex.io import cut


def local_partials(wide: DataFrame, values: DataFrame) -> DataFrame:
    """Operand rows with ``part``, the step's derivative by the operand.  ``values``: graph_id, sample_id, vid, value.

    The product of the other operands is a prefix product times a suffix product, so zeros need no division.
    """
    rows = wide.join(values.select(*KEYS, F.col("vid").alias("src"), "value"), ["graph_id", "src"]).join(values.select(*KEYS, F.col("vid").alias("out_vid"), F.col("value").alias("out")), [*KEYS, "out_vid"])
    product = F.when(F.col("op") == "SumProd", F.col("grp")).otherwise(F.lit(0))
    w = W.partitionBy(*KEYS, "op_id", product).orderBy("pos")
    one = lambda frame: F.coalesce(F.product("value").over(frame), F.lit(1.0))
    step = W.partitionBy(*KEYS, "op_id")
    return rows.withColumn("others", one(w.rowsBetween(W.unboundedPreceding, -1)) * one(w.rowsBetween(1, W.unboundedFollowing))).withColumn("n", F.count("*").over(step)).withColumn(
        "soft", F.when(F.col("op") == "Softmax", F.exp("value") / F.sum(F.exp("value")).over(step))).withColumn("part", partial())


def _sweep(graph: Graph, out: DataFrame, values: DataFrame) -> tuple[DataFrame, DataFrame]:
    mine = traced(graph, out)
    parts = cut(local_partials(mine.wide(), values).select(*KEYS, "eid", "op_id", "src", "out_vid", "level", "part"))
    ids = values.select(*KEYS).distinct()
    der = Parts(out.select("graph_id", "vid").join(ids, "graph_id").select(*KEYS, "vid", F.lit(1.0).alias("der")))
    edges = Parts(parts.select(*KEYS, "eid", "src", "out_vid", F.col("part").alias("der")).limit(0))
    for level in range(graph.depth(), 0, -1):
        total = der.all().groupBy(*KEYS, "vid").agg(F.sum("der").alias("der")).select(*KEYS, F.col("vid").alias("out_vid"), "der")
        here = parts.where(F.col("level") == level).join(total, [*KEYS, "out_vid"])
        got = edges.add(here.select(*KEYS, "eid", "src", "out_vid", (F.col("der") * F.col("part")).alias("der")))
        der.parts.append(got.select(*KEYS, F.col("src").alias("vid"), "der"))
    return edges.all(), der.all().groupBy(*KEYS, "vid").agg(F.sum("der").alias("der"))


def derivatives(graph: Graph, out: DataFrame, values: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Edge derivatives (graph_id, sample_id, eid, src, out_vid, der) and vertex derivatives (graph_id, sample_id, vid, der) of one output."""
    if values is None:
        values = graph.vertices.select("graph_id", F.lit(0).cast("long").alias("sample_id"), "vid", "value")
    return _sweep(graph, out, values)


def edge_contribution(graph: Graph, out: DataFrame, eids: DataFrame | None = None) -> DataFrame:
    """(graph_id, eid, con): the output's value less its value without the edge.  Every edge is one sample of one overlay plan."""
    mine = traced(graph, out)
    wanted = mine.operands if eids is None else mine.operands.join(eids, ["graph_id", "eid"], "left_semi")
    excluded = wanted.select("graph_id", F.col("eid").alias("sample_id"), "eid")
    return _lost(graph, out, excluded).withColumnRenamed("sample_id", "eid")


def vertex_contribution(graph: Graph, out: DataFrame) -> DataFrame:
    """(graph_id, vid, con): all edges out of the vertex removed at once; the output's own contribution is its value."""
    mine = traced(graph, out)
    excluded = mine.operands.select("graph_id", F.col("src").alias("sample_id"), "eid")
    own = mine.vertices.join(out.select("graph_id", "vid"), ["graph_id", "vid"], "left_semi").select("graph_id", "vid", F.col("value").alias("con"))
    return _lost(graph, out, excluded).withColumnRenamed("sample_id", "vid").unionByName(own)


def _lost(graph: Graph, out: DataFrame, excluded: DataFrame) -> DataFrame:
    none = excluded.select(*KEYS).limit(0).withColumn("vid", F.lit(None).cast("long")).withColumn("value", F.lit(None).cast("double"))
    changed = overlay(graph, none, excluded, within_trace(graph, out))
    after = outputs(graph, out, excluded, changed)
    return after.join(graph.base(), ["graph_id", "vid"]).select("graph_id", "sample_id", (F.col("base") - F.col("value")).alias("con"))


def contribution_screen(graph: Graph, out: DataFrame, k: int, factor: int = 4) -> DataFrame:
    """Exact contributions only for the ``factor * k`` edges with the smallest first-order estimate |der * value|."""
    edges, _ = derivatives(graph, out)
    guess = edges.join(graph.base().withColumnRenamed("vid", "src"), ["graph_id", "src"]).select("graph_id", "eid", F.abs(F.col("der") * F.col("base")).alias("guess"))
    low = guess.orderBy("guess", "eid").limit(factor * k).select("graph_id", "eid")
    return edge_contribution(graph, out, cut(low))


def importance(graph: Graph, out: DataFrame, alpha: float = 1.0, beta: float = 1.0) -> DataFrame:
    """(graph_id, eid, con, der, imp) with imp = alpha |con| + beta |der|; contributions are skipped where alpha is 0."""
    edges, _ = derivatives(graph, out)
    ders = edges.select("graph_id", "eid", "der")
    cons = edge_contribution(graph, out) if alpha else ders.select("graph_id", "eid", F.lit(0.0).alias("con"))
    score: Column = alpha * F.abs("con") + beta * F.abs("der")
    return ders.join(cons, ["graph_id", "eid"]).select("graph_id", "eid", "con", "der", score.alias("imp"))
