"""Backward and forward traces, overlaps, exclusions and input sets: level loops over the operand table."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.io import cut



class Parts:
    """Rows that grow level by level.  Each level's rows are written before the next reads them: every level reads all earlier
    ones, so a plan that was left to grow would double with each level."""

    def __init__(self, first: DataFrame) -> None:
        self.parts = [first]

    def add(self, rows: DataFrame) -> DataFrame:
        self.parts.append(cut(rows))
        return self.parts[-1]

    def all(self) -> DataFrame:
        return reduce(DataFrame.unionByName, self.parts)


def _walk(graph: Graph, start: DataFrame, near: str, far: str, levels: range) -> DataFrame:
    """Vertices (root, graph_id, vid) met from ``start`` along operand rows from column ``near`` to column ``far``."""
    edges = graph.operands.select("graph_id", "level", F.col(near).alias("near"), F.col(far).alias("far"))
    met = Parts(start)
    for level in levels:
        here = edges.where(F.col("level") == level).select("graph_id", F.col("near").alias("vid"), "far")
        met.add(met.all().join(here, ["graph_id", "vid"]).select("root", "graph_id", F.col("far").alias("vid")).distinct())
    return met.all().distinct()


def backward_trace(graph: Graph, roots: DataFrame) -> DataFrame:
    """Ancestors of each root, itself included: (root, graph_id, vid).  ``roots``: graph_id, vid.  Levels descend, so each step is seen once."""
    start = roots.select(F.col("vid").alias("root"), "graph_id", "vid").distinct()
    return _walk(graph, start, "out_vid", "src", range(graph.depth(), 0, -1))


def forward_trace(graph: Graph, sources: DataFrame) -> DataFrame:
    """Descendants of each source, itself included."""
    start = sources.select(F.col("vid").alias("root"), "graph_id", "vid").distinct()
    return _walk(graph, start, "src", "out_vid", range(1, graph.depth() + 1))


def affected(graph: Graph, out: DataFrame, changed: DataFrame) -> DataFrame:
    """(source, graph_id, vid): what lies between each changed vertex and the explained outputs."""
    up = backward_trace(graph, out).select("graph_id", "vid").distinct()
    return forward_trace(graph, changed).withColumnRenamed("root", "source").join(up, ["graph_id", "vid"], "left_semi")


def traced(graph: Graph, out: DataFrame) -> Graph:
    """The graph cut down to what the outputs derive from."""
    seen = backward_trace(graph, out).select("graph_id", "vid").distinct()
    named = seen.withColumnRenamed("vid", "out_vid")
    return Graph(graph.steps.join(named, ["graph_id", "out_vid"], "left_semi").select(*graph.steps.columns), graph.operands.join(named, ["graph_id", "out_vid"], "left_semi").select(*graph.operands.columns),
                 graph.vertices.join(seen, ["graph_id", "vid"], "left_semi").select(*graph.vertices.columns), graph.max_level)


def exclude_edges(graph: Graph, eids: DataFrame) -> DataFrame:
    """Operand rows without the edges (graph_id, eid); steps notice what is missing by their rule."""
    return graph.operands.join(eids, ["graph_id", "eid"], "left_anti")


def cleaned(graph: Graph, operands: DataFrame, out: DataFrame) -> Graph:
    """After edges went: drop steps that lost all operands, or any under ``annihilate``, and what no output reaches any more.

    Ascending levels settle which vertices still exist; then a backward trace keeps what is reachable.
    """
    count = graph.operands.groupBy("graph_id", "op_id").agg(F.count("*").alias("had"))
    alive = Parts(graph.vertices.where("sub in ('Input', 'Parameter')").select("graph_id", "vid"))
    kept = []
    for level in range(1, graph.depth() + 1):
        here = operands.where(F.col("level") == level)
        live = here.join(alive.all().withColumnRenamed("vid", "src"), ["graph_id", "src"], "left_semi")
        have = live.groupBy("graph_id", "op_id").agg(F.count("*").alias("has")).join(count, ["graph_id", "op_id"]).join(graph.steps.select("graph_id", "op_id", "missing"), ["graph_id", "op_id"])
        stand = have.where("missing = 'neutral' or has = had").select("graph_id", "op_id")
        kept.append(cut(live.join(stand, ["graph_id", "op_id"], "left_semi").select(*graph.operands.columns)))
        alive.parts.append(kept[-1].select("graph_id", F.col("out_vid").alias("vid")).distinct())
    left = reduce(DataFrame.unionByName, kept) if kept else operands.limit(0)
    steps = graph.steps.join(left.select("graph_id", "op_id").distinct(), ["graph_id", "op_id"], "left_semi").select(*graph.steps.columns)
    return traced(Graph(steps, left, graph.vertices, graph.max_level), out)


def input_sets(graph: Graph) -> DataFrame:
    """(graph_id, vid, input_set): the inputs each vertex derives from, sorted.  Ascending levels, unions as distinct rows."""
    pairs = Parts(graph.inputs().select("graph_id", "vid", F.col("vid").alias("input")))
    for level in range(1, graph.depth() + 1):
        here = graph.operands.where(F.col("level") == level).select("graph_id", F.col("src").alias("vid"), "out_vid")
        pairs.add(here.join(pairs.all(), ["graph_id", "vid"]).select("graph_id", F.col("out_vid").alias("vid"), "input").distinct())
    return pairs.all().groupBy("graph_id", "vid").agg(F.array_sort(F.collect_set("input")).alias("input_set"))


def input_bitmaps(graph: Graph) -> DataFrame:
    """Input sets as bitmaps: (graph_id, vid, bucket, bits), for graphs whose sets are too long for arrays."""
    sets = input_sets(graph).select("graph_id", "vid", F.explode("input_set").alias("input"))
    return sets.groupBy("graph_id", "vid", F.bitmap_bucket_number("input").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("input")).alias("bits"))


def subgraph_of_inputs(graph: Graph, out: DataFrame, kept: DataFrame) -> Graph:
    """The trace of ``out`` with the edges of all other inputs excluded."""
    mine = traced(graph, out)
    others = mine.inputs().join(kept, ["graph_id", "vid"], "left_anti").select("graph_id", F.col("vid").alias("src"))
    return cleaned(mine, mine.operands.join(others, ["graph_id", "src"], "left_anti").select(*mine.operands.columns), out)
