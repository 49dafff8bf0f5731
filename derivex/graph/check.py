"""Structural checks, levels, granularity and storage of graphs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.io import cut

#: Declared bytes of a row by part: the same sum in every engine.
WIDTHS = {"Vertex": 8 + 8 + 1 + 4, "Operand": 8 + 8 + 8 + 4, "Step": 8 + 8 + 4, "Parameter": 8, "Derivative": 8}


def violations(graph: Graph) -> DataFrame:
    """(rule, graph_id, id) of every broken rule: ids unique, one output per operator, ends exist, roots have no step, outputs no user, levels ascend."""
    v, s, o = graph.vertices, graph.steps, graph.operands
    row = lambda df, rule, key: df.select(F.lit(rule).alias("rule"), "graph_id", F.col(key).cast("long").alias("id"))
    made = s.select("graph_id", F.col("out_vid").alias("vid"))
    found = [
        row(v.groupBy("graph_id", "vid").count().where("count > 1"), "vertex id repeats", "vid"),
        row(s.groupBy("graph_id", "op_id").count().where("count > 1"), "operator id repeats", "op_id"),
        row(made.groupBy("graph_id", "vid").count().where("count > 1"), "vertex has several steps", "vid"),
        row(o.join(v.select("graph_id", F.col("vid").alias("src")), ["graph_id", "src"], "left_anti"), "operand without source", "eid"),
        row(o.join(s.select("graph_id", "op_id"), ["graph_id", "op_id"], "left_anti"), "operand without step", "eid"),
        row(v.where("sub in ('Input', 'Parameter')").join(made, ["graph_id", "vid"], "left_semi"), "root has a step", "vid"),
        row(v.where("sub in ('Derived', 'Output')").join(made, ["graph_id", "vid"], "left_anti"), "derived vertex without step", "vid"),
        row(v.where("sub = 'Output'").join(o.select("graph_id", F.col("src").alias("vid")), ["graph_id", "vid"], "left_semi"), "output is used", "vid"),
        row(o.join(v.select("graph_id", F.col("vid").alias("src"), F.col("level").alias("from")), ["graph_id", "src"]).where("level <= `from`"), "level does not ascend", "eid"),
    ]
    return reduce(DataFrame.unionByName, found)


def assign_levels(operands: DataFrame, roots: DataFrame, limit: int = 10_000) -> DataFrame:
    """(graph_id, vid, level) by fixpoint from the roots; a cycle never settles and raises at ``limit`` rounds.

    Only needed for graphs that come without levels: builders and models supply them.
    """
    edges = cut(operands.select("graph_id", "src", "out_vid").distinct())
    level = roots.select("graph_id", "vid", F.lit(0).alias("level"))
    for _ in range(limit):
        up = edges.join(level.withColumnRenamed("vid", "src"), ["graph_id", "src"]).groupBy("graph_id", F.col("out_vid").alias("vid")).agg((F.max("level") + 1).alias("level"))
        new = cut(roots.select("graph_id", "vid", F.lit(0).alias("level")).unionByName(up))
        if new.exceptAll(level).isEmpty() and level.exceptAll(new).isEmpty():
            return new
        level = new
    raise ValueError("the graph has a cycle")


def coarsen(graph: Graph) -> Graph:
    """Fold every Mul step with one user, a Sum, into that Sum as one product of a SumProd step."""
    o, s = graph.operands, graph.steps
    users = o.groupBy("graph_id", "src").agg(F.count("*").alias("users"), F.first("op_id").alias("user"), F.first("pos").alias("at"))
    mul = s.where("op = 'Mul'").select("graph_id", F.col("op_id").alias("mul"), F.col("out_vid").alias("src"))
    sums = s.where("op = 'Sum'").select("graph_id", F.col("op_id").alias("user"), F.col("out_vid").alias("sum_out"), F.col("level").alias("sum_level"))
    folded = mul.join(users.where("users = 1"), ["graph_id", "src"]).join(sums, ["graph_id", "user"])
    inner = o.join(folded.select("graph_id", F.col("mul").alias("op_id"), "user", "at", "sum_out", "sum_level"), ["graph_id", "op_id"])
    moved = inner.select("graph_id", "eid", F.col("user").alias("op_id"), F.col("sum_out").alias("out_vid"), "src", F.col("pos"), F.col("at").alias("grp"), "coef", F.col("sum_level").alias("level"))
    gone = folded.select("graph_id", "src")
    sum_ids = folded.select("graph_id", F.col("user").alias("op_id")).distinct()
    stay = o.join(folded.select("graph_id", F.col("mul").alias("op_id")), ["graph_id", "op_id"], "left_anti").join(gone, ["graph_id", "src"], "left_anti").select(*o.columns)
    both = stay.unionByName(moved)
    order = W.partitionBy("graph_id", "op_id").orderBy("grp", "pos", "eid")
    renumbered = both.withColumn("new", (F.row_number().over(order) - 1)).join(sum_ids.withColumn("folded", F.lit(True)), ["graph_id", "op_id"], "left")
    operands = renumbered.withColumn("pos", F.when(F.col("folded"), F.col("new")).otherwise(F.col("pos")).cast("int")).select(*o.columns)
    steps = s.join(folded.select("graph_id", F.col("mul").alias("op_id")), ["graph_id", "op_id"], "left_anti").join(sum_ids.withColumn("folded", F.lit(True)), ["graph_id", "op_id"], "left").withColumn("op", F.when(F.col("folded"), "SumProd").otherwise(F.col("op"))).select(*s.columns)
    vertices = graph.vertices.join(gone.withColumnRenamed("src", "vid"), ["graph_id", "vid"], "left_anti").select(*graph.vertices.columns)
    return Graph(steps, operands, vertices, graph.max_level)


def refine(graph: Graph) -> Graph:
    """Unfold every SumProd step into Mul steps and a Sum; new ids follow the largest used, in order of (step, product)."""
    o, s = graph.operands, graph.steps
    top = graph.vertices.agg(F.max("vid").alias("v")).first()["v"] + 1_000_000
    coarse = s.where("op = 'SumProd'").select("graph_id", "op_id")
    inner = o.join(coarse, ["graph_id", "op_id"], "left_semi")
    groups = inner.select("graph_id", "op_id", "out_vid", "grp", "level").distinct().withColumn("n", F.row_number().over(W.partitionBy("graph_id").orderBy("op_id", "grp")).cast("long"))
    muls = groups.select("graph_id", (F.col("n") + top).alias("op_id"), F.lit("Mul").alias("op"), F.array().cast("array<double>").alias("params"), (F.col("n") + 2 * top).alias("out_vid"), F.col("level"), F.lit("annihilate").alias("missing"))
    fine = inner.join(groups.select("graph_id", "op_id", "grp", "n"), ["graph_id", "op_id", "grp"]).select("graph_id", "eid", (F.col("n") + top).alias("op_id"), (F.col("n") + 2 * top).alias("out_vid"), "src", (F.row_number().over(W.partitionBy("graph_id", "op_id", "grp").orderBy("pos")) - 1).cast("int").alias("pos"), (F.row_number().over(W.partitionBy("graph_id", "op_id", "grp").orderBy("pos")) - 1).cast("int").alias("grp"), "coef", "level")
    sums = groups.select("graph_id", (F.col("n") + 3 * top).alias("eid"), "op_id", "out_vid", (F.col("n") + 2 * top).alias("src"), F.col("grp").alias("pos"), "grp", F.lit(1.0).alias("coef"), (F.col("level")).alias("level"))
    operands = o.join(coarse, ["graph_id", "op_id"], "left_anti").select(*o.columns).unionByName(fine).unionByName(sums)
    steps = s.withColumn("op", F.when(F.col("op") == "SumProd", "Sum").otherwise(F.col("op"))).unionByName(muls)
    vertices = graph.vertices.unionByName(groups.select("graph_id", (F.col("n") + 2 * top).alias("vid"), F.lit("Derived").alias("sub"), F.concat(F.lit("m"), "n").alias("name"), F.lit(None).cast("double").alias("value"), "level"))
    roots = vertices.where("sub in ('Input', 'Parameter')")
    level = assign_levels(operands, roots)
    at = lambda df, key: df.drop("level").join(level.withColumnRenamed("vid", key), ["graph_id", key]).select(*df.columns)
    return Graph(at(steps, "out_vid"), at(operands, "out_vid"), at(vertices, "vid"))


def storage_profile(graph: Graph, with_derivatives: bool = True) -> DataFrame:
    """(part, n_rows, n_bytes) by declared widths; one scan of each table."""
    def part(df: DataFrame, name: str, width: int) -> DataFrame:
        return df.agg(F.count("*").alias("n_rows")).select(F.lit(name).alias("part"), "n_rows", (F.col("n_rows") * width).alias("n_bytes"))

    rows = [part(graph.vertices, "Vertex", WIDTHS["Vertex"]), part(graph.operands, "Operand", WIDTHS["Operand"]), part(graph.steps, "Step", WIDTHS["Step"]), part(graph.vertices.where("sub = 'Parameter'"), "Parameter", WIDTHS["Parameter"])]
    if with_derivatives:
        rows.append(part(graph.operands, "Derivative", WIDTHS["Derivative"]))
    return reduce(DataFrame.unionByName, rows)
