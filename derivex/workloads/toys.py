"""Literal example graphs: the two-output graph, degenerate graphs, random graphs, the star network's graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from derivex.graph.model import Graph, GraphBuilder
from derivex.infer.evaluate import filled
from derivex.io import table

X1, X2, X3, W1, W2, D1, D2, D3, D4, F_OUT, G_OUT = 1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 11


def two_output_builder() -> GraphBuilder:
    b = GraphBuilder("toy")
    for vid, name, value in ((X1, "x1", 2.0), (X2, "x2", 3.0), (X3, "x3", 1.0)):
        b.variable(vid, value, "Input", name)
    for vid, name, value in ((W1, "w1", 0.5), (W2, "w2", -1.0)):
        b.variable(vid, value, "Parameter", name)
    for vid, name, value in ((D1, "d1", 1.0), (D2, "d2", -3.0), (D3, "d3", -2.0), (D4, "d4", 4.0)):
        b.variable(vid, value, "Derived", name)
    b.variable(F_OUT, 2.0, "Output", "f").variable(G_OUT, 4.0, "Output", "g")
    for op_id, op, params, ins, out in ((101, "Mul", [], (X1, W1), D1), (102, "Mul", [], (X2, W2), D2), (104, "Scale", [4.0], (X3,), D4), (103, "Sum", [], (D1, D2), D3), (106, "Mul", [], (D4, X3), G_OUT), (105, "Sum", [], (D3, D4), F_OUT)):
        b.operator(op_id, op, params)
        for src in ins:
            b.edge(src, op_id)
        b.edge(op_id, out)
    return b


def two_output(spark: SparkSession) -> Graph:
    return two_output_builder().build(spark)


def out(spark: SparkSession, graph_id: str = "toy", *vids: int) -> DataFrame:
    return spark.createDataFrame([(graph_id, v) for v in vids or (F_OUT,)], "graph_id string, vid long")


def of_suppliers(spark: SparkSession, d: str) -> tuple[Graph, DataFrame]:
    """A two-output graph for every supplier, named by its key, and its f.  x1 is the balance in 1024ths, so that values are exact."""
    toy = two_output(spark)
    known = table(spark, d, "supplier").where("s_suppkey is not null and s_acctbal is not null").select(F.col("s_suppkey").cast("string").alias("graph_id"), (F.floor("s_acctbal") / 1024).alias("x1"))
    each = lambda df: known.join(F.broadcast(df.drop("graph_id")), how="cross")
    x1 = F.col("x1")
    value = F.when(F.col("vid") == X1, x1).when(F.col("vid") == D1, x1 * 0.5).when(F.col("vid") == D3, x1 * 0.5 - 3).when(F.col("vid") == F_OUT, x1 * 0.5 + 1).otherwise(F.col("value"))
    steps, operands = (each(df).select(*df.columns) for df in (toy.steps, toy.operands))
    vertices = each(toy.vertices).withColumn("value", value).select(*toy.vertices.columns)
    return Graph(steps, operands, vertices, toy.max_level), known.select("graph_id", F.lit(F_OUT).cast("long").alias("vid"))


def random_graph(spark: SparkSession, seed: int, n: int = 20) -> Graph:
    """A graph from integer congruences: values are multiples of 1/4, operators Sum, Mul, Scale, ReLU and Affine."""
    b = GraphBuilder(f"r{seed}")
    state = seed * 7919 + 13

    def draw(m: int) -> int:
        nonlocal state
        state = (state * 1103515245 + 12345) % 2147483648
        return (state >> 8) % m

    roots = 3 + draw(4)
    for v in range(roots):
        b.variable(v + 1, (draw(17) - 8) / 4, "Parameter" if v % 3 == 2 else "Input")
    used: set[int] = set()
    for v in range(roots, max(n, roots + 2)):
        op = ("Sum", "Mul", "Scale", "ReLU", "Affine")[draw(5)]
        b.variable(v + 1, None, "Derived")
        b.operator(1000 + v, op, [(draw(9) - 4) / 4] if op in ("Scale", "Affine") else [])
        for _ in range(1 if op in ("Scale", "ReLU") else 1 + draw(3)):
            src = 1 + draw(v)
            used.add(src)
            b.edge(src, 1000 + v, (draw(9) - 4) / 4)
        b.edge(1000 + v, v + 1)
    for v in list(b.variables):
        kind, name, value = b.variables[v]
        if kind == "Derived" and v not in used:
            b.variables[v] = ("Output", name, value)
    return filled(b.build(spark))


def last_output(graph: Graph) -> DataFrame:
    from pyspark.sql import functions as F

    return graph.vertices.where("sub = 'Output'").groupBy("graph_id").agg(F.max("vid").alias("vid"))
