"""Points around an instance and how far a smaller graph departs there: output loss, gradient loss, objective, tests."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.graph.trace import traced
from derivex.infer.evaluate import KEYS, evaluate
from derivex.infer.gradient import derivatives
from derivex.io import cut


def _uniform(*keys: Column | int | str) -> Column:
    """A number in (0, 1) that follows from its keys alone, so retries and reruns draw the same."""
    return (F.pmod(F.xxhash64(*[k if isinstance(k, Column) else F.lit(k) for k in keys]), F.lit(1 << 52)) + 0.5) / float(1 << 52)


def neighborhood(inputs: DataFrame, radius: float, n: int, seed: int = 1, shape: str = "ball", clip: tuple[float, float] | None = None) -> DataFrame:
    """(graph_id, sample_id, vid, value): ``n`` points drawn uniformly within ``radius`` of the inputs' values; radius 0 is the point itself.

    Ball: directions from normals by two hash uniforms, radius by the n-th root.  Box: each input on its own.
    """
    if not radius:
        return inputs.select("graph_id", F.lit(0).cast("long").alias("sample_id"), "vid", "value")
    drawn = inputs.select("graph_id", "vid", "value").withColumn("sample_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))))
    one, two = _uniform(seed, F.col("graph_id"), F.col("sample_id"), F.col("vid")), _uniform(seed + 1, F.col("graph_id"), F.col("sample_id"), F.col("vid"))
    if shape == "box":
        moved = drawn.withColumn("value", F.col("value") + radius * (2 * one - 1))
    else:
        z = drawn.withColumn("z", F.sqrt(-2 * F.log(one)) * F.cos(2 * math.pi * two))
        norm = z.groupBy(*KEYS).agg(F.sqrt(F.sum(F.col("z") * F.col("z"))).alias("norm"), F.count("*").alias("dim"))
        reach = F.pow(_uniform(seed + 2, F.col("graph_id"), F.col("sample_id")), 1 / F.col("dim"))
        moved = z.join(norm, KEYS).withColumn("value", F.col("value") + radius * reach * F.col("z") / F.col("norm"))
    if clip:
        moved = moved.withColumn("value", F.least(F.greatest("value", F.lit(clip[0])), F.lit(clip[1])))
    return moved.select(*KEYS, "vid", "value")


def _at(graph: Graph, out: DataFrame, samples: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Output values and input gradients of a graph at the samples."""
    here = samples.join(graph.inputs().select("graph_id", "vid"), ["graph_id", "vid"], "left_semi")
    ids = samples.select(*KEYS).distinct()
    mine = traced(graph, out)
    if mine.operands.isEmpty():
        return here.join(out, ["graph_id", "vid"], "left_semi").select(*KEYS, "value"), here.join(out, ["graph_id", "vid"], "left_semi").select(*KEYS, "vid", F.lit(1.0).alias("der"))
    values = cut(evaluate(mine, here if not here.isEmpty() else ids.withColumn("vid", F.lit(-1).cast("long")).withColumn("value", F.lit(0.0))))
    _, ders = derivatives(mine, out, values)
    inputs = mine.inputs().select("graph_id", "vid")
    return values.join(out, ["graph_id", "vid"], "left_semi").select(*KEYS, "value"), ders.join(inputs, ["graph_id", "vid"], "left_semi")


def losses(graph: Graph, smaller: Graph, out: DataFrame, samples: DataFrame) -> DataFrame:
    """One row: loss_output (mean absolute difference of outputs) and loss_gradient (mean Euclidean distance of input gradients).

    A vanished output counts 0, a missing derivative 0.
    """
    samples = cut(samples)
    f, df = _at(graph, out, samples)
    g, dg = _at(smaller, out, samples)
    outs = f.join(g.withColumnRenamed("value", "other"), KEYS, "left").agg(F.avg(F.abs(F.col("value") - F.coalesce("other", F.lit(0.0)))).alias("loss_output"))
    both = df.join(dg.withColumnRenamed("der", "other"), [*KEYS, "vid"], "full")
    gap = F.coalesce("der", F.lit(0.0)) - F.coalesce("other", F.lit(0.0))
    grads = both.groupBy(*KEYS).agg(F.sqrt(F.sum(gap * gap)).alias("gap")).agg(F.coalesce(F.avg("gap"), F.lit(0.0)).alias("loss_gradient"))
    return outs.join(grads, how="cross")  # one row each


def subgraph_size(graph: Graph, smaller: Graph) -> DataFrame:
    """(part, n_full, n_kept): vertices, operand edges, steps and inputs."""
    from functools import reduce

    def count(g: Graph, part: str, column: str) -> DataFrame:
        df = {"vertices": g.vertices, "edges": g.operands, "steps": g.steps, "inputs": g.inputs()}[part]
        return df.agg(F.count("*").alias(column)).select(F.lit(part).alias("part"), column)

    return reduce(DataFrame.unionByName, (count(graph, p, "n_full").join(count(smaller, p, "n_kept"), "part") for p in ("vertices", "edges", "steps", "inputs")))


def objective(graph: Graph, smaller: Graph, out: DataFrame, samples: DataFrame, alpha: float = 1.0, beta: float = 1.0, gamma: float = 1.0, size: str = "edge_fraction") -> DataFrame:
    """One row: both losses, size and their weighted sum.  Sizes: edge_fraction (the default: raw counts would drown the losses), edges, vertices, inputs."""
    part = "edges" if size == "edge_fraction" else size
    kept = subgraph_size(graph, smaller).where(F.col("part") == part).select((F.col("n_kept") / F.col("n_full") if size == "edge_fraction" else F.col("n_kept").cast("double")).alias("size"))
    return losses(graph, smaller, out, samples).join(kept, how="cross").withColumn("objective", alpha * F.col("loss_output") + beta * F.col("loss_gradient") + gamma * F.col("size"))


def is_close(graph: Graph, smaller: Graph, out: DataFrame, eps: float, lam: float, radius: float = 0.0, n: int = 64, seed: int = 1) -> tuple[float, float, bool]:
    """Both losses within (eps, lam) on the neighbourhood; one row comes to the driver."""
    row = losses(graph, smaller, out, neighborhood(traced(graph, out).inputs(), radius, n, seed)).first()
    return row["loss_output"], row["loss_gradient"], row["loss_output"] <= eps + 1e-12 and row["loss_gradient"] <= lam + 1e-12
