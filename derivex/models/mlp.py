"""Dense networks: forward passes with and without a log, graphs of one pass, training."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from derivex.graph.model import Graph, GraphBuilder
from derivex.workloads.credit import weight


class Mlp:
    """Layers of (weights[in][out], bias[out]); ReLU or Sigmoid between layers, softmax on request at the end."""

    def __init__(self, layers: list[tuple[np.ndarray, np.ndarray]], activation: str = "ReLU") -> None:
        self.layers, self.activation = layers, activation

    def _act(self, x: np.ndarray) -> np.ndarray:
        return np.maximum(x, 0) if self.activation == "ReLU" else 1 / (1 + np.exp(-x))

    @classmethod
    def dyadic(cls, shape: list[int]) -> "Mlp":
        return cls([(np.array([[weight(l + 1, i, j) for j in range(b)] for i in range(a)]), np.zeros(b)) for l, (a, b) in enumerate(zip(shape, shape[1:]))])

    @classmethod
    def trained(cls, df: DataFrame, shape: list[int], iterations: int = 50, seed: int = 1) -> tuple["Mlp", object]:
        """Train with the built-in classifier (features as vector, label), whose hidden units are sigmoid; the network has its
        weights and its activation, so its decisions are the trained model's.  Returns both."""
        from pyspark.ml.classification import MultilayerPerceptronClassifier

        model = MultilayerPerceptronClassifier(layers=shape, maxIter=iterations, seed=seed, featuresCol="features", labelCol="label").fit(df)
        flat, at, layers = model.weights.toArray(), 0, []
        for a, b in zip(shape, shape[1:]):
            w = flat[at : at + a * b].reshape(b, a, order="F").T
            layers.append((w, flat[at + a * b : at + a * b + b]))
            at += a * b + b
        return cls(layers, "Sigmoid"), model

    @classmethod
    def fit(cls, df: DataFrame, shape: list[int], iterations: int = 50, seed: int = 1) -> "Mlp":
        return cls.trained(df, shape, iterations, seed)[0]

    def forward_logged(self, x: np.ndarray, fine: bool = False) -> list[tuple[np.ndarray, ...]]:
        """A pass over one row that keeps, per layer, sums, activations and their derivatives; fine: every product too."""
        log = []
        for k, (w, b) in enumerate(self.layers):
            products = (x[0][:, None] * w,) if fine else ()
            pre = x @ w + b
            x = pre if k == len(self.layers) - 1 else self._act(pre)
            slope = (pre > 0).astype(float) if self.activation == "ReLU" else x * (1 - x)
            log.append((pre.copy(), x.copy(), slope, *products))
        return log

    def forward(self, x: np.ndarray, softmax: bool = False) -> np.ndarray:
        for k, (w, b) in enumerate(self.layers):
            x = x @ w + b
            if k < len(self.layers) - 1:
                x = self._act(x)
        if softmax:
            e = np.exp(x - x.max(axis=1, keepdims=True))
            x = e / e.sum(axis=1, keepdims=True)
        return x

    def infer(self, df: DataFrame, key: str, features: str, softmax: bool = False) -> DataFrame:
        """(key, out_idx, value) without a log: batches of rows through dense kernels; the weights travel once per executor."""
        sent = df.sparkSession.sparkContext.broadcast((self.layers, self.activation))  # the model's size, fixed by its shape

        def run(parts):
            for part in parts:
                y = Mlp(*sent.value).forward(np.array(part[features].tolist(), dtype=float), softmax) if len(part) else np.zeros((0, 0))
                yield pd.DataFrame({key: np.repeat(part[key].to_numpy(), y.shape[1] if len(part) else 0), "out_idx": np.tile(np.arange(y.shape[1]), len(part)).astype(np.int64), "value": y.reshape(-1)})

        return df.select(key, features).mapInPandas(run, T.StructType([df.schema[key], T.StructField("out_idx", T.LongType()), T.StructField("value", T.DoubleType())]))

    def infer_relational(self, df: DataFrame, key: str, features: str, spark: SparkSession) -> DataFrame:
        """The same pass as joins and sums over (layer, in, out, weight) rows: every intermediate value is a row that can be kept."""
        rows = [(l, i, j, float(w[i, j])) for l, (w, _) in enumerate(self.layers) for i in range(w.shape[0]) for j in range(w.shape[1])]
        edges = spark.createDataFrame(rows, "layer int, i int, j int, w double")
        x = df.select(key, F.posexplode(features).alias("i", "x"))
        for l, (_, b) in enumerate(self.layers):
            here = F.broadcast(edges.where(F.col("layer") == l).select("i", "j", "w"))
            bias = F.element_at(F.array(*[F.lit(float(v)) for v in b]), (F.col("j") + 1).cast("int"))
            y = x.join(here, "i").groupBy(key, "j").agg(F.sum(F.col("x") * F.col("w")).alias("s"))
            act = F.col("s") + bias
            x = y.select(key, F.col("j").alias("i"), ((F.greatest(act, F.lit(0.0)) if self.activation == "ReLU" else 1 / (1 + F.exp(-act))) if l < len(self.layers) - 1 else act).alias("x"))
        return x.select(key, F.col("i").cast("long").alias("out_idx"), F.col("x").alias("value"))

    def log(self, spark: SparkSession, x: list[float], graph_id: str = "mlp", provenance: str = "coarse", softmax: bool = False) -> Graph:
        """The derivation graph of one pass.  coarse: one Affine step per unit; fine: a Mul per weight and a Sum per unit."""
        b = GraphBuilder(graph_id)
        ids = iter(range(1, 1 << 40))
        now = []
        for i, v in enumerate(x):
            now.append(next(ids))
            b.variable(now[-1], float(v), "Input", f"x{i}")
        value = np.array([x], dtype=float)
        for k, (w, bias) in enumerate(self.layers):
            last = k == len(self.layers) - 1
            pre = value @ w + bias
            value = pre if last else self._act(pre)
            units = []
            for j in range(w.shape[1]):
                summed = next(ids)
                b.variable(summed, float(pre[0, j]), "Output" if last and not softmax else "Derived", f"s{k}_{j}")
                if provenance == "coarse":
                    op = next(ids)
                    b.operator(op, "Affine", [float(bias[j])])
                    for i, src in enumerate(now):
                        b.edge(src, op, float(w[i, j]))
                else:
                    op = next(ids)
                    b.operator(op, "Sum")
                    for i, src in enumerate(now):
                        par, prod, mul = next(ids), next(ids), next(ids)
                        b.variable(par, float(w[i, j]), "Parameter", f"w{k}_{i}_{j}").variable(prod, None, "Derived", f"m{k}_{i}_{j}").operator(mul, "Mul").edge(src, mul).edge(par, mul).edge(mul, prod).edge(prod, op)
                    if bias[j]:
                        par = next(ids)
                        b.variable(par, float(bias[j]), "Parameter", f"b{k}_{j}").edge(par, op)
                b.edge(op, summed)
                if last:
                    units.append(summed)
                else:
                    act, relu = next(ids), next(ids)
                    b.variable(act, float(value[0, j]), "Derived", f"h{k}_{j}").operator(relu, self.activation).edge(summed, relu).edge(relu, act)
                    units.append(act)
            now = units
        if softmax:
            p = np.exp(value[0]) / np.exp(value[0]).sum()
            for j, u in enumerate(now):
                out, op = next(ids), next(ids)
                b.variable(out, float(p[j]), "Output", f"p{j}").operator(op, "Softmax").edge(u, op)
                for i, v in enumerate(now):
                    if i != j:
                        b.edge(v, op)
                b.edge(op, out)
        g = b.build(spark)
        if provenance == "fine":
            from derivex.infer.evaluate import filled

            g = filled(g)
        return g


def dense_operands(spark: SparkSession, shape: list[int], graph_id: str = "wide") -> DataFrame:
    """Operand rows (graph_id, level, src, out_vid, coef) of a dense network of dyadic weights, made by the cluster: a giant graph's
    log is never held in one process.  Vertex ids count through the layers; each layer has a sum and an activation."""
    from functools import reduce

    parts, first = [], 0
    for l, (a, b) in enumerate(zip(shape, shape[1:])):
        sums, acts = first + a, first + a + b
        edge = spark.range(a * b).select((F.col("id") / b).cast("long").alias("i"), (F.col("id") % b).alias("j"))
        parts.append(edge.select(F.lit(graph_id).alias("graph_id"), F.lit(2 * l + 1).alias("level"), (F.lit(first) + F.col("i")).alias("src"), (F.lit(sums) + F.col("j")).alias("out_vid"), (((31 * (l + 1) + 17 * F.col("i") + 7 * F.col("j")) % 13 - 6) / 16).alias("coef")))
        if l < len(shape) - 2:
            parts.append(spark.range(b).select(F.lit(graph_id).alias("graph_id"), F.lit(2 * l + 2).alias("level"), (F.lit(sums) + F.col("id")).alias("src"), (F.lit(acts) + F.col("id")).alias("out_vid"), F.lit(1.0).alias("coef")))
            first = acts
    return reduce(DataFrame.unionByName, parts)
