"""What-if inference: an output's value after changing inputs, by five engines that must agree.

rerun   every step, every sample
trace   steps between the changed vertices and the output (two traces, intersected)
fast    steps whose input set meets the changed inputs, in the output's trace
delta   like fast, with differences through linear steps
local   one compiled kernel per graph, for many small graphs
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.graph.trace import backward_trace, forward_trace, input_sets
from derivex.infer.evaluate import KEYS, deltas, evaluate, outputs, overlay, within_trace

ENGINES = ("rerun", "trace", "fast", "delta", "local")


def whatif(graph: Graph, out: DataFrame, samples: DataFrame, engine: str = "fast") -> DataFrame:
    """(graph_id, sample_id, vid, value) of outputs ``out`` (graph_id, vid) for every sample of ``samples`` (graph_id, sample_id, vid, value)."""
    if engine == "rerun":
        return evaluate(graph, samples).join(out.select("graph_id", "vid").distinct(), ["graph_id", "vid"], "left_semi").select(*KEYS, "vid", "value")
    if engine == "trace":
        return whatif_by_trace(graph, out, samples)
    if engine == "fast":
        return whatif_fast(graph, out, samples)
    if engine == "delta":
        return outputs(graph, out, samples, deltas(graph, samples, within_trace(graph, out)))
    if engine == "local":
        return whatif_local(graph, out, samples)
    raise ValueError(f"no engine {engine}")


def whatif_by_trace(graph: Graph, out: DataFrame, samples: DataFrame) -> DataFrame:
    """Forward traces of the changed vertices, met with the outputs' backward trace."""
    down = forward_trace(graph, samples.select("graph_id", "vid")).select("graph_id", "vid").distinct()
    between = within_trace(graph, out).join(down, ["graph_id", "vid"], "left_semi")
    return outputs(graph, out, samples, overlay(graph, samples, within=between))


def whatif_fast(graph: Graph, out: DataFrame, samples: DataFrame, sets: DataFrame | None = None) -> DataFrame:
    """Input sets say which vertices of the trace can change, so no forward trace is needed; changed parameters count as touched directly."""
    sets = input_sets(graph) if sets is None else sets
    changed = samples.groupBy("graph_id").agg(F.collect_set("vid").alias("changed"))
    touched = sets.join(changed, "graph_id").where(F.arrays_overlap("input_set", "changed")).select("graph_id", "vid")
    parameters = samples.join(graph.vertices.where("sub = 'Parameter'"), ["graph_id", "vid"], "left_semi").select("graph_id", "vid").distinct()
    touched = touched.unionByName(forward_trace(graph, parameters).select("graph_id", "vid")).distinct()
    return outputs(graph, out, samples, overlay(graph, samples, within=within_trace(graph, out).join(touched, ["graph_id", "vid"], "left_semi")))


def _run(op: str, params: list, values: np.ndarray, coef: np.ndarray, grp: np.ndarray) -> np.ndarray:
    """One step for all samples: ``values`` is (operands, samples)."""
    if op == "Sum":
        return values.sum(0)
    if op == "Mul":
        return values.prod(0)
    if op == "Affine":
        return (coef[:, None] * values).sum(0) + (params[0] if len(params) else 0.0)
    if op == "SumProd":
        return sum(coef[grp == g][0] * values[grp == g].prod(0) for g in np.unique(grp))
    if op == "Softmax":
        return np.exp(values[0]) / np.exp(values).sum(0)
    if op == "NearestCentroid":
        return values.argmin(0).astype(float)
    if op == "SqDist":
        return ((values - coef[:, None]) ** 2).sum(0)
    single = {"Inv": lambda v: 1 / v, "Exp": lambda v: params[0] ** v, "Scale": lambda v: params[0] * v, "ReLU": lambda v: np.maximum(v, 0), "Sigmoid": lambda v: 1 / (1 + np.exp(-v))}
    if op in single:
        return single[op](values[0])
    return {"Mean": values.mean, "Min": values.min, "Max": values.max}[op](0)


def whatif_local(graph: Graph, out: DataFrame, samples: DataFrame) -> DataFrame:
    """Many small graphs: each graph's trace, base values and samples meet in one task, which evaluates level-sorted arrays.

    A graph must fit a task; giant graphs use the set-oriented engines.
    """
    trace = backward_trace(graph, out).select("graph_id", "vid").distinct().withColumnRenamed("vid", "out_vid")
    wide = graph.wide().join(trace, ["graph_id", "out_vid"], "left_semi")
    step = wide.groupBy("graph_id", "op_id", "out_vid", "op", "params", "level").agg(F.array_sort(F.collect_list(F.struct("pos", "src", "coef", "grp"))).alias("ins"))
    program = step.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("level", "op_id", "out_vid", "op", "params", "ins"))).alias("program"))
    values = graph.vertices.where("value is not null").groupBy("graph_id").agg(F.map_from_entries(F.collect_list(F.struct("vid", "value"))).alias("base"))
    changes = samples.groupBy("graph_id").agg(F.collect_list(F.struct("sample_id", "vid", "value")).alias("changes"))
    wanted = out.groupBy("graph_id").agg(F.collect_set("vid").alias("wanted"))
    packed = wanted.join(changes, "graph_id").join(values, "graph_id").join(program, "graph_id", "left")

    def run(parts):
        for part in parts:
            rows = []
            for g in part.itertuples(index=False):
                base = dict(g.base)
                ids = sorted({c["sample_id"] for c in g.changes})
                place = {s: i for i, s in enumerate(ids)}
                now: dict[int, np.ndarray] = {}
                for c in g.changes:
                    now.setdefault(c["vid"], np.full(len(ids), base.get(c["vid"], np.nan)))[place[c["sample_id"]]] = c["value"]
                for s in g.program if g.program is not None else []:
                    ins = s["ins"]
                    if any(i["src"] in now for i in ins):
                        values = np.array([now.get(i["src"], np.full(len(ids), base.get(i["src"], np.nan))) for i in ins])
                        now[s["out_vid"]] = _run(s["op"], s["params"], values, np.array([i["coef"] for i in ins]), np.array([i["grp"] for i in ins]))
                for v in g.wanted:
                    got = now.get(v, np.full(len(ids), base[v]))
                    rows += [(g.graph_id, s, v, float(got[place[s]])) for s in ids]
            yield pd.DataFrame(rows, columns=["graph_id", "sample_id", "vid", "value"])

    return packed.mapInPandas(run, "graph_id string, sample_id long, vid long, value double")


def work_units(graph: Graph, out: DataFrame, samples: DataFrame) -> DataFrame:
    """Machine-independent cost of each engine: (engine, steps, operands) evaluated over all samples."""
    n = samples.select(*KEYS).distinct().groupBy("graph_id").agg(F.count("*").alias("n"))
    size = graph.operands.groupBy("graph_id").agg(F.countDistinct("op_id").alias("s"), F.count("*").alias("o")).join(n, "graph_id").agg(F.sum(F.col("s") * F.col("n")).alias("steps"), F.sum(F.col("o") * F.col("n")).alias("operands")).select(F.lit("rerun").alias("engine"), "steps", "operands")
    up = within_trace(graph, out)
    down = forward_trace(graph, samples.select("graph_id", "vid")).join(up, ["graph_id", "vid"], "left_semi")
    hit = samples.select(*KEYS, F.col("vid").alias("root")).distinct().join(down, ["graph_id", "root"]).select(*KEYS, F.col("vid").alias("out_vid")).distinct()
    fan = graph.operands.groupBy("graph_id", "out_vid").agg(F.count("*").alias("fan"))
    fast = hit.join(fan, ["graph_id", "out_vid"]).agg(F.count("*").alias("steps"), F.coalesce(F.sum("fan"), F.lit(0)).alias("operands")).select(F.lit("fast").alias("engine"), "steps", "operands")
    moved = hit.withColumnRenamed("out_vid", "src").unionByName(samples.select(*KEYS, F.col("vid").alias("src"))).distinct()
    linear = graph.wide().join(hit.select("graph_id", "out_vid").distinct(), ["graph_id", "out_vid"], "left_semi").join(moved, ["graph_id", "src"])
    delta = linear.groupBy(*KEYS, "out_vid").agg(F.count("*").alias("changed"), F.first("op").alias("op")).join(fan, ["out_vid"] + ["graph_id"]).agg(F.count("*").alias("steps"), F.coalesce(F.sum(F.when(F.col("op").isin("Sum", "Scale", "Affine"), F.col("changed")).otherwise(F.col("fan"))), F.lit(0)).alias("operands")).select(F.lit("delta").alias("engine"), "steps", "operands")
    return size.unionByName(fast).unionByName(delta)


def choose_engine(graph: Graph, out: DataFrame, samples: DataFrame, small: int = 200_000) -> tuple[str, bool]:
    """The cheapest engine by estimated work, and whether slimming is advised (the affected share is 0.8 or more).

    Reads a few counts: graphs, largest graph, and the work table.
    """
    work = {r["engine"]: r["operands"] for r in work_units(graph, out, samples).collect()}
    graphs = graph.operands.groupBy("graph_id").count().agg(F.count("*").alias("n"), F.max("count").alias("largest")).first()
    dense = work["fast"] >= 0.8 * work["rerun"]
    if graphs["n"] > 8 and graphs["largest"] < small:
        return "local", dense
    return min(("delta", "fast", "rerun"), key=lambda e: (work[e], e)), dense
