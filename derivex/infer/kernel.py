"""Task-local form of the graph methods for many small graphs: one graph per row, evaluated with numpy over all samples.

The set-oriented forms keep a giant graph in tables and pay a job per level; here each task holds whole small graphs, so one
job explains or slims any number of them in parallel.  Semantics (exclusion rules, ties, vanished outputs) are the same and
tests hold the two against each other.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.graph.model import Graph


class LocalGraph:
    """Steps in level order: (op, params, missing, out, [(eid, src, coef, grp)]); base values of all vertices."""

    def __init__(self, steps: list, base: dict[int, float], inputs: list[int]) -> None:
        self.steps, self.base, self.inputs = steps, base, inputs

    def edges(self) -> list[int]:
        return [e[0] for s in self.steps for e in s[4]]

    def traced(self, out: int) -> "LocalGraph":
        need, kept = {out}, []
        for s in reversed(self.steps):
            if s[3] in need:
                kept.append(s)
                need.update(e[1] for e in s[4])
        return LocalGraph(kept[::-1], self.base, [v for v in self.inputs if v in need])

    def without(self, eids: set[int], out: int) -> "LocalGraph":
        """Edges removed, vanished steps and what becomes unreachable dropped."""
        made = {s[3] for s in self.steps}
        alive: set[int] = set()
        kept = []
        for op, params, missing, o, ins in self.steps:
            left = [e for e in ins if e[0] not in eids and (e[1] not in made or e[1] in alive)]
            if left and (missing == "neutral" or len(left) == len(ins)):
                kept.append((op, params, missing, o, left))
                alive.add(o)
        return LocalGraph(kept, self.base, self.inputs).traced(out)

    def run(self, changed: dict[int, np.ndarray], n: int, cut: np.ndarray | None = None) -> dict[int, np.ndarray]:
        """Values of all step outputs for n samples; NaN where a step vanished.  ``cut``: per sample the edge it leaves out."""
        now = dict(changed)
        made = {s[3] for s in self.steps}
        for op, params, missing, o, ins in self.steps:
            v = np.array([now[e[1]] if e[1] in now else np.full(n, np.nan if e[1] in made else self.base[e[1]]) for e in ins], float)
            if cut is not None:
                for i, e in enumerate(ins):
                    v[i, cut == e[0]] = np.nan
            now[o] = step_value(op, params, missing, v, np.array([e[2] for e in ins]), np.array([e[3] for e in ins]))
        return now

    def value(self, out: int, changed: dict[int, np.ndarray], n: int, cut: np.ndarray | None = None) -> np.ndarray:
        got = self.run(changed, n, cut)
        full = got[out] if out in got else np.full(n, self.base[out] if not self.steps and out in self.inputs else 0.0)
        return np.nan_to_num(full, nan=0.0)

    def gradients(self, out: int, changed: dict[int, np.ndarray], n: int) -> tuple[dict[int, np.ndarray], dict[int, np.ndarray]]:
        """Edge and vertex derivatives of the output at n samples."""
        now = self.run(changed, n)
        get = lambda v: now[v] if v in now else np.full(n, self.base[v])
        der, edge = {out: np.ones(n)}, {}
        for op, params, _, o, ins in reversed(self.steps):
            d = der.get(o)
            if d is None:
                continue
            v = np.array([get(e[1]) for e in ins], float)
            part = step_partials(op, params, v, get(o), np.array([e[2] for e in ins]), np.array([e[3] for e in ins]))
            for e, p in zip(ins, part):
                edge[e[0]] = d * p
                der[e[1]] = der.get(e[1], 0.0) + d * p
        return edge, der

    def contributions(self, out: int) -> dict[int, float]:
        eids = np.array(self.edges())
        if not len(eids):
            return {}
        base, found = self.value(out, {}, 1)[0], {}
        for k in range(0, len(eids), 512):  # values of all steps are held for so many edges at once
            part = eids[k : k + 512]
            found |= dict(zip(part.tolist(), (base - self.value(out, {}, len(part), part)).tolist()))
        return found


def step_value(op: str, params: list, missing: str, v: np.ndarray, coef: np.ndarray, grp: np.ndarray) -> np.ndarray:
    gone = np.isnan(v)
    lost = gone.all(0) if missing == "neutral" else gone.any(0)
    zero = np.where(gone, 0.0, v)
    if op == "Sum":
        out = zero.sum(0)
    elif op == "Affine":
        out = (coef[:, None] * zero).sum(0) + (params[0] if len(params) else 0.0)
    elif op == "Mul":
        out = np.where(gone, 1.0, v).prod(0)
    elif op == "SumProd":
        parts = [coef[grp == g][0] * v[grp == g].prod(0) for g in np.unique(grp)]
        out, lost = np.nansum(parts, axis=0), np.isnan(parts).all(0) if missing == "neutral" else np.isnan(parts).any(0)
    elif op == "Softmax":
        out = np.exp(v[0]) / np.where(gone, 0.0, np.exp(zero)).sum(0)
    elif op == "SqDist":
        out = np.where(gone, 0.0, (v - coef[:, None]) ** 2).sum(0)
    elif op == "Mean":
        out = zero.sum(0) / np.maximum((~gone).sum(0), 1)
    elif op in ("Min", "NearestCentroid"):
        high = np.where(gone, np.inf, v)
        out = high.min(0) if op == "Min" else high.argmin(0).astype(float)
    elif op == "Max":
        out = np.where(gone, -np.inf, v).max(0)
    else:
        x = v[0]
        out = {"Inv": lambda: 1 / x, "Exp": lambda: params[0] ** x, "Scale": lambda: params[0] * x, "ReLU": lambda: np.maximum(x, 0), "Sigmoid": lambda: 1 / (1 + np.exp(-x))}[op]()
    return np.where(lost, np.nan, out)


def step_partials(op: str, params: list, v: np.ndarray, out: np.ndarray, coef: np.ndarray, grp: np.ndarray) -> np.ndarray:
    def others(rows: np.ndarray) -> np.ndarray:
        before = np.vstack([np.ones((1, rows.shape[1])), np.cumprod(rows, 0)[:-1]])
        after = np.vstack([np.cumprod(rows[::-1], 0)[::-1][1:], np.ones((1, rows.shape[1]))])
        return before * after

    one = np.ones_like(v)
    if op == "Sum":
        return one
    if op == "Mul":
        return others(v)
    if op == "SumProd":
        part = np.empty_like(v)
        for g in np.unique(grp):
            part[grp == g] = coef[grp == g][0] * others(v[grp == g])
        return part
    if op == "Affine":
        return coef[:, None] * one
    if op == "Softmax":
        soft = np.exp(v) / np.exp(v).sum(0)
        return out * ((np.arange(len(v)) == 0)[:, None] - soft)
    if op == "SqDist":
        return 2 * (v - coef[:, None])
    if op == "Mean":
        return one / len(v)
    if op in ("Min", "Max"):
        return (v == out).astype(float)
    if op == "NearestCentroid":
        return 0 * one
    x = v[0]
    return {"Inv": lambda: -1 / x**2, "Exp": lambda: params[0] ** x * np.log(params[0]), "Scale": lambda: params[0] + 0 * x, "ReLU": lambda: (x > 0).astype(float), "Sigmoid": lambda: out * (1 - out)}[op]()[None, :]


def losses(full: LocalGraph, small: LocalGraph, out: int, points: dict[int, np.ndarray], n: int) -> tuple[float, float]:
    a, b = full.value(out, points, n), small.value(out, {v: x for v, x in points.items() if v in small.inputs}, n)
    _, da = full.gradients(out, points, n)
    _, db = small.gradients(out, points, n) if small.steps else ({}, {})
    gap = sum(((da.get(v, np.zeros(n)) - (db.get(v, np.zeros(n)) if v in small.inputs else 0.0)) ** 2 for v in full.inputs), np.zeros(n))
    return float(np.abs(a - b).mean()), float(np.sqrt(gap).mean())


def ball(graph: LocalGraph, radius: float, n: int, seed: int) -> tuple[dict[int, np.ndarray], int]:
    if not radius or not graph.inputs:
        return {v: np.array([graph.base[v]]) for v in graph.inputs}, 1
    rnd = np.random.default_rng(seed)
    z = rnd.standard_normal((len(graph.inputs), n))
    z *= radius * rnd.random(n) ** (1 / len(graph.inputs)) / np.linalg.norm(z, axis=0)
    return {v: graph.base[v] + z[i] for i, v in enumerate(graph.inputs)}, n


def slim(graph: LocalGraph, out: int, eps: float, lam: float, radius: float = 0.0, k: int = 1, alpha: float = 1.0, beta: float = 1.0, n: int = 16, target: float | None = None, seed: int = 1) -> tuple[LocalGraph, list[tuple[int, int, float, float, bool]]]:
    """Pruning by importance, as the set-oriented ``slim_edges``: stops at the first violating round."""
    full = graph.traced(out)
    points, n = ball(full, radius, n, seed)
    now, rounds, total = full, [], len(full.edges())
    while left := len(now.edges()):
        if target is not None and left <= (1 - target) * total:
            break
        take = min(k, left) if target is None else max(1, min(k, int(left - (1 - target) * total)))
        edge, _ = now.gradients(out, {}, 1)
        con = now.contributions(out) if alpha else {}
        order = sorted(edge, key=lambda e: (alpha * abs(con.get(e, 0.0)) + beta * abs(float(edge[e][0])), e))
        smaller = now.without(set(order[:take]), out)
        a, b = losses(full, smaller, out, points, n)
        ok = a <= eps + 1e-12 and b <= lam + 1e-12
        rounds.append((len(rounds) + 1, len(smaller.edges()), a, b, ok))
        if not ok:
            break
        now = smaller
    return now, rounds


def of_inputs(graph: LocalGraph, kept: set[int], out: int) -> LocalGraph:
    """The graph with the edges of all other inputs excluded."""
    others = set(graph.inputs) - kept
    small = graph.without({e[0] for s in graph.steps for e in s[4] if e[1] in others}, out)
    return LocalGraph(small.steps, small.base, [v for v in small.inputs if v in kept])


def optimal(graph: LocalGraph, out: int) -> list[tuple[tuple[int, ...], float, float]]:
    """Losses of all input subsets at the instance itself; for 12 inputs at most."""
    from itertools import combinations

    full = graph.traced(out)
    if len(full.inputs) > 12:
        raise ValueError("exhaustive search is for 12 inputs at most")
    points, n = ball(full, 0.0, 1, 1)
    return [(some, *losses(full, of_inputs(full, set(some), out), out, points, n)) for size in range(len(full.inputs) + 1) for some in combinations(sorted(full.inputs), size)]


def grow(graph: LocalGraph, out: int, neighbours: dict[int, set[int]], start: int, eps: float, lam: float, radius: float = 0.0, queue_cap: int = 256, beam: int = 1, max_rounds: int = 50, n: int = 16, seed: int = 1) -> tuple[LocalGraph, list[tuple[int, tuple[int, ...], float, float, bool]]]:
    """Best-first growth of the kept inputs along the network's adjacency (vertex to input vertices that share a factor), as ``search_inputs``."""
    full = graph.traced(out)
    points, n = ball(full, radius, n, seed)
    queue, seen, best, best_loss = [(float("inf"), ())], {()}, full, float("inf")
    tried: list[tuple[int, tuple[int, ...], float, float, bool]] = []
    for _ in range(max_rounds):
        if not queue:
            break
        popped, queue = queue[:beam], queue[beam:]
        for _, nodes in popped:
            near = set().union(*(neighbours.get(v, set()) for v in (start, *nodes))) - set(nodes)
            for v in sorted(near & set(full.inputs)):
                child = tuple(sorted((*nodes, v)))
                if child in seen:
                    continue
                seen.add(child)
                small = of_inputs(full, set(child), out)
                a, b = losses(full, small, out, points, n)
                ok = a <= eps + 1e-12 and b <= lam + 1e-12
                tried.append((len(tried) + 1, child, a, b, ok))
                queue.append((a + b, child))
                if a + b < best_loss:
                    best, best_loss = small, a + b
                if ok:
                    return small, tried
        queue = sorted(queue)[:queue_cap]
    return best, tried


# --- one row per graph -----------------------------------------------------------------------------------------------------


def packed(graph: Graph, out: DataFrame) -> DataFrame:
    """One row per explained output: graph_id, out_vid and the whole graph.  Graphs must fit a task."""
    step = graph.wide().groupBy("graph_id", "op_id", "out_vid", "op", "params", "missing", "level").agg(F.array_sort(F.collect_list(F.struct("pos", "eid", "src", "coef", "grp"))).alias("ins"))
    program = step.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("level", "op_id", "out_vid", "op", "params", "missing", "ins"))).alias("program"))
    values = graph.vertices.groupBy("graph_id").agg(F.map_from_entries(F.collect_list(F.struct("vid", "value"))).alias("base"), F.array_sort(F.collect_list(F.when(F.col("sub") == "Input", F.col("vid")))).alias("inputs"))
    return out.select("graph_id", F.col("vid").alias("out_vid")).join(values, "graph_id").join(program, "graph_id", "left")


def unpack(row) -> LocalGraph:
    steps = [(s["op"], list(s["params"]), s["missing"], s["out_vid"], [(e["eid"], e["src"], e["coef"], e["grp"]) for e in s["ins"]]) for s in (row.program if row.program is not None else [])]
    base = {k: (np.nan if v is None else v) for k, v in dict(row.base).items()}
    return LocalGraph(steps, base, list(row.inputs))


def per_graph(graph: Graph, out: DataFrame, work: Callable[[LocalGraph, str, int], list[tuple]], schema: str) -> DataFrame:
    """Run ``work`` on every explained graph, in parallel; it returns rows of ``schema``."""
    names = [x.strip().split()[0] for x in schema.split(",")]

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = [r for row in part.itertuples(index=False) for r in work(unpack(row), row.graph_id, row.out_vid)]
            yield pd.DataFrame(rows, columns=names)

    return packed(graph, out).mapInPandas(run, schema)


def slim_graphs(graph: Graph, out: DataFrame, eps: float, lam: float, **options) -> DataFrame:
    """(graph_id, eid): the edges that slimming keeps, for every graph of ``out``."""
    return per_graph(graph, out, lambda g, name, o: [(name, e) for e in slim(g, o, eps, lam, **options)[0].edges()], "graph_id string, eid long")


def slim_logs(graph: Graph, out: DataFrame, eps: float, lam: float, **options) -> DataFrame:
    return per_graph(graph, out, lambda g, name, o: [(name, *r) for r in slim(g, o, eps, lam, **options)[1]], "graph_id string, round long, edges long, loss_output double, loss_gradient double, accepted boolean")


def ice_graphs(graph: Graph, out: DataFrame, mode: str = "flip", step: float = 1.0, keep: float | None = None, eps: float = np.inf, lam: float = np.inf, **options) -> DataFrame:
    """(graph_id, out_vid, vid, score): influences of every graph's inputs; with ``keep``, on graphs slimmed first, to that share of edges
    or as far as they stay (eps, lam)-close."""

    def work(g: LocalGraph, name: str, o: int) -> list[tuple]:
        own = g.traced(o)
        if keep is not None:
            own = slim(own, o, eps, lam, target=1 - keep, **options)[0]
            base = own.value(o, {}, 1)[0]
        else:
            base = own.base[o]
        n = len(own.inputs)
        changed = {}
        for i, v in enumerate(own.inputs):
            x = np.full(n, own.base[v])
            x[i] = 1 - own.base[v] if mode == "flip" else own.base[v] + step
            changed[v] = x
        return [(name, o, v, float(f - base)) for v, f in zip(own.inputs, own.value(o, changed, n))] if n else []

    return per_graph(graph, out, work, "graph_id string, out_vid long, vid long, score double")


# --- measures in the task --------------------------------------------------------------------------------------------------


def input_sets(graph: LocalGraph) -> dict[int, int]:
    """Bit sets of the inputs that each step's output derives from; bit k is the k-th input."""
    sets = {v: 1 << k for k, v in enumerate(graph.inputs)}
    for *_, out, ins in graph.steps:
        own = 0
        for e in ins:
            own |= sets.get(e[1], 0)
        sets[out] = own
    return sets


def flipped(graph: LocalGraph) -> tuple[dict[int, np.ndarray], int]:
    """One sample per input, in which that input p is 1 - p."""
    n = len(graph.inputs)
    changed = {v: np.full(n, graph.base[v]) for v in graph.inputs}
    for k, v in enumerate(graph.inputs):
        changed[v][k] = 1 - graph.base[v]
    return changed, n


def ice_one_by_one(graph: LocalGraph, out: int) -> dict[int, float]:
    """Influences by what-ifs that evaluate, for each input, only the steps that derive from it."""
    sets, found = input_sets(graph), {}
    for k, v in enumerate(graph.inputs):
        part = LocalGraph([s for s in graph.steps if sets[s[3]] >> k & 1], graph.base, [v])
        made = {s[3] for s in part.steps}
        now = {v: np.array([1 - graph.base[v]])}
        for op, params, missing, o, ins in part.steps:
            values = np.array([now[e[1]] if e[1] in made or e[1] == v else [graph.base[e[1]]] for e in ins], float)
            now[o] = step_value(op, params, missing, values, np.array([e[2] for e in ins]), np.array([e[3] for e in ins]))
        found[v] = float(now[out][0] - graph.base[out]) if out in now else 0.0
    return found


def refilled(graph: LocalGraph, out: int) -> LocalGraph:
    """The graph with its own values: a smaller graph's steps differ from the full one's."""
    now = graph.run({}, 1)
    return LocalGraph(graph.steps, graph.base | {v: float(np.nan_to_num(x[0])) for v, x in now.items()}, graph.inputs)


def grow_ranked(graph: LocalGraph, out: int, eps: float, lam: float) -> tuple[LocalGraph, list[tuple[int, float, float, bool]]]:
    """Input subsets in order of their derivatives, doubled until the subgraph is close, then halved back to the smallest close size."""
    full = graph.traced(out)
    points, n = ball(full, 0.0, 1, 1)
    _, der = full.gradients(out, {}, 1)
    order = sorted(full.inputs, key=lambda v: (-abs(float(np.ravel(der.get(v, 0.0))[0])), v))
    tried: dict[int, tuple[LocalGraph, float, float, bool]] = {}

    def test(size: int) -> bool:
        small = of_inputs(full, set(order[:size]), out)
        a, b = losses(full, small, out, points, n)
        tried[size] = (small, a, b, a <= eps + 1e-12 and b <= lam + 1e-12)
        return tried[size][3]

    low, size = 0, 1
    while size < len(order) and not test(size):
        low, size = size, size * 2
    high = min(size, len(order))
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (low, mid) if test(mid) else (mid, high)
    if high not in tried:
        test(high)
    return tried[high][0], [(s, *x[1:]) for s, x in sorted(tried.items())]
