"""Smaller graphs that stay close: pruning of unimportant edges, growth of input subsets, and the exhaustive optimum."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.approx.neighborhood import is_close
from derivex.graph.model import Graph
from derivex.graph.trace import cleaned, exclude_edges, subgraph_of_inputs, traced
from derivex.infer.gradient import importance
from derivex.io import cut


@dataclass
class Slimmed:
    graph: Graph
    rounds: list[tuple[int, int, float, float, bool]] = field(default_factory=list)  # round, edges left, losses, accepted

    def log(self, spark) -> DataFrame:
        return spark.createDataFrame([(r, e, float(a), float(b), ok) for r, e, a, b, ok in self.rounds], "round int, edges long, loss_output double, loss_gradient double, accepted boolean")


def kept(graph: Graph) -> Graph:
    return Graph(cut(graph.steps), cut(graph.operands), cut(graph.vertices), graph.max_level)


def slim_edges(graph: Graph, out: DataFrame, eps: float, lam: float, radius: float = 0.0, k: int = 1, alpha: float = 1.0, beta: float = 1.0, n: int = 16, target_fraction: float | None = None, shrink: bool = False, max_rounds: int = 1000) -> Slimmed:
    """Remove the ``k`` least important edges per round while the graph stays (eps, lam, radius)-close; stop at the first violation.

    alpha = 0 prunes by derivative alone (no contributions are computed), beta = 0 by contribution alone.  Ties go by edge id.
    ``target_fraction`` stops once that share of the edges is gone; ``shrink`` halves k at a violation instead of stopping.
    The driver reads one row of losses per round and k edge ids never leave the cluster.
    """
    full = kept(traced(graph, out))
    total = left = full.operands.count()
    best = Slimmed(full)
    r = 0
    while left and r < max_rounds:
        if target_fraction is not None and left <= (1 - target_fraction) * total:
            break
        r += 1
        take = min(k, left)
        if target_fraction is not None:
            take = max(1, min(take, int(left - (1 - target_fraction) * total)))
        victims = importance(best.graph, out, alpha, beta).orderBy("imp", "eid").limit(take).select("graph_id", "eid")
        candidate = kept(cleaned(best.graph, exclude_edges(best.graph, cut(victims)).select(*full.operands.columns), out))
        after = candidate.operands.count()
        a, b, ok = is_close(full, candidate, out, eps, lam, radius, n)
        best.rounds.append((r, after, a, b, ok))
        if ok:
            best.graph, left = candidate, after
        elif shrink and k > 1:
            k //= 2
        else:
            break
    return best


def adjacent_known(scope: DataFrame, known: DataFrame, nodes: DataFrame, via_unknown: bool = False) -> DataFrame:
    """Known nodes that share a factor with any of ``nodes`` (node) and are not among them; optionally through one unknown node.

    ``scope``: factor, node.  ``known``: node.
    """
    near = nodes.join(scope, "node").select("factor").distinct().join(scope, "factor").select("node").distinct()
    if via_unknown:
        hop = near.join(known, "node", "left_anti")
        near = near.unionByName(hop.join(scope, "node").select("factor").distinct().join(scope, "factor").select("node")).distinct()
    return near.join(known, "node", "left_semi").join(nodes, "node", "left_anti")


def search_inputs(graph: Graph, out: DataFrame, scope: DataFrame, unknown: int, eps: float, lam: float, radius: float = 0.0, queue_cap: int = 256, beam: int = 1, max_rounds: int = 50, n: int = 16) -> tuple[Slimmed, list[tuple[int, ...]]]:
    """Grow the set of kept inputs best-first along the network's adjacency until the subgraph is close.

    The driver holds the queue (at most ``queue_cap`` entries, node sets and losses); the graph's work is in the cluster.
    Starts from the unknown node with infinite loss; the best is updated only on strict improvement.
    """
    spark = graph.steps.sparkSession
    full = kept(traced(graph, out))
    known = full.inputs().select(F.col("vid").alias("node"))
    queue: list[tuple[float, tuple[int, ...]]] = [(float("inf"), ())]
    seen: set[tuple[int, ...]] = {()}
    best, best_loss, order = Slimmed(full), float("inf"), []
    for r in range(1, max_rounds + 1):
        if not queue:
            break
        popped, queue = queue[:beam], queue[beam:]
        for _, nodes in popped:
            here = spark.createDataFrame([(unknown,), *((x,) for x in nodes)], "node long")
            for row in adjacent_known(scope, known, here).orderBy("node").collect():
                child = tuple(sorted((*nodes, row["node"])))
                if child in seen:
                    continue
                seen.add(child)
                g = out.select("graph_id").first()[0]
                candidate = kept(subgraph_of_inputs(full, out, spark.createDataFrame([(g, x) for x in child], "graph_id string, vid long")))
                a, b, ok = is_close(full, candidate, out, eps, lam, radius, n)
                order.append(child)
                queue.append((a + b, child))
                if a + b < best_loss:
                    best_loss, best.graph = a + b, candidate
                    best.rounds.append((r, candidate.operands.count(), a, b, ok))
                if ok:
                    best.graph = candidate
                    return best, order
        queue = sorted(queue)[:queue_cap]
    return best, order


def optimal_subset(graph: Graph, out: DataFrame, eps: float, lam: float) -> list[tuple[tuple[int, ...], float, float, bool]]:
    """All input subsets of a tiny graph (12 inputs at most) with their losses: the ground truth for tests."""
    from itertools import combinations

    spark = graph.steps.sparkSession
    full = kept(traced(graph, out))
    inputs = sorted(r["vid"] for r in full.inputs().select("vid").collect())
    if len(inputs) > 12:
        raise ValueError("exhaustive search is for 12 inputs at most")
    g = out.first()["graph_id"]
    found = []
    for size in range(len(inputs) + 1):
        for some in combinations(inputs, size):
            rows = spark.createDataFrame([(g, x) for x in some], "graph_id string, vid long")
            a, b, ok = is_close(full, subgraph_of_inputs(full, out, rows), out, eps, lam)
            found.append((some, a, b, ok))
    return found
