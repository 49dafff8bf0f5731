"""Factor graphs over binary nodes: exact marginals, belief propagation and its derivation graph."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.graph.model import Graph, GraphBuilder
from derivex.io import cut


@dataclass(frozen=True)
class FactorGraph:
    """``node``: node, p (evidence for state 1; 0.5 without).  ``scope``: factor, node, pos.  ``potential``: factor, mask, phi,
    where bit ``pos`` of the mask is the state of the node there."""

    node: DataFrame
    scope: DataFrame
    potential: DataFrame

    @classmethod
    def from_rows(cls, spark: SparkSession, node: list, scope: list, potential: list) -> "FactorGraph":
        return cls(spark.createDataFrame(node, "node long, p double"), spark.createDataFrame(scope, "factor long, node long, pos int"), spark.createDataFrame(potential, "factor long, mask int, phi double"))


def bit(mask: str, pos: str):
    return F.expr(f"shiftright({mask}, cast({pos} as int)) & 1")


def exact_marginals(fg: FactorGraph) -> DataFrame:
    """(node, p1) by summing over all assignments; for 16 nodes at most."""
    spark = fg.node.sparkSession
    nodes = fg.node.withColumn("i", (F.row_number().over(W.orderBy("node")) - 1).cast("int"))
    n = fg.node.count()
    if n > 16:
        raise ValueError("enumeration is for 16 nodes at most")
    worlds = spark.range(1 << n).withColumnRenamed("id", "world")
    placed = fg.scope.join(nodes.select("node", "i"), "node").groupBy("factor").agg(F.collect_list(F.struct("pos", "i")).alias("at"))
    masks = worlds.join(placed, how="cross").withColumn("mask", F.aggregate("at", F.lit(0).cast("long"), lambda m, x: m + F.call_function("shiftleft", F.call_function("shiftright", F.col("world"), x["i"]).bitwiseAND(1), x["pos"])).cast("int"))
    factors = masks.join(fg.potential, ["factor", "mask"]).groupBy("world").agg(F.product("phi").alias("phi"))
    states = worlds.join(nodes, how="cross").withColumn("s", bit("world", "i"))
    prior = states.groupBy("world").agg(F.product(F.when(F.col("s") == 1, F.col("p")).otherwise(1 - F.col("p"))).alias("prior"))
    weight = factors.join(prior, "world").withColumn("w", F.col("phi") * F.col("prior")).select("world", "w")
    return states.join(weight, "world").groupBy("node").agg((F.sum(F.col("w") * F.col("s")) / F.sum("w")).alias("p1"))


def propagate(fg: FactorGraph, rounds: int = 10, damping: float = 0.0) -> DataFrame:
    """(node, p1): beliefs after ``rounds`` of flooding.  Exact on trees once rounds reach the diameter.

    A message is its normalised share of state 1.  A node's message to a factor leaves that factor's own out by prefix and
    suffix products; a factor's message sums its potential rows times the other members' messages.
    """
    scope = cut(fg.scope)
    potential = cut(fg.potential)
    to_node = scope.select("factor", "node", F.lit(0.5).alias("m"))
    w = W.partitionBy("node").orderBy("factor")
    others = lambda c: F.coalesce(F.product(c).over(w.rowsBetween(W.unboundedPreceding, -1)), F.lit(1.0)) * F.coalesce(F.product(c).over(w.rowsBetween(1, W.unboundedFollowing)), F.lit(1.0))
    for _ in range(rounds):
        q = to_node.join(fg.node, "node").select("factor", "node", (F.col("p") * others(F.col("m"))).alias("q1"), ((1 - F.col("p")) * others(1 - F.col("m"))).alias("q0"))
        q = q.join(scope, ["factor", "node"]).select("factor", "pos", (F.col("q1") / (F.col("q1") + F.col("q0"))).alias("q"))
        rows = scope.join(potential, "factor").join(q.select("factor", F.col("pos").alias("pos2"), "q"), "factor", "left")
        term = F.when(F.col("pos") == F.col("pos2"), 1.0).when(bit("mask", "pos2") == 1, F.col("q")).otherwise(1 - F.col("q"))
        each = rows.groupBy("factor", "node", "pos", "mask").agg((F.first("phi") * F.product(term)).alias("v"))
        new = each.groupBy("factor", "node").agg(F.sum(F.when(bit("mask", "pos") == 1, F.col("v")).otherwise(0.0)).alias("a"), F.sum("v").alias("b")).select("factor", "node", (F.col("a") / F.col("b")).alias("new"))
        if damping:
            new = new.join(to_node, ["factor", "node"]).withColumn("new", damping * F.col("m") + (1 - damping) * F.col("new"))
        to_node = cut(new.select("factor", "node", F.col("new").alias("m")))
    belief = fg.node.join(to_node, "node", "left").groupBy("node").agg(F.first("p").alias("p"), F.product(F.coalesce("m", F.lit(0.5)) * 2).alias("a"), F.product((1 - F.coalesce("m", F.lit(0.5))) * 2).alias("b"))
    return belief.select("node", (F.col("p") * F.col("a") / (F.col("p") * F.col("a") + (1 - F.col("p")) * F.col("b"))).alias("p1"))


def bp_log(spark: SparkSession, fg: FactorGraph, rounds: int, graph_id: str = "bp", known: set[int] | None = None, provenance: str = "coarse") -> tuple[Graph, dict[int, int], dict[int, int]]:
    """The derivation graph of unrolled propagation, the input vertex of each node with evidence and the output vertex of each belief.

    coarse: a message is one sum of products; fine: a Mul per product and a Sum.  For one network of task size: its rows are
    read on the driver; networks of many cases are logged case by case.
    """
    from derivex.infer.evaluate import filled

    node = {r["node"]: r["p"] for r in fg.node.collect()}
    scope: dict[int, list[int]] = {}
    for r in fg.scope.orderBy("factor", "pos").collect():
        scope.setdefault(r["factor"], []).append(r["node"])
    phi: dict[int, dict[int, float]] = {}
    for r in fg.potential.collect():
        phi.setdefault(r["factor"], {})[r["mask"]] = r["phi"]
    known = set(node) if known is None else known
    factors_of: dict[int, list[int]] = {}
    for f, members in scope.items():
        for v in members:
            factors_of.setdefault(v, []).append(f)
    b = GraphBuilder(graph_id)
    ids = iter(range(1, 1 << 40))

    def step(op: str, ins: list[int], params: list[float] | None = None, coefs: list[float] | None = None, grps: list[int] | None = None, kind: str = "Derived", name: str | None = None, missing: str | None = None) -> int:
        out, o = next(ids), next(ids)
        b.variable(out, None, kind, name).operator(o, op, params, missing)
        for k, src in enumerate(ins):
            b.edge(src, o, coefs[k] if coefs else 1.0, grps[k] if grps else None)
        b.edge(o, out)
        return out

    prior: dict[int, tuple[int, int]] = {}
    inputs: dict[int, int] = {}
    for v in sorted(node):
        one = next(ids)
        b.variable(one, node[v], "Input" if v in known else "Parameter", f"p{v}")
        if v in known:
            inputs[v] = one
        prior[v] = (step("Affine", [one], [1.0], [-1.0]), one)

    def normal(pair: list[int]) -> list[int]:
        inv = step("Inv", [step("Sum", pair)])
        return [step("Mul", [x, inv], missing="neutral") for x in pair]

    message: dict[tuple[int, int], list[int] | None] = {(f, v): None for f in scope for v in scope[f]}
    for _ in range(rounds):
        q: dict[tuple[int, int], list[int]] = {}
        for f, members in scope.items():
            for v in members:
                ins = [message[g, v] for g in factors_of[v] if g != f and message[g, v] is not None]
                q[f, v] = [step("Mul", [prior[v][s], *(m[s] for m in ins)], missing="neutral") if ins else prior[v][s] for s in (0, 1)]
        new: dict[tuple[int, int], list[int]] = {}
        for f, members in scope.items():
            for at, v in enumerate(members):
                pair = []
                for s in (0, 1):
                    srcs, coefs, grps, g = [], [], [], 0
                    for mask in sorted(phi[f]):
                        if mask >> at & 1 == s:
                            for k, u in enumerate(members):
                                if k != at:
                                    srcs.append(q[f, u][mask >> k & 1])
                                    coefs.append(phi[f][mask])
                                    grps.append(g)
                            g += 1
                    if not srcs:  # a factor of one node: its potential itself
                        const = next(ids)
                        b.variable(const, phi[f][s], "Parameter", f"phi{f}_{s}")
                        pair.append(const)
                    elif provenance == "coarse":
                        pair.append(step("SumProd", srcs, None, coefs, grps))
                    else:
                        products = []
                        for grp in range(g):
                            own = [k for k in range(len(srcs)) if grps[k] == grp]
                            par = next(ids)
                            b.variable(par, coefs[own[0]], "Parameter", f"phi{f}_{grp}")
                            products.append(step("Mul", [*(srcs[k] for k in own), par]))
                        pair.append(step("Sum", products))
                new[f, v] = normal(pair)
        message = dict(new)
    outputs: dict[int, int] = {}
    for v in sorted(node):
        if v in known or v not in factors_of:
            continue
        ins = [message[f, v] for f in factors_of[v]]
        pair = [step("Mul", [prior[v][s], *(m[s] for m in ins)], missing="neutral") for s in (0, 1)]
        inv = step("Inv", [step("Sum", pair)])
        outputs[v] = step("Mul", [pair[1], inv], kind="Output", name=f"belief{v}", missing="neutral")
    return filled(b.build(spark)), inputs, outputs
