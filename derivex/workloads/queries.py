"""Queries of the graph methods: construction, traces, what-ifs, gradients, slimming, explanations, models, deletion, measures, workloads.

Toy queries run on the literal two-output graph.  Their SQL texts evaluate the same literal rows level by level, under changed
inputs, excluded edges and shifted operands, so that what-ifs, derivatives and contributions are computed by definition.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.approx import neighborhood as near
from derivex.approx import search
from derivex.explain import methods as x
from derivex.graph import check, trace
from derivex.graph.model import Graph, GraphBuilder, union
from derivex.graph.ops import catalog
from derivex.infer import gradient, kernel
from derivex.infer.evaluate import KEYS, evaluate, filled, outputs, overlay, within_trace
from derivex.infer.whatif import whatif, whatif_fast, work_units
from derivex.io import cut, load_graph, save_graph, shared_dir, table
from derivex.models.factor_graph import FactorGraph, bp_log, exact_marginals, propagate
from derivex.models.kmeans import KMeansLog, delete_points
from derivex.models.mlp import Mlp, dense_operands
from derivex.registry import query
from derivex.schema import OPERAND, STEP, VERTEX
from derivex.workloads import credit, ledger, qa_cases, text_topics, toys, vectors

# --- the literal graph as SQL ----------------------------------------------------------------------------------------------

_O = "o(eid, op_id, out_vid, src, pos, level) AS (VALUES (1,101,6,1,0,1),(2,101,6,4,1,1),(3,102,7,2,0,1),(4,102,7,5,1,1),(5,104,9,3,0,1),(6,103,8,6,0,2),(7,103,8,7,1,2),(8,106,11,9,0,2),(9,106,11,3,1,2),(10,105,10,8,0,3),(11,105,10,9,1,3))"
_V = "v(vid, sub, name, value, level) AS (VALUES (1,'Input','x1',2.0,0),(2,'Input','x2',3.0,0),(3,'Input','x3',1.0,0),(4,'Parameter','w1',0.5,0),(5,'Parameter','w2',-1.0,0),(6,'Derived','d1',1.0,1),(7,'Derived','d2',-3.0,1),(8,'Derived','d3',-2.0,2),(9,'Derived','d4',4.0,1),(10,'Output','f',2.0,3),(11,'Output','g',4.0,2))"
_S = "s(op_id, op, out_vid, level) AS (VALUES (101,'Mul',6,1),(102,'Mul',7,1),(103,'Sum',8,2),(104,'Scale',9,1),(105,'Sum',10,3),(106,'Mul',11,2))"
_UP = "up(vid) AS (SELECT 10 UNION SELECT src FROM o JOIN up ON out_vid = vid)"
_DOWN = "down(root, vid) AS (SELECT vid, vid FROM v WHERE sub = 'Input' UNION SELECT root, out_vid FROM o JOIN down ON src = vid)"


def _sim(scenarios: str) -> str:
    """CTEs that evaluate the literal graph under scenarios (sid, kind, id, x): y(sid, vid, y) and base(vid, y).

    Kinds: 'set' gives a root a value, 'add' shifts one operand as its step reads it, 'cut' excludes an edge, 'drop' excludes a
    vertex, 'none' changes nothing.  A product without one of its operands vanishes, a sum goes on without it.
    """
    levels = ["y0 AS (SELECT n.sid, v.vid, CASE WHEN EXISTS (SELECT 1 FROM scen c WHERE c.sid = n.sid AND kind = 'drop' AND id = vid) THEN NULL ELSE coalesce((SELECT max(c.x) FROM scen c WHERE c.sid = n.sid AND kind = 'set' AND id = vid), value) END::DOUBLE AS y FROM sids n, v WHERE level = 0)"]
    for k in (1, 2, 3):
        levels.append(f"""y{k} AS (SELECT * FROM y{k - 1} UNION ALL SELECT sid, out_vid, CASE WHEN bool_or(gone) THEN NULL WHEN any_value(op) = 'Mul' AND count(z) < count(*) THEN NULL WHEN any_value(op) = 'Mul' THEN product(z) WHEN any_value(op) = 'Scale' THEN 4 * sum(z) ELSE sum(z) END FROM (
SELECT n.sid, o.out_vid, s.op, EXISTS (SELECT 1 FROM scen c WHERE c.sid = n.sid AND kind = 'drop' AND id = o.out_vid) AS gone, CASE WHEN EXISTS (SELECT 1 FROM scen c WHERE c.sid = n.sid AND kind = 'cut' AND id = o.eid) THEN NULL ELSE p.y + coalesce((SELECT sum(c.x) FROM scen c WHERE c.sid = n.sid AND kind = 'add' AND id = o.eid), 0) END AS z
FROM sids n, o JOIN s USING (op_id) LEFT JOIN y{k - 1} p ON p.vid = o.src WHERE o.level = {k} AND p.sid = n.sid) GROUP BY sid, out_vid)""")
    return f"scen(sid, kind, id, x) AS ({scenarios}), sids AS (SELECT DISTINCT sid FROM scen), {', '.join(levels)}, y AS (SELECT * FROM y3), base AS (SELECT vid, value AS y FROM v)"


_LIT = f"{_O}, {_V}, {_S}"


def _simulated(scenarios: str, select: str) -> str:
    return f"WITH RECURSIVE {_LIT}, {_UP}, te AS (SELECT eid, src FROM o WHERE out_vid IN (SELECT vid FROM up)), {_sim(scenarios)} {select}"


def _values(rows: list[tuple], names: str, casts: str) -> str:
    body = ", ".join("(" + ", ".join("NULL" if c is None else "'" + c.replace("'", "''") + "'" if isinstance(c, str) else str(c) for c in r) + ")" for r in rows)
    return f"SELECT {casts} FROM (VALUES {body}) t({names})"


def _toy(spark: SparkSession) -> tuple[Graph, DataFrame]:
    return toys.two_output(spark), toys.out(spark)


def _samples(spark: SparkSession, rows: list[tuple[int, int, float]], g: str = "toy") -> DataFrame:
    return spark.createDataFrame([(g, s, v, float(y)) for s, v, y in rows], "graph_id string, sample_id long, vid long, value double")


_CASES = [(1, 1, 4.0), (2, 2, 0.5), (3, 3, 2.0), (4, 1, 0.0), (4, 3, -1.0), (5, 2, 3.0), (6, 4, 2.0)]


def _sets(rows: list[tuple[int, int, float]]) -> str:
    return f"SELECT sid, 'set', id, x::DOUBLE FROM (VALUES {', '.join(map(str, rows))}) t(sid, id, x)"


def _whatif_sql(rows: list[tuple[int, int, float]], out: int) -> str:
    return _simulated(_sets(rows), f"SELECT sid::BIGINT AS sample_id, y AS value FROM y WHERE vid = {out}")


_WHATIF = _whatif_sql(_CASES, 10)


# --- construction and maintenance ------------------------------------------------------------------------------------------


@query("graph_vertices", f"WITH {_V} SELECT vid::BIGINT AS vid, sub, name, value::DOUBLE AS value, level::INT AS level FROM v")
def graph_vertices(spark: SparkSession, d: str) -> DataFrame:
    return toys.two_output(spark).vertices.drop("graph_id")


@query("graph_steps", f"WITH {_S} SELECT op_id::BIGINT AS op_id, op, out_vid::BIGINT AS out_vid, level::INT AS level FROM s")
def graph_steps(spark: SparkSession, d: str) -> DataFrame:
    return toys.two_output(spark).steps.select("op_id", "op", "out_vid", "level")


@query("graph_operands", f"WITH {_O} SELECT eid::BIGINT AS eid, op_id::BIGINT AS op_id, out_vid::BIGINT AS out_vid, src::BIGINT AS src, pos::INT AS pos, level::INT AS level FROM o")
def graph_operands(spark: SparkSession, d: str) -> DataFrame:
    return toys.two_output(spark).operands.select("eid", "op_id", "out_vid", "src", "pos", "level")


_CAT = [("Sum", "neutral", True, "fine"), ("Mul", "annihilate", False, "fine"), ("Inv", "annihilate", False, "fine"), ("Exp", "annihilate", False, "fine"), ("Scale", "annihilate", True, "fine"), ("ReLU", "annihilate", False, "fine"), ("Sigmoid", "annihilate", False, "fine"), ("NearestCentroid", "neutral", False, "fine"), ("Affine", "neutral", True, "coarse"), ("Mean", "neutral", False, "coarse"), ("Min", "neutral", False, "coarse"), ("Max", "neutral", False, "coarse"), ("SqDist", "neutral", False, "coarse"), ("Softmax", "neutral", False, "coarse"), ("SumProd", "neutral", False, "coarse")]
query("operator_catalog", _values(_CAT, "op, missing, linear, granularity", "op, missing, linear, granularity"))(lambda spark, d: catalog(spark))


@query("coarsen_graph", """SELECT s_suppkey, vid::BIGINT AS vid, op, CASE vid WHEN 8 THEN 0.5 * floor(s_acctbal) / 1024 - 3 WHEN 10 THEN 0.5 * floor(s_acctbal) / 1024 + 1 ELSE 4 END::DOUBLE AS value
FROM supplier, (VALUES (8, 'SumProd'), (9, 'Scale'), (10, 'Sum'), (11, 'Mul')) t(vid, op) WHERE s_suppkey IS NOT NULL AND s_acctbal IS NOT NULL""")
def coarsen_graph(spark: SparkSession, d: str) -> DataFrame:
    """Every supplier's graph with its products folded into sums, evaluated again."""
    g = check.coarsen(toys.of_suppliers(spark, d)[0])
    return evaluate(g).join(g.steps.select("graph_id", F.col("out_vid").alias("vid"), "op"), ["graph_id", "vid"]).select(F.col("graph_id").cast("long").alias("s_suppkey"), "vid", "op", "value")


@query("refine_graph", _values([("Mul", 3), ("Sum", 2), ("Scale", 1)], "op, n", "op, n::BIGINT AS n"))
def refine_graph(spark: SparkSession, d: str) -> DataFrame:
    return check.refine(check.coarsen(toys.two_output(spark))).steps.groupBy("op").agg(F.count("*").alias("n"))


@query("graph_violations", "SELECT 'operand without source' AS rule, 1::BIGINT AS id UNION ALL SELECT 'derived vertex without step', 50")
def graph_violations(spark: SparkSession, d: str) -> DataFrame:
    g = toys.two_output(spark)
    lone = spark.createDataFrame([("toy", 50, "Derived", "z", 0.0, 1)], g.vertices.schema)
    broken = Graph(g.steps, g.operands.withColumn("src", F.when(F.col("eid") == 1, 999).otherwise(F.col("src")).cast("long")), g.vertices.unionByName(lone))
    return check.violations(broken).select("rule", "id")


@query("graph_levels", f"WITH RECURSIVE {_V}, {_O}, l(vid, level) AS (SELECT vid, 0 FROM v WHERE sub IN ('Input', 'Parameter') UNION SELECT out_vid, l.level + 1 FROM o JOIN l ON src = l.vid) SELECT vid::BIGINT AS vid, max(level)::INT AS level FROM l GROUP BY vid")
def graph_levels(spark: SparkSession, d: str) -> DataFrame:
    g = toys.two_output(spark)
    return check.assign_levels(g.operands, g.vertices.where("sub in ('Input', 'Parameter')")).select("vid", "level")


@query("maintenance_rows", "SELECT 'off' AS provenance, 0::BIGINT AS steps, 0::BIGINT AS operands UNION ALL SELECT 'coarse', 4 + 4 + 3, 46 * 4 + 4 + 4 * 3 UNION ALL SELECT 'fine', 46 * 4 + 4 + 4 + 4 * 3 + 3, 2 * 46 * 4 + 46 * 4 + 4 + 2 * 4 * 3 + 4 * 3")
def maintenance_rows(spark: SparkSession, d: str) -> DataFrame:
    mlp = Mlp.dyadic([46, 4, 3])
    rows = [spark.createDataFrame([("off", 0, 0)], "provenance string, steps long, operands long")]
    for p in ("coarse", "fine"):
        g = mlp.log(spark, [0.5] * 46, "m", p)
        rows.append(g.steps.agg(F.count("*").alias("steps")).join(g.operands.agg(F.count("*").alias("operands")), how="cross").select(F.lit(p).alias("provenance"), "steps", "operands"))
    return reduce(DataFrame.unionByName, rows)


query("graph_storage", _values([("Vertex", 11, 231), ("Operand", 11, 308), ("Step", 6, 120), ("Parameter", 2, 16), ("Derivative", 11, 88)], "part, n_rows, n_bytes", "part, n_rows::BIGINT AS n_rows, n_bytes::BIGINT AS n_bytes"))(lambda spark, d: check.storage_profile(toys.two_output(spark)))


@query("replay_check", f"WITH {_V} SELECT vid::BIGINT AS vid, 0.0::DOUBLE AS diff FROM v")
def replay_check(spark: SparkSession, d: str) -> DataFrame:
    g = toys.two_output(spark)
    return evaluate(g).join(g.base(), ["graph_id", "vid"]).select("vid", F.abs(F.col("value") - F.col("base")).alias("diff"))


@query("graph_store_roundtrip", f"WITH {_O} SELECT eid::BIGINT AS eid, src::BIGINT AS src, level::INT AS level FROM o")
def graph_store_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    import uuid

    path = f"{shared_dir(spark)}/store-{uuid.uuid4().hex}"
    save_graph(toys.two_output(spark), path)
    return load_graph(spark, path).operands.select("eid", "src", "level")


# --- traces and what-ifs ---------------------------------------------------------------------------------------------------

_LEDGER_UP = """SELECT r_regionkey::BIGINT * 4 + 3 AS root, r_regionkey::BIGINT * 4 + 3 AS vid FROM region UNION SELECT n_regionkey::BIGINT * 4 + 3, n_nationkey::BIGINT * 4 + 2 FROM nation JOIN region ON n_regionkey = r_regionkey
UNION SELECT n_regionkey::BIGINT * 4 + 3, c_custkey * 4 + 1 FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
UNION SELECT n_regionkey::BIGINT * 4 + 3, o_orderkey * 4 FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""
_LEDGER_AFFECTED = """WITH c AS (SELECT c_custkey * 4 + 1 AS source, n_nationkey::BIGINT * 4 + 2 AS n, n_regionkey::BIGINT * 4 + 3 AS r FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = (SELECT min(r_regionkey) FROM region))
SELECT source, source AS vid FROM c UNION SELECT source, n FROM c UNION SELECT source, r FROM c"""
query("backward_trace", _LEDGER_UP)(lambda spark, d: trace.backward_trace(ledger.graph(spark, d), ledger.regions(spark, d)).select("root", "vid"))
query("forward_trace", f"WITH RECURSIVE {_O}, {_V}, {_DOWN} SELECT root::BIGINT AS root, vid::BIGINT AS vid FROM down")(lambda spark, d: trace.forward_trace(toys.two_output(spark), toys.out(spark, "toy", 1, 2, 3)).select("root", "vid"))
query("affected_subgraph", _LEDGER_AFFECTED)(lambda spark, d: trace.affected(ledger.graph(spark, d), ledger.first_region(spark, d), ledger.customers(spark, d)).select("source", "vid"))
query("input_sets", f"WITH RECURSIVE {_O}, {_V}, {_DOWN} SELECT vid::BIGINT AS vid, string_agg(root::VARCHAR, ',' ORDER BY root) AS inputs FROM down GROUP BY vid")(lambda spark, d: trace.input_sets(toys.two_output(spark)).select("vid", F.array_join(F.col("input_set").cast("array<string>"), ",").alias("inputs")))
query("input_set_bitmaps", f"WITH RECURSIVE {_O}, {_V}, {_DOWN} SELECT vid::BIGINT AS vid, count(*) AS n FROM down GROUP BY vid")(lambda spark, d: trace.input_bitmaps(toys.two_output(spark)).groupBy("vid").agg(F.sum(F.bitmap_count("bits")).alias("n")))


@query("exclude_edge", _simulated("SELECT eid, 'cut', eid, 0.0 FROM te", "SELECT sid::BIGINT AS eid, y AS value FROM y WHERE vid = 10"))
def exclude_edge(spark: SparkSession, d: str) -> DataFrame:
    """The output without each edge of its trace in turn."""
    g, out = _toy(spark)
    excluded = trace.traced(g, out).operands.select("graph_id", F.col("eid").alias("sample_id"), "eid")
    none = _samples(spark, [(0, 1, 0.0)]).limit(0)
    return outputs(g, out, excluded, overlay(g, none, excluded, within_trace(g, out))).select(F.col("sample_id").alias("eid"), "value")


@query("evaluate_full", """SELECT sid AS sample_id, n_regionkey::BIGINT * 4 + 3 AS vid, sum(CASE WHEN sid = 1 AND o_orderstatus = 'P' THEN 0 WHEN sid = 2 AND o_orderstatus = 'O' THEN floor(o_totalprice) / 2 ELSE floor(o_totalprice) END)::DOUBLE AS value
FROM (VALUES (1::BIGINT), (2::BIGINT)) s(sid), orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2""")
def evaluate_full(spark: SparkSession, d: str) -> DataFrame:
    """The regions' turnover if orders in part were worth nothing, and if open ones were worth half: every step is run for either."""
    return whatif(ledger.graph(spark, d), ledger.regions(spark, d), ledger.changed_orders(spark, d), "rerun").select("sample_id", "vid", "value")


for _engine, _name in (("trace", "whatif_trace"), ("fast", "whatif_fast"), ("delta", "whatif_delta"), ("local", "whatif_local")):
    query(_name, _WHATIF)(lambda spark, d, e=_engine: whatif(*_toy(spark), _samples(spark, _CASES), e).select("sample_id", "value"))


@query("whatif_root_case", _whatif_sql([(1, 1, 9.0), (2, 2, 5.0)], 1))
def whatif_root_case(spark: SparkSession, d: str) -> DataFrame:
    """An output that is a root returns its own, possibly changed value."""
    return whatif(toys.two_output(spark), toys.out(spark, "toy", 1), _samples(spark, [(1, 1, 9.0), (2, 2, 5.0)])).select("sample_id", "value")


@query("whatif_untouched", _whatif_sql([(1, 1, 100.0)], 11))
def whatif_untouched(spark: SparkSession, d: str) -> DataFrame:
    """No changed input in the output's set: the stored value."""
    return whatif_fast(toys.two_output(spark), toys.out(spark, "toy", 11), _samples(spark, [(1, 1, 100.0)])).select("sample_id", "value")


# --- derivatives, contributions, importance --------------------------------------------------------------------------------

# a derivative by definition: every step is linear in any one of its operands, so differences of any width are exact
_DER = "SELECT eid * 2, 'add', eid, 0.5 FROM te UNION ALL SELECT eid * 2 + 1, 'add', eid, -0.5 FROM te"
_EDGE_DER = "SELECT a.sid // 2 AS eid, a.y - b.y AS der FROM y a JOIN y b ON b.sid = a.sid + 1 AND b.vid = a.vid WHERE a.vid = 10 AND a.sid % 2 = 0 AND a.sid < 1000"
_CON = "SELECT 1000 + eid, 'cut', eid, 0.0 FROM te"
_EDGE_CON = "SELECT sid - 1000 AS eid, f.y - coalesce(y.y, 0) AS con FROM y, base f WHERE f.vid = 10 AND y.vid = 10 AND sid >= 1000"
_IMP = _simulated(f"{_DER} UNION ALL {_CON}", f"SELECT eid::BIGINT AS eid, der, con, abs(con) + abs(der) AS imp FROM ({_EDGE_DER}) JOIN ({_EDGE_CON}) USING (eid)")


def _imp(*columns: str) -> str:
    return f"SELECT {', '.join(columns)} FROM ({_IMP})"


query("edge_derivative", _imp("eid", "der"))(lambda spark, d: gradient.derivatives(*_toy(spark))[0].select("eid", "der"))
query("vertex_derivative", _simulated("SELECT vid * 2, 'set', vid, value + 0.5 FROM v WHERE sub = 'Input' UNION ALL SELECT vid * 2 + 1, 'set', vid, value - 0.5 FROM v WHERE sub = 'Input'", "SELECT (a.sid // 2)::BIGINT AS vid, a.y - b.y AS der FROM y a JOIN y b ON b.sid = a.sid + 1 AND b.vid = a.vid WHERE a.vid = 10 AND a.sid % 2 = 0"))(lambda spark, d: gradient.derivatives(*_toy(spark))[1].where("vid <= 3").select("vid", "der"))
query("edge_contribution", _imp("eid", "con"))(lambda spark, d: gradient.edge_contribution(*_toy(spark)).select("eid", "con"))
query("vertex_contribution", _simulated("SELECT vid, 'drop', vid, 0.0 FROM up", "SELECT sid::BIGINT AS vid, f.y - coalesce(y.y, 0) AS con FROM y, base f WHERE f.vid = 10 AND y.vid = 10"))(lambda spark, d: gradient.vertex_contribution(*_toy(spark)).select("vid", "con"))
query("edge_importance", _imp("eid", "imp"))(lambda spark, d: gradient.importance(*_toy(spark)).select("eid", "imp"))
query("contribution_screen", _values([(1, 1.0), (2, 1.0), (6, 1.0), (10, -2.0)], "eid, con", "eid::BIGINT AS eid, con::DOUBLE AS con"))(lambda spark, d: gradient.contribution_screen(*_toy(spark), 1).select("eid", "con"))

# --- smaller graphs --------------------------------------------------------------------------------------------------------


@query("neighborhood_samples")
def neighborhood_samples(spark: SparkSession, d: str) -> DataFrame:
    """Largest distance of 64 draws, and whether all lie in the ball."""
    g = toys.two_output(spark)
    rows = near.neighborhood(g.inputs(), 0.5, 64).join(g.base(), ["graph_id", "vid"]).groupBy("sample_id").agg(F.sqrt(F.sum((F.col("value") - F.col("base")) * (F.col("value") - F.col("base")))).alias("r"))
    return rows.agg(F.count("*").alias("n"), F.max("r").alias("largest"), F.bool_and(F.col("r") <= 0.5 + 1e-9).alias("inside"))


def _without_x1(spark: SparkSession) -> tuple[Graph, Graph, DataFrame]:
    g, out = _toy(spark)
    full = trace.traced(g, out)
    gone = spark.createDataFrame([("toy", 1)], "graph_id string, eid long")
    return full, search.kept(trace.cleaned(full, trace.exclude_edges(full, gone).select(*full.operands.columns), out)), out


# the graph with and without its first edge, at the point itself and with each input moved by a half either way
_POINT = _simulated("""SELECT c.k + 100 * v.vid + 10 * z.side, 'set', v.vid, v.value + CASE z.side WHEN 0 THEN 0 WHEN 1 THEN 0.5 ELSE -0.5 END FROM v, (VALUES (0), (1)) c(k), (VALUES (0), (1), (2)) z(side) WHERE sub = 'Input'
UNION ALL SELECT 1 + 100 * v.vid + 10 * z.side, 'cut', 1, 0.0 FROM v, (VALUES (0), (1), (2)) z(side) WHERE sub = 'Input'""", """SELECT any_value(abs(f0 - f1)) AS loss_output, sqrt(sum((d0 - d1) * (d0 - d1))) AS loss_gradient FROM (
SELECT sid // 100 AS vid, max(y) FILTER (sid % 100 = 0) AS f0, max(y) FILTER (sid % 100 = 1) AS f1, max(y) FILTER (sid % 100 = 10) - max(y) FILTER (sid % 100 = 20) AS d0, max(y) FILTER (sid % 100 = 11) - max(y) FILTER (sid % 100 = 21) AS d1 FROM y WHERE vid = 10 GROUP BY 1)""")


def _local_losses(spark: SparkSession, radius: float = 0.0, n: int = 1) -> DataFrame:
    """Losses of the graph without the first edge, in the task that holds the graph."""

    def work(local: kernel.LocalGraph, name: str, o: int) -> list[tuple]:
        full = local.traced(o)
        points, m = kernel.ball(full, radius, n, 1)
        return [kernel.losses(full, full.without({1}, o), o, points, m)]

    return kernel.per_graph(*_toy(spark), work, "loss_output double, loss_gradient double")


def _supplier_losses(spark: SparkSession, d: str, radius: float = 0.0, n: int = 1) -> DataFrame:
    """The same losses of every supplier's graph, whose first input is the balance."""

    def work(local: kernel.LocalGraph, name: str, o: int) -> list[tuple]:
        full = local.traced(o)
        points, m = kernel.ball(full, radius, n, 1)
        return [(int(name), *kernel.losses(full, full.without({1}, o), o, points, m))]

    return kernel.per_graph(*toys.of_suppliers(spark, d), work, "s_suppkey long, loss_output double, loss_gradient double")


def _point(spark: SparkSession) -> DataFrame:
    return _local_losses(spark)


query("loss_output", f"SELECT loss_output FROM ({_POINT})")(lambda spark, d: _point(spark).select("loss_output"))
query("loss_gradient", f"SELECT loss_gradient FROM ({_POINT})")(lambda spark, d: _point(spark).select("loss_gradient"))
# f loses x1 * w1: half of x1, and the half that x1 moves it by
_SUPPLIER_POINT = "SELECT s_suppkey, 0.5 * abs(floor(s_acctbal) / 1024) AS loss_output, 0.5::DOUBLE AS loss_gradient FROM supplier WHERE s_suppkey IS NOT NULL AND s_acctbal IS NOT NULL"
query("closeness_point", f"SELECT *, loss_output <= 1 AND loss_gradient <= 0.5 AS is_close FROM ({_SUPPLIER_POINT})")(lambda spark, d: _supplier_losses(spark, d).withColumn("is_close", F.expr("loss_output <= 1 and loss_gradient <= 0.5")))


@query("closeness_radius")
def closeness_radius(spark: SparkSession, d: str) -> DataFrame:
    return _supplier_losses(spark, d, 0.25, 32).withColumn("is_close", F.expr("loss_output <= 1.125 and loss_gradient <= 0.5"))


@query("objective", f"SELECT loss_output, loss_gradient, round(6 / 9.0, 6)::DOUBLE AS size, round(loss_output + loss_gradient + 6 / 9.0, 6)::DOUBLE AS objective FROM ({_POINT})")
def objective(spark: SparkSession, d: str) -> DataFrame:
    full, small, out = _without_x1(spark)
    return near.objective(full, small, out, near.neighborhood(full.inputs(), 0.0, 1)).select("loss_output", "loss_gradient", F.round("size", 6).alias("size"), F.round("objective", 6).alias("objective"))


query("subgraph_size", _values([("vertices", 10, 7), ("edges", 9, 6), ("steps", 5, 4), ("inputs", 3, 2)], "part, n_full, n_kept", "part, n_full::BIGINT AS n_full, n_kept::BIGINT AS n_kept"))(lambda spark, d: near.subgraph_size(*_without_x1(spark)[:2]))


def _slim(spark: SparkSession, **options) -> DataFrame:
    g, out = _toy(spark)
    return kernel.slim_graphs(g, out, 1.0, 0.5, **options).select("eid")


_LEFT = _values([(3,), (4,), (5,), (7,), (10,), (11,)], "eid", "eid::BIGINT AS eid")
query("slim_edges", _LEFT)(lambda spark, d: _slim(spark))
query("slim_derivative", _LEFT)(lambda spark, d: _slim(spark, alpha=0.0))
query("slim_contribution", _LEFT)(lambda spark, d: _slim(spark, beta=0.0))


@query("slim_rounds", "SELECT 1::INT AS round, 6::BIGINT AS edges, 1.0::DOUBLE AS loss_output, 0.5::DOUBLE AS loss_gradient, true AS accepted")
def slim_rounds(spark: SparkSession, d: str) -> DataFrame:
    """One round of the set-oriented search, which a giant graph needs; the other slimming queries use the task-local form."""
    g, out = _toy(spark)
    return search.slim_edges(g, out, 1.0, 0.5, max_rounds=1).log(spark)


_NEAR = (0.1, 0.1)


@query("slim_half")
def slim_half(spark: SparkSession, d: str) -> DataFrame:
    """Up to half of the edges of the credit network's graph removed, while it stays (0.1, 0.1)-close."""
    g, out, _ = _credit_graph(spark, d)
    kept = kernel.slim_graphs(g, out, *_NEAR, k=10, target=0.5)
    return kept.agg(F.count("*").alias("kept")).join(trace.traced(g, out).operands.agg(F.count("*").alias("full")), how="cross")


query("subgraph_of_inputs", _values([(5,), (11,), (10,), (7,), (3,), (4,)], "eid", "eid::BIGINT AS eid"))(lambda spark, d: trace.subgraph_of_inputs(*_toy(spark), toys.out(spark, "toy", 2, 3)).operands.select("eid"))
query("dispatch_explanation", "SELECT 3::BIGINT AS vid, 1::INT AS rank UNION ALL SELECT 2, 2 UNION ALL SELECT 1, 3")(lambda spark, d: x.explain(*_toy(spark), "ice", mode="offset").select("vid", "rank"))


def star(spark: SparkSession) -> FactorGraph:
    """Unknown 0; knowns 1, 2, 3 share a factor with it, 4 one with 1 only, 5 none."""
    import math

    pairs = [(1, 1, 0, 2.0), (2, 2, 0, 1.0), (3, 3, 0, 0.25), (4, 4, 1, 1.0)]
    nodes = [(0, 0.5), (1, 0.9), (2, 0.2), (3, 0.7), (4, 0.6), (5, 0.5)]
    return FactorGraph.from_rows(spark, nodes, [r for f, a, b, _ in pairs for r in ((f, a, 0), (f, b, 1))], [(f, m, math.exp(-w) if m == 1 else 1.0) for f, _, _, w in pairs for m in range(4)])


@query("adjacent_known", """WITH i AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem WHERE l_orderkey IS NOT NULL AND l_partkey IS NOT NULL), n AS (SELECT 'first' AS ring, p_partkey FROM part WHERE p_size = 1 UNION ALL SELECT 'with 2', p_partkey FROM part WHERE p_size <= 2)
SELECT DISTINCT ring, b.l_partkey AS node FROM n JOIN i a ON a.l_partkey = n.p_partkey JOIN i b ON b.l_orderkey = a.l_orderkey JOIN part p ON p.p_partkey = b.l_partkey WHERE p.p_size > CASE ring WHEN 'first' THEN 1 ELSE 2 END""")
def adjacent_known(spark: SparkSession, d: str) -> DataFrame:
    """Parts that are ordered together share a factor.  Those of size 1 are unknown; the ring around them, and around them and size 2."""
    scope = table(spark, d, "lineitem").where("l_orderkey is not null and l_partkey is not null").select(F.col("l_orderkey").alias("factor"), F.col("l_partkey").alias("node")).distinct()
    part = table(spark, d, "part").where("p_partkey is not null").select(F.col("p_partkey").alias("node"), "p_size")
    known = part.where("p_size > 1").select("node")
    ring = lambda name, size: search.adjacent_known(scope, known, part.where(F.col("p_size") <= size).select("node")).select(F.lit(name).alias("ring"), "node")
    return ring("first", 1).unionByName(ring("with 2", 2))


query("expand_frontier", "SELECT unnest([1, 2, 3])::BIGINT AS node")(lambda spark, d: search.adjacent_known(star(spark).scope, star(spark).node.where("node > 0").select("node"), spark.createDataFrame([(0,)], "node long")))


@query("search_inputs")
def search_inputs(spark: SparkSession, d: str) -> DataFrame:
    """Best-first growth on the star network: the order in which input sets were tried, and the accepted one."""
    fg = star(spark)
    g, inputs, outs = bp_log(spark, fg, 2, "star", {1, 2, 3, 4, 5})
    vid = {**inputs, 0: outs[0]}
    near: dict[int, set[int]] = {}
    members: dict[int, list[int]] = {}
    for r in fg.scope.collect():
        members.setdefault(r["factor"], []).append(r["node"])
    for nodes in members.values():
        for v in nodes:
            near.setdefault(vid[v], set()).update(vid[u] for u in nodes if u != v)
    back, start = {v: n for n, v in inputs.items()}, outs[0]

    def work(local: kernel.LocalGraph, name: str, o: int) -> list[tuple]:
        return [(i, ",".join(str(back[v]) for v in c), round(a, 6), round(b, 6), ok) for i, c, a, b, ok in kernel.grow(local, o, near, start, 0.2, 0.4)[1]]

    return kernel.per_graph(g, toys.out(spark, "star", start), work, "step long, nodes string, loss_output double, loss_gradient double, accepted boolean")


@query("optimal_subset", _simulated("SELECT m, 'drop', vid, 0.0 FROM v, range(0, 8) r(m) WHERE sub = 'Input' AND (m >> (vid - 1)) & 1 = 0 UNION ALL SELECT m, 'none', 0, 0 FROM range(0, 8) r(m)", "SELECT concat_ws(',', CASE WHEN sid & 1 = 1 THEN '1' END, CASE WHEN sid & 2 = 2 THEN '2' END, CASE WHEN sid & 4 = 4 THEN '3' END) AS inputs, abs(f.y - coalesce(y.y, 0)) AS loss_output FROM y, base f WHERE y.vid = 10 AND f.vid = 10"))
def optimal_subset(spark: SparkSession, d: str) -> DataFrame:
    g, out = _toy(spark)
    return kernel.per_graph(g, out, lambda local, name, o: [(",".join(map(str, c)), a) for c, a, _ in kernel.optimal(local, o)], "inputs string, loss_output double")


@query("approximation_archetypes", """SELECT kind, round(avg(abs(f - g)), 6) AS loss_output, round(avg(abs(df - dg)), 6) AS loss_gradient FROM (
SELECT kind, x, x * x AS f, 2 * x AS df, CASE kind WHEN 'bad' THEN 1 - x WHEN 'outputs only' THEN x * x + 0.015625 * ((x * 64)::BIGINT % 2) WHEN 'gradients only' THEN x * x + 1 ELSE x * x END AS g,
CASE kind WHEN 'bad' THEN -1 WHEN 'outputs only' THEN 2 * x + 3 ELSE 2 * x END AS dg FROM (SELECT floor(l_quantity) / 64.0::DOUBLE AS x FROM lineitem WHERE l_quantity IS NOT NULL) a, (VALUES ('bad'), ('outputs only'), ('gradients only'), ('good')) k(kind)) GROUP BY kind""")
def approximation_archetypes(spark: SparkSession, d: str) -> DataFrame:
    """Four approximations of x squared at the lines' quantities, in 64ths: bad in both, good in outputs only, in gradients only, in both."""
    k, v = F.col("kind"), F.col("x")
    points = table(spark, d, "lineitem").where("l_quantity is not null").select((F.floor("l_quantity") / 64.0).alias("x"))
    grid = points.join(F.broadcast(spark.createDataFrame([("bad",), ("outputs only",), ("gradients only",), ("good",)], "kind string")), how="cross")
    g = F.when(k == "bad", 1 - v).when(k == "outputs only", v * v + 0.015625 * ((v * 64).cast("long") % 2)).when(k == "gradients only", v * v + 1).otherwise(v * v)
    dg = F.when(k == "bad", F.lit(-1.0)).when(k == "outputs only", 2 * v + 3).otherwise(2 * v)
    return grid.groupBy("kind").agg(F.round(F.avg(F.abs(v * v - g)), 6).alias("loss_output"), F.round(F.avg(F.abs(2 * v - dg)), 6).alias("loss_gradient"))


# --- explanations ----------------------------------------------------------------------------------------------------------

_MOVED = "SELECT vid * 10 + z.k, 'set', vid, value + z.x FROM v, (VALUES (1, -1.0), (2, 1.0)) z(k, x) WHERE sub = 'Input'"


def _ice_sql(out: int = 10, extra: str = "", only: str = "true", columns: str = "") -> str:
    """Change of the output when each input grows by one, against the same graph unchanged."""
    return _simulated(f"SELECT 10 * vid, 'set', vid, value + 1 FROM v WHERE sub = 'Input' AND {only} UNION ALL SELECT 0, 'none', 0, 0 {extra}", f"SELECT {columns} (a.sid // 10)::BIGINT AS vid, a.y - b.y AS score FROM y a JOIN y b ON b.vid = a.vid AND b.sid = 0 WHERE a.vid = {out} AND a.sid > 0")


_CUT1 = "UNION ALL SELECT 10 * vid, 'cut', 1, 0.0 FROM v WHERE sub = 'Input' AND vid > 1 UNION ALL SELECT 0, 'cut', 1, 0.0"
query("ice_curve", _simulated(_MOVED, "SELECT (sid // 10)::BIGINT AS vid, (v.value + CASE sid % 10 WHEN 1 THEN -1 ELSE 1 END)::DOUBLE AS value, y.y - f.y AS delta FROM y JOIN v ON v.vid = sid // 10, base f WHERE y.vid = 10 AND f.vid = 10"))(lambda spark, d: x.ice_curve(*_toy(spark), "offset", [-1.0, 1.0]).select("vid", "value", "delta"))
for _engine, _name in (("rerun", "ice_rerun"), ("fast", "ice_toy")):
    query(_name, _ice_sql())(lambda spark, d, e=_engine: x.ice(*_toy(spark), "offset", engine=e).select("vid", "score"))
query("ice_normalized", f"SELECT vid, score / (max(abs(score)) OVER ()) AS score_norm FROM ({_ice_sql()})")(lambda spark, d: x.ice(*_toy(spark), "offset").select("vid", "score_norm"))
query("ice_all_outputs", f"SELECT 10::BIGINT AS out_vid, * FROM ({_ice_sql()}) UNION ALL SELECT 11, * FROM ({_ice_sql(11)})")(lambda spark, d: x.ice(toys.two_output(spark), toys.out(spark, "toy", 10, 11), "offset").select("out_vid", "vid", "score"))
query("ice_on_slimmed", _ice_sql(extra=_CUT1, only="vid > 1"))(lambda spark, d: x.ice(filled(_without_x1(spark)[1]), toys.out(spark), "offset", engine="local").select("vid", "score"))
query("ice_on_subset", _ice_sql(extra=_CUT1.replace("'cut'", "'drop'"), only="vid > 1"))(lambda spark, d: x.ice(filled(trace.subgraph_of_inputs(*_toy(spark), toys.out(spark, "toy", 2, 3))), toys.out(spark), "offset", engine="local").select("vid", "score"))
query("tool_applicability", _values(x.TOOLS, "tool, kind, applicable, why", "tool, kind, applicable, why"))(lambda spark, d: spark.createDataFrame(x.TOOLS, "tool string, kind string, applicable boolean, why string"))
query("model_applicability", _values(x.MODELS, "model, verdict", "model, verdict"))(lambda spark, d: spark.createDataFrame(x.MODELS, "model string, verdict string"))


def _background(spark: SparkSession, value: float = 0.0) -> DataFrame:
    return spark.createDataFrame([("toy", v, value) for v in (1, 2, 3)], "graph_id string, vid long, value double")


# all coalitions of the three inputs against a background of zeros
_SHAP = _simulated("SELECT m, 'set', vid, CASE WHEN (m >> (vid - 1)) & 1 = 1 THEN value ELSE 0 END FROM v, range(0, 8) r(m) WHERE sub = 'Input'", """SELECT i::BIGINT AS vid, round(sum((b.y - a.y) * CASE bit_count(a.sid::INT) WHEN 1 THEN 1 / 6.0::DOUBLE ELSE 1 / 3.0::DOUBLE END), 9) AS score
FROM y a, range(1, 4) t(i), y b WHERE a.vid = 10 AND b.vid = 10 AND (a.sid >> (i - 1)) & 1 = 0 AND b.sid = a.sid + (1 << (i - 1)) GROUP BY i""")
query("shapley_exact", _SHAP)(lambda spark, d: x.shapley(*_toy(spark), _background(spark)).select("vid", F.round("score", 9).alias("score")))
query("shapley_sampled", _SHAP)(lambda spark, d: x.shapley(*_toy(spark), _background(spark), "sampled", 8).select("vid", F.round("score", 9).alias("score")))


@query("prediction_difference", _simulated("SELECT vid * 10 + k, 'set', vid, x FROM (VALUES (1, 1, 0.0), (1, 2, 1.0), (1, 3, 2.0), (2, 1, 0.0), (2, 2, 2.0), (3, 1, 0.0), (3, 2, 1.0)) t(vid, k, x)", "SELECT (sid // 10)::BIGINT AS vid, any_value(f.y) - avg(y.y) AS score FROM y, base f WHERE y.vid = 10 AND f.vid = 10 GROUP BY 1"))
def prediction_difference(spark: SparkSession, d: str) -> DataFrame:
    """Backgrounds 0, 1, 2 for x1, 0, 2 for x2, 0, 1 for x3: f less the mean output."""
    back = spark.createDataFrame([("toy", v, b) for v, bs in ((1, (0.0, 1.0, 2.0)), (2, (0.0, 2.0)), (3, (0.0, 1.0))) for b in bs], "graph_id string, vid long, value double")
    return x.prediction_difference(*_toy(spark), back).select("vid", "score")


def _box(spark: SparkSession) -> DataFrame:
    """Full points: every input moved by -1, 0 or 1."""
    return _samples(spark, [(9 * a + 3 * b + c, v, y) for a in range(3) for b in range(3) for c in range(3) for v, y in ((1, 1.0 + a), (2, 2.0 + b), (3, float(c)))])


@query("surrogate_gram", """WITH p AS (SELECT a - 1 AS z1, b - 1 AS z2, c - 1 AS z3, exp(-((a-1)*(a-1) + (b-1)*(b-1) + (c-1)*(c-1))::DOUBLE) AS w FROM range(0,3) x(a), range(0,3) y(b), range(0,3) z(c)),
l AS (SELECT z.vid, z.v, w, 0.5 * z1 - z2 + 4 * z3 + 2 AS y, row_number() OVER () AS r, z1, z2, z3 FROM p, LATERAL (SELECT * FROM (VALUES (0, 1), (1, z1), (2, z2), (3, z3)) t(vid, v)) z)
SELECT vid::BIGINT AS i, -1::BIGINT AS j, round(sum(w * v * y), 6)::DOUBLE AS s FROM l GROUP BY vid""")
def surrogate_gram(spark: SparkSession, d: str) -> DataFrame:
    return x.surrogate_gram(*_toy(spark), _box(spark)).where("j = -1").select("i", "j", F.round("s", 6).alias("s"))


@query("local_surrogate", _values([(1, 0.5), (2, -1.0), (3, 4.0)], "vid, score", "vid::BIGINT AS vid, score::DOUBLE AS score"))
def local_surrogate(spark: SparkSession, d: str) -> DataFrame:
    return x.local_surrogate(*_toy(spark), _box(spark), ridge=1e-9).select("vid", F.round("score", 4).alias("score"))


@query("anchor_precision", """WITH p AS (SELECT 1 + a AS x1, 2 + b AS x2, c AS x3 FROM range(0,3) x(a), range(0,3) y(b), range(0,3) z(c)), f AS (SELECT *, 0.5 * x1 - x2 + 4 * x3 > 0 AS up FROM p)
SELECT 1::BIGINT AS vid, round(avg(up::INT), 6)::DOUBLE AS "precision", 1/3.0::DOUBLE AS coverage FROM f WHERE x1 = 2 UNION ALL SELECT 2, round(avg(up::INT), 6), 1/3.0 FROM f WHERE x2 = 3 UNION ALL SELECT 3, round(avg(up::INT), 6), 1/3.0 FROM f WHERE x3 = 1""")
def anchor_precision(spark: SparkSession, d: str) -> DataFrame:
    return x.anchor_precision(*_toy(spark), _box(spark)).select("vid", F.round("precision", 6).alias("precision"), "coverage")


@query("anchor_sets")
def anchor_sets(spark: SparkSession, d: str) -> DataFrame:
    found = x.anchors(*_toy(spark), _box(spark), precision=0.5, threshold=0.0)
    return spark.createDataFrame([(",".join(map(str, s)), float(p), float(lo)) for s, p, lo in found], "inputs string, precision double, lower double")


@query("counterfactual_search")
def counterfactual_search(spark: SparkSession, d: str) -> DataFrame:
    """Small changes that lift every supplier's f by 4.5."""
    found = x.counterfactual_graphs(*toys.of_suppliers(spark, d), rise=4.5, max_changes=3)
    return found.select(F.col("graph_id").cast("long").alias("s_suppkey"), "answer", "output", "distance", "vid", "value")


@query("counterfactual_check", "SELECT s_suppkey, answer::BIGINT AS answer, true AS crosses FROM supplier, (VALUES (0), (1)) t(answer) WHERE s_suppkey IS NOT NULL AND s_acctbal IS NOT NULL")
def counterfactual_check(spark: SparkSession, d: str) -> DataFrame:
    """Every answer, evaluated again on the full graph, lifts its supplier's f by 4."""
    g, out = toys.of_suppliers(spark, d)
    rows = cut(x.counterfactual_graphs(g, out, rise=4.0, max_changes=3).select("graph_id", F.col("answer").alias("sample_id"), "vid", "value"))
    base = out.join(g.base(), ["graph_id", "vid"]).select("graph_id", "base")
    got = whatif(g, out, rows, "rerun").join(base, "graph_id")
    return got.select(F.col("graph_id").cast("long").alias("s_suppkey"), F.col("sample_id").alias("answer"), (F.col("value") >= F.col("base") + 4).alias("crosses"))


@query("counterfactual_flip")
def counterfactual_flip(spark: SparkSession, d: str) -> DataFrame:
    """Changes that lift one class score of a credit network over the best one."""
    g, out, row = _credit_graph(spark, d)
    scores = sorted(((r["value"], r["vid"]) for r in g.vertices.where("sub = 'Output'").collect()), reverse=True)
    other = toys.out(spark, "mlp", scores[1][1])
    found = x.counterfactual(g, other, target=scores[0][0], max_changes=8, bounds=(0.0, 1.0), engine="local")
    return spark.createDataFrame([(i, float(f), len(c)) for i, (f, _, c) in enumerate(found)], "answer long, output double, changes long")


@query("relevance_conservation", "SELECT true AS conserved")
def relevance_conservation(spark: SparkSession, d: str) -> DataFrame:
    """Without bias and stabiliser, the inputs' relevances add up to the output."""
    g = Mlp.dyadic([46, 4, 3]).log(spark, _poor_row(spark, d))
    out = toys.out(spark, "mlp", g.vertices.where("sub = 'Output'").orderBy(F.desc("value"), "vid").first()["vid"])
    rel = x.relevance(g, out).join(g.inputs().select("graph_id", "vid"), ["graph_id", "vid"], "left_semi").agg(F.sum("rel").alias("total"))
    base = out.join(g.base(), ["graph_id", "vid"]).select("base")
    return rel.join(base, how="cross").select((F.abs(F.col("total") - F.col("base")) < 1e-6).alias("conserved"))


# --- models ----------------------------------------------------------------------------------------------------------------


def four_nodes(spark: SparkSession) -> FactorGraph:
    """Factors over {A, B, C} (1 + a + b c) and {B, D} (3 if equal, else 1)."""
    abc = [(1, m, 1.0 + (m & 1) + (m >> 1 & 1) * (m >> 2 & 1)) for m in range(8)]
    bd = [(2, m, 3.0 if (m & 1) == (m >> 1) else 1.0) for m in range(4)]
    return FactorGraph.from_rows(spark, [(i, 0.5) for i in (1, 2, 3, 4)], [(1, 1, 0), (1, 2, 1), (1, 3, 2), (2, 2, 0), (2, 4, 1)], abc + bd)


query("factor_graph", "SELECT 1::BIGINT AS factor, 3::BIGINT AS arity, 8::BIGINT AS potentials UNION ALL SELECT 2, 2, 4")(lambda spark, d: four_nodes(spark).scope.groupBy("factor").agg(F.count("*").alias("arity")).join(four_nodes(spark).potential.groupBy("factor").agg(F.count("*").alias("potentials")), "factor"))
_MARGINALS = "SELECT unnest([1, 2, 3, 4])::BIGINT AS node, unnest([round(9/14.0, 6), round(4/7.0, 6), round(4/7.0, 6), round(15/28.0, 6)])::DOUBLE AS p1"
query("exact_marginals", _MARGINALS)(lambda spark, d: exact_marginals(four_nodes(spark)).select("node", F.round("p1", 6).alias("p1")))
query("bp_tree", _MARGINALS)(lambda spark, d: propagate(four_nodes(spark), 4).select("node", F.round("p1", 6).alias("p1")))


def loop(spark: SparkSession) -> FactorGraph:
    rows = [(1, 1, 2), (2, 2, 3), (3, 3, 1)]
    return FactorGraph.from_rows(spark, [(1, 0.8), (2, 0.5), (3, 0.5)], [r for f, a, b in rows for r in ((f, a, 0), (f, b, 1))], [(f, m, 2.0 if m in (0, 3) else 1.0) for f, _, _ in rows for m in range(4)])


@query("loopy_bp", """WITH RECURSIVE e(f, a, b) AS (VALUES (1,1,2),(2,2,3),(3,3,1)), s AS (SELECT f, a AS u, b AS v FROM e UNION ALL SELECT f, b, a FROM e), p(n, p) AS (VALUES (1, 0.8::DOUBLE), (2, 0.5), (3, 0.5)),
m(k, f, u, v, x) AS (SELECT 0, f, u, v, 0.5::DOUBLE FROM s UNION ALL
 SELECT k + 1, f, u, v, (2 * q1 + q0) / (3 * (q1 + q0)) FROM (SELECT cur.k AS k, cur.f AS f, cur.u AS u, cur.v AS v, p.p * inc.x AS q1, (1 - p.p) * (1 - inc.x) AS q0 FROM m cur JOIN p ON p.n = cur.u JOIN m inc ON inc.k = cur.k AND inc.v = cur.u AND inc.f <> cur.f WHERE cur.k < 6))
SELECT n::BIGINT AS node, round(p * product(x) / (p * product(x) + (1 - p) * product(1 - x)), 6) AS p1 FROM p JOIN m ON m.v = n AND k = 6 GROUP BY n, p""")
def loopy_bp(spark: SparkSession, d: str) -> DataFrame:
    return propagate(loop(spark), 6).select("node", F.round("p1", 6).alias("p1"))


@query("bp_graph_size")
def bp_graph_size(spark: SparkSession, d: str) -> DataFrame:
    """Rows of the log by granularity: the fine one is a constant factor larger."""
    rows = []
    for p in ("coarse", "fine"):
        g, _, _ = bp_log(spark, star(spark), 2, p, {1, 2, 3, 4, 5}, p)
        rows.append(g.operands.agg(F.count("*").alias("operands")).join(g.steps.agg(F.count("*").alias("steps")), how="cross").select(F.lit(p).alias("provenance"), "steps", "operands"))
    return reduce(DataFrame.unionByName, rows)


@query("bp_log_equals_propagation", "SELECT true AS equal")
def bp_log_equals_propagation(spark: SparkSession, d: str) -> DataFrame:
    fg = loop(spark)
    g, _, outs = bp_log(spark, fg, 3, "l", {1})
    log = g.vertices.join(spark.createDataFrame([(v, n) for n, v in outs.items()], "vid long, node long"), "vid").select("node", "value")
    return propagate(fg, 3).join(log, "node").agg(F.bool_and(F.abs(F.col("p1") - F.col("value")) < 1e-9).alias("equal"))


def _dyadic_sql(shape: list[int]) -> str:
    """The credit features enter as a view of Spark's own scaled rows would; here the network runs on vectors made from keys."""
    layers = []
    prev = "SELECT c_custkey, i::BIGINT AS i, ((c_custkey * 7 + i * 3) % 17)::DOUBLE / 16 AS x FROM (SELECT c_custkey FROM customer), range(0, 46) r(i)"
    for l, n in enumerate(shape[1:], 1):
        act = "greatest(sum(x * w), 0)" if l < len(shape) - 1 else "sum(x * w)"
        layers.append(f"l{l} AS (SELECT c_custkey, j AS i, {act} AS x FROM (SELECT c_custkey, j, x, ((31 * {l} + 17 * i + 7 * j) % 13 - 6)::DOUBLE / 16 AS w FROM ({prev if l == 1 else f'SELECT * FROM l{l - 1}'}), range(0, {n}) r(j)) GROUP BY c_custkey, j)")
    return f"WITH {', '.join(layers)} SELECT c_custkey, i::BIGINT AS out_idx, x AS value FROM l{len(shape) - 1}"


def _made(spark: SparkSession, d: str) -> DataFrame:
    f = F.transform(F.sequence(F.lit(0), F.lit(45)), lambda i: ((F.col("c_custkey") * 7 + i * 3) % 17) / 16)
    return table(spark, d, "customer").select("c_custkey", f.alias("f"))


query("mlp_forward", _dyadic_sql([46, 4, 3]))(lambda spark, d: Mlp.dyadic([46, 4, 3]).infer_relational(_made(spark, d), "c_custkey", "f", spark))
query("infer_no_log", _dyadic_sql([46, 16, 16, 3]))(lambda spark, d: Mlp.dyadic([46, 16, 16, 3]).infer(_made(spark, d), "c_custkey", "f"))


@query("mlp_trained_classes")
def mlp_trained_classes(spark: SparkSession, d: str) -> DataFrame:
    mlp, rows = credit_network(spark, d), credit_rows(spark, d)
    best = mlp.infer(rows, "c_custkey", "f").groupBy("c_custkey").agg(F.max_by("out_idx", F.struct("value", -F.col("out_idx"))).cast("double").alias("prediction"))
    return rows.join(best, "c_custkey").groupBy("label", "prediction").agg(F.count("*").alias("n"))


@query("confusion_matrix", "SELECT d.quality AS truth, (len(regexp_extract_all(text, '[!#*$%&|<>]')) > 0.05 * n_chars)::INT AS noisy, count(*) AS n FROM documents JOIN labels d USING (doc_id) GROUP BY 1, 2")
def confusion_matrix(spark: SparkSession, d: str) -> DataFrame:
    noisy = (F.regexp_count("text", F.lit("[!#*$%&|<>]")) > 0.05 * F.col("n_chars")).cast("int")
    return table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id").groupBy(F.col("quality").alias("truth"), noisy.alias("noisy")).agg(F.count("*").alias("n"))


@query("naive_bayes_score", """WITH w AS (SELECT doc_id, lang, unnest(list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda x: x <> ''))) AS word FROM documents),
f AS (SELECT word FROM w GROUP BY word HAVING count(*) >= 200), n AS (SELECT word, count(*) FILTER (lang = 'en') AS a, count(*) FILTER (lang <> 'en') AS b FROM w GROUP BY word),
t AS (SELECT count(*) FILTER (lang = 'en') AS x, count(*) FILTER (lang <> 'en') AS y FROM documents)
SELECT doc_id, round(sum(ln((a + 1) / (x + 2)::DOUBLE) - ln((b + 1) / (y + 2)::DOUBLE)), 5) AS score FROM w JOIN f USING (word) JOIN n USING (word), t GROUP BY doc_id""")
def naive_bayes_score(spark: SparkSession, d: str) -> DataFrame:
    """A readable comparator: log-odds of English by the words of 200 documents or more."""
    own = text_topics.words(spark, d)
    n = own.groupBy("word").agg(F.count_if(F.col("lang") == "en").alias("a"), F.count_if(F.col("lang") != "en").alias("b"), F.count("*").alias("df")).where("df >= 200")
    t = table(spark, d, "documents").agg(F.count_if(F.col("lang") == "en").alias("x"), F.count_if(F.col("lang") != "en").alias("y"))
    return own.join(n, "word").join(t, how="cross").groupBy("doc_id").agg(F.round(F.sum(F.log((F.col("a") + 1) / (F.col("x") + 2)) - F.log((F.col("b") + 1) / (F.col("y") + 2))), 5).alias("score"))


_CONV = "floor(a.p_retailprice) * 0.25 + floor(b.p_retailprice) * -0.5 + floor(c.p_retailprice) * 1.0"


@query("conv_refine_equal", f"""WITH p AS (SELECT p_partkey, p_retailprice FROM part WHERE p_partkey IS NOT NULL AND p_retailprice IS NOT NULL)
SELECT a.p_partkey AS i, ({_CONV})::DOUBLE AS coarse, ({_CONV})::DOUBLE AS fine FROM p a JOIN p b ON b.p_partkey = a.p_partkey + 1 JOIN p c ON c.p_partkey = a.p_partkey + 2""")
def conv_refine_equal(spark: SparkSession, d: str) -> DataFrame:
    """A convolution over the parts' prices in order of their keys, as affine steps, and refined into products and sums."""
    price = cut(table(spark, d, "part").where("p_partkey is not null and p_retailprice is not null").select(F.col("p_partkey").alias("i"), F.floor("p_retailprice").cast("double").alias("value")))
    weights = spark.createDataFrame([(k, w) for k, w in enumerate((0.25, -0.5, 1.0))], "k long, w double")
    # vertices of part i: the price 16 * i, the output 16 * i + 1, products 16 * i + 2 + k; parameters are below 0
    reach = cut(price.join(F.broadcast(weights), how="cross").select((F.col("i") - F.col("k")).alias("i"), "k", "w"))
    whole = cut(reach.groupBy("i").count().where("count = 3").select("i"))
    taps = cut(reach.join(whole, "i"))
    i, k = F.col("i") * 16, F.col("k")
    src, product, output = i + 16 * k, i + 2 + k, i + 1

    def rows(df: DataFrame, layout, **values) -> DataFrame:
        fixed = {"graph_id": F.lit("conv"), "pos": F.lit(0), "grp": F.lit(0), "coef": F.lit(1.0), "params": F.array().cast("array<double>"), "name": F.lit("")} | values
        return df.select(*[fixed[f.name].cast(f.dataType).alias(f.name) for f in layout])

    inputs = rows(price, VERTEX, vid=i, sub=F.lit("Input"), value=F.col("value"), level=F.lit(0)).unionByName(rows(weights, VERTEX, vid=-1 - k, sub=F.lit("Parameter"), value=F.col("w"), level=F.lit(0)))
    outs = lambda level: rows(whole, VERTEX, vid=output, sub=F.lit("Output"), value=F.lit(None), level=F.lit(level))
    step = lambda df, out, op, level, missing: rows(df, STEP, op_id=out, op=F.lit(op), out_vid=out, level=F.lit(level), missing=F.lit(missing))
    edge = lambda out, src, pos, level, coef: rows(taps, OPERAND, eid=out * 32 + pos, op_id=out, out_vid=out, src=src, pos=pos, coef=coef, level=F.lit(level))
    coarse = Graph(step(whole, output, "Affine", 1, "neutral"), edge(output, src, k, 1, F.col("w")), inputs.unionByName(outs(1)), 1)
    muls = edge(product, src, F.lit(0), 1, F.lit(1.0)).unionByName(edge(product, -1 - k, F.lit(1), 1, F.lit(1.0)))
    fine = Graph(step(taps, product, "Mul", 1, "annihilate").unionByName(step(whole, output, "Sum", 2, "neutral")), muls.unionByName(edge(output, product, k, 2, F.lit(1.0))), inputs.unionByName(rows(taps, VERTEX, vid=product, sub=F.lit("Derived"), value=F.lit(None), level=F.lit(1))).unionByName(outs(2)), 2)
    one = lambda g, c: evaluate(g).where("vid >= 0 and vid % 16 = 1").select(((F.col("vid") - 1) / 16).cast("long").alias("i"), F.col("value").alias(c))
    return one(coarse, "coarse").join(one(fine, "fine"), "i")


# --- k-means and deletion --------------------------------------------------------------------------------------------------


def _line(spark: SparkSession) -> KMeansLog:
    pts = spark.createDataFrame([(i + 1, [float(v)]) for i, v in enumerate((0, 1, 3, 4, 9))], "pid long, v array<double>")
    return KMeansLog.fit(pts, spark.createDataFrame([(0, [0.0]), (1, [6.0])], "c int, vec array<double>"))


def _ids(spark: SparkSession, *ids: int) -> DataFrame:
    return spark.createDataFrame([(i,) for i in ids], "pid long")


def _kmeans_sql(k: int, iters: int, drop: str = "") -> str:
    """Lloyd's iterations written out: same quantised vectors, same ties."""
    q = "list_transform(embedding, lambda x: floor(x::DOUBLE * 1024) / 1024)"
    out = [f"q AS (SELECT vec_id AS pid, {q} AS v FROM embeddings), p AS (SELECT * FROM q WHERE true {drop}), c1 AS (SELECT (row_number() OVER (ORDER BY pid) - 1)::INT AS c, v AS vec FROM q ORDER BY pid LIMIT {k})"]
    for i in range(1, iters + 1):
        out.append(f"a{i} AS (SELECT pid, any_value(v) AS v, arg_min(c, (dist, c)) AS c FROM (SELECT pid, v, c, list_sum([(v[j] - vec[j]) * (v[j] - vec[j]) FOR j IN range(1, 65)]) AS dist FROM p, c{i}) GROUP BY pid)")
        out.append(f"c{i + 1} AS (SELECT o.c, coalesce(m.vec, o.vec) AS vec FROM c{i} o LEFT JOIN (SELECT c, list(s ORDER BY j) AS vec FROM (SELECT c, j, sum(v[j]) / count(*) AS s FROM a{i}, range(1, 65) r(j) GROUP BY c, j) GROUP BY c) m ON o.c = m.c)")
    return "WITH " + ", ".join(out) + " " + " UNION ALL ".join(f"SELECT {i}::INT AS iter, pid, c FROM a{i}" for i in range(1, iters + 1))


_K, _T = 5, 3


def _km(spark: SparkSession, d: str) -> tuple[DataFrame, KMeansLog]:
    return vectors.fitted(spark, d, None, _K, _T)


query("kmeans_fit", _kmeans_sql(_K, _T))(lambda spark, d: _km(spark, d)[1].assignments())
query("kmeans_delete", _kmeans_sql(_K, _T, "AND pid <> 17"))(lambda spark, d: delete_points(_km(spark, d)[1], _ids(spark, 17), _T).log.assignments())
query("kmeans_delete_batch", _kmeans_sql(_K, _T, "AND pid NOT IN (0, 3, 17, 40, 41)"))(lambda spark, d: delete_points(_km(spark, d)[1], _ids(spark, 0, 3, 17, 40, 41), _T).log.assignments())


@query("kmeans_retrain", _kmeans_sql(_K, _T, "AND pid <> 17"))
def kmeans_retrain(spark: SparkSession, d: str) -> DataFrame:
    pts, log = _km(spark, d)
    return KMeansLog.fit(pts.where("pid <> 17"), log.centroids[0], _T).assignments()


@query("kmeans_delete_diff", "SELECT 0::BIGINT AS differing")
def kmeans_delete_diff(spark: SparkSession, d: str) -> DataFrame:
    """Rows by which deletion and retraining differ."""
    a, b = kmeans_delete_toy(spark, d), KMeansLog.fit(_line(spark).assigns[0].select("pid", "v").where("pid <> 5"), _line(spark).centroids[0]).assignments()
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differing"))


@query("kmeans_delete_toy", _values([(1, 1, 0), (1, 2, 0), (1, 3, 0), (1, 4, 1), (2, 1, 0), (2, 2, 0), (2, 3, 1), (2, 4, 1), (3, 1, 0), (3, 2, 0), (3, 3, 1), (3, 4, 1)], "iter, pid, c", "iter::INT AS iter, pid::BIGINT AS pid, c::INT AS c"))
def kmeans_delete_toy(spark: SparkSession, d: str) -> DataFrame:
    """Deletion changes an assignment and lengthens the run from two iterations to three."""
    return delete_points(_line(spark), _ids(spark, 5)).log.assignments()


_WORK = "iter long, touched_centroids long, compared_with_all long, left_the_log long, distances long"


@query("kmeans_delete_work")
def kmeans_delete_work(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame(delete_points(_km(spark, d)[1], _ids(spark, 17), _T).work, _WORK)


# the first deletion on the line: iteration 1 is the log's without the point; then centroid 1 is touched, whose points compare with both
query("kmeans_delete_work_toy", "SELECT 1::BIGINT AS iter, 0::BIGINT AS touched_centroids, 0::BIGINT AS distances UNION ALL SELECT 2, 1, 1 * 2 + 3 * 1 UNION ALL SELECT 3, 2, 4 * 2")(lambda spark, d: spark.createDataFrame(delete_points(_line(spark), _ids(spark, 5)).work, _WORK).select("iter", "touched_centroids", "distances"))


# --- measures --------------------------------------------------------------------------------------------------------------

query("trace_sizes", f"WITH RECURSIVE {_O}, r(root, vid) AS (VALUES (10, 10), (11, 11) UNION SELECT root, src FROM o JOIN r ON out_vid = vid) SELECT root::BIGINT AS root, count(*) AS n FROM r GROUP BY root")(lambda spark, d: trace.backward_trace(toys.two_output(spark), toys.out(spark, "toy", 10, 11)).groupBy("root").agg(F.count("*").alias("n")))
query("work_units", _values([("rerun", 18, 33), ("fast", 8, 15), ("delta", 8, 10)], "engine, steps, operands", "engine, steps::BIGINT AS steps, operands::BIGINT AS operands"))(lambda spark, d: work_units(*_toy(spark), _samples(spark, [(1, 1, 4.0), (2, 2, 0.5), (3, 3, 2.0)])))


def _ranked(spark: SparkSession, ranks: list[tuple[int, int]]) -> DataFrame:
    return spark.createDataFrame([(v, r, 1.0 / r) for v, r in ranks], "vid long, rank int, score double")


_R1, _R2 = [(1, 1), (2, 2), (3, 3), (4, 4), (5, 5)], [(1, 1), (2, 2), (4, 3), (3, 4), (6, 5)]
query("topk_overlap", "SELECT 3::INT AS k, 2::BIGINT AS shared, round(2 / 3.0, 6)::DOUBLE AS share, 0.5::DOUBLE AS jaccard, 2::BIGINT AS prefix")(lambda spark, d: x.topk_overlap(_ranked(spark, _R1), _ranked(spark, _R2), 3).select("k", "shared", F.round("share", 6).alias("share"), "jaccard", "prefix"))
query("rank_correlation", "SELECT round(4 / 6.0, 6)::DOUBLE AS tau, 0.8::DOUBLE AS rho")(lambda spark, d: x.rank_correlation(_ranked(spark, _R1), _ranked(spark, _R2)).select(F.round("tau", 6).alias("tau"), F.round("rho", 6).alias("rho")))
query("influence_histogram", "SELECT 0.5::DOUBLE AS threshold, 2::BIGINT AS n UNION ALL SELECT 0.1, 3")(lambda spark, d: x.influence_histogram(x.ice(*_toy(spark), "offset"), (0.5, 0.1)))


@query("growth_fit", "SELECT round(regr_slope(ln(o), ln(n)), 4) AS power FROM (SELECT n::DOUBLE AS n, (n * 4 + 4 + 12)::DOUBLE AS o FROM (VALUES (16), (64), (256)) t(n))")
def growth_fit(spark: SparkSession, d: str) -> DataFrame:
    """Growth of the log with the number of inputs, as a power."""
    rows = []
    for n in (16, 64, 256):
        g = Mlp.dyadic([n, 4, 3]).log(spark, [0.5] * n)
        rows.append(g.operands.agg(F.count("*").cast("double").alias("o")).select(F.lit(float(n)).alias("n"), "o"))
    return reduce(DataFrame.unionByName, rows).agg(F.round(F.regr_slope(F.log("o"), F.log("n")), 4).alias("power"))


# --- workloads -------------------------------------------------------------------------------------------------------------

_CREDIT_SHAPE = [46, 8, 3]
_trained: dict[tuple[str, str], Mlp] = {}
_scaled: dict[tuple[str, str], DataFrame] = {}


def credit_scaled(spark: SparkSession, d: str) -> DataFrame:
    """The scaled features, written once per session and tables: training passes over them again and again, and each would join and
    shuffle all lines anew.  The unscaled ones are written before their bounds are taken, for the same reason."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _scaled:
        _scaled[key] = cut(credit.scaled(spark, d, cut))
    return _scaled[key]


def credit_rows(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.ml.functions import array_to_vector

    return credit_scaled(spark, d).join(credit.target(spark, d), "c_custkey").select("c_custkey", "f", array_to_vector("f").alias("features"), F.col("class").cast("double").alias("label"))


def credit_network(spark: SparkSession, d: str) -> Mlp:
    """The trained network, once per session and tables: its weights are of a size that the shape fixes."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _trained:
        _trained[key] = Mlp.fit(credit_rows(spark, d), _CREDIT_SHAPE, 30)
    return _trained[key]


def _poor_row(spark: SparkSession, d: str) -> list[float]:
    """Features of the poorest-class customer with the smallest key."""
    poor = credit.target(spark, d).where("class = 0").agg(F.min("c_custkey").alias("c_custkey"))
    return list(credit_scaled(spark, d).join(poor, "c_custkey").first()["f"])


def _credit_graph(spark: SparkSession, d: str) -> tuple[Graph, DataFrame, list[float]]:
    """The trained network's graph of one customer of the poorest class; the explained output is the class it finds likeliest."""
    row = _poor_row(spark, d)
    g = credit_network(spark, d).log(spark, row, softmax=True)
    best = g.vertices.where("sub = 'Output'").orderBy(F.desc("value"), "vid").first()["vid"]
    return g, toys.out(spark, "mlp", best), row


@query("ice_influence")
def ice_influence(spark: SparkSession, d: str) -> DataFrame:
    """Flagship: influence of each of 46 features on the likeliest class that a trained network finds for a customer, from the log alone."""
    g, out, _ = _credit_graph(spark, d)
    return x.ice(g, out, "flip", engine="local").select("vid", "name", F.round("score", 9).alias("score"), F.round("score_norm", 9).alias("score_norm"), "rank")


@query("ice_mlp_rerun")
def ice_mlp_rerun(spark: SparkSession, d: str) -> DataFrame:
    """The baseline: the same influences by running the network again for every change; no graph."""
    g, out, row = _credit_graph(spark, d)
    mlp = credit_network(spark, d)
    best = int(g.vertices.join(out, ["graph_id", "vid"]).first()["name"][1:])
    flips = spark.createDataFrame([(i + 1, row[:i] + [1 - row[i]] + row[i + 1 :]) for i in range(len(row))] + [(0, row)], "vid long, f array<double>")
    got = mlp.infer(flips, "vid", "f", softmax=True).where(F.col("out_idx") == best)
    base = got.where("vid = 0").select(F.col("value").alias("base"))
    return got.where("vid > 0").join(base, how="cross").select("vid", F.round(F.col("value") - F.col("base"), 9).alias("score"))


query("w3_features", "SELECT c_custkey, (c_mktsegment = (SELECT min(c_mktsegment) FROM customer))::INT::DOUBLE AS f01, coalesce(n, 0)::DOUBLE AS f24, coalesce(t, 0)::DOUBLE AS f25 FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n, sum(o_totalprice::DECIMAL(18,4))::DOUBLE AS t FROM orders GROUP BY 1) ON c_custkey = o_custkey")(lambda spark, d: credit.features(spark, d).select("c_custkey", "f01", "f24", "f25"))
query("w3_target", "SELECT c_custkey, ntile(3) OVER (ORDER BY c_acctbal, c_custkey) - 1 AS class FROM customer")(lambda spark, d: credit.target(spark, d))
query("w3_scaled", "WITH f AS (SELECT c_custkey, coalesce(n, 0)::DOUBLE AS n FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON c_custkey = o_custkey) SELECT c_custkey, floor((n - (SELECT min(n) FROM f)) / ((SELECT max(n) FROM f) - (SELECT min(n) FROM f)) * 16) / 16 AS orders, 46::BIGINT AS width FROM f")(lambda spark, d: credit.scaled(spark, d).select("c_custkey", F.element_at("f", 24).alias("orders"), F.size("f").cast("long").alias("width")))


@query("w3_top6")
def w3_top6(spark: SparkSession, d: str) -> DataFrame:
    return ice_influence(spark, d).where("rank <= 6")


def _slim_ice(spark: SparkSession, d: str) -> tuple[Graph, DataFrame, DataFrame]:
    """Influences on the graph with half of its edges removed, least important first, as far as it stays (0.1, 0.1)-close."""
    g, out, _ = _credit_graph(spark, d)
    return g, out, x.ranked(g, kernel.ice_graphs(g, out, keep=0.5, eps=_NEAR[0], lam=_NEAR[1], k=10), "ice")


@query("w3_slim_rounds")
def w3_slim_rounds(spark: SparkSession, d: str) -> DataFrame:
    """Rounds of that search: edges left of all, losses, whether the round was accepted."""
    g, out, _ = _credit_graph(spark, d)
    full = trace.traced(g, out).operands.agg(F.count("*").alias("full"))
    return kernel.slim_logs(g, out, *_NEAR, k=10, target=0.5).join(full, how="cross").select("round", "edges", "full", F.round("loss_output", 6).alias("loss_output"), F.round("loss_gradient", 6).alias("loss_gradient"), "accepted")


@query("w3_top6_slim")
def w3_top6_slim(spark: SparkSession, d: str) -> DataFrame:
    return _slim_ice(spark, d)[2].where("rank <= 6").select("vid", "name", F.round("score_norm", 9).alias("score_norm"), "rank")


@query("w3_overlap")
def w3_overlap(spark: SparkSession, d: str) -> DataFrame:
    g, out, slim = _slim_ice(spark, d)
    return x.topk_overlap(x.ranked(g, kernel.ice_graphs(g, out), "ice"), slim, 6)


_DEPTHS = (2, 4, 6, 8, 10)


@query("w3_graph_growth", " UNION ALL ".join(f"SELECT {n}::INT AS layers, {46 * 16 + (n - 2) * 256 + 48 + 16 * (n - 1)}::BIGINT AS operands" for n in _DEPTHS))
def w3_graph_growth(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for n in _DEPTHS:
        g = Mlp.dyadic([46] + [16] * (n - 1) + [3]).log(spark, [0.5] * 46)
        rows.append(g.operands.agg(F.count("*").alias("operands")).select(F.lit(n).alias("layers"), "operands"))
    return reduce(DataFrame.unionByName, rows)


@query("w3_wide_storage", " UNION ALL ".join(f"SELECT {n}::INT AS layers, {(edges := 46 * 1024 + (n - 2) * 1024 * 1024 + 1024 * 3) + 1024 * (n - 1)}::BIGINT AS operands, {edges * 8}::BIGINT AS parameter_bytes, {(edges + 1024 * (n - 1)) * 8}::BIGINT AS derivative_bytes" for n in _DEPTHS))
def w3_wide_storage(spark: SparkSession, d: str) -> DataFrame:
    """Operands, parameters and derivatives of networks 1024 wide, whose logs the cluster makes."""
    rows = []
    for n in _DEPTHS:
        own = dense_operands(spark, [46] + [1024] * (n - 1) + [3])
        rows.append(own.agg(F.count("*").alias("operands"), (8 * F.count_if(F.col("level") % 2 == 1)).alias("parameter_bytes"), (8 * F.count("*")).alias("derivative_bytes")).select(F.lit(n).alias("layers"), "operands", "parameter_bytes", "derivative_bytes"))
    return reduce(DataFrame.unionByName, rows)


@query("w3_maintenance")
def w3_maintenance(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of a pass through networks 1024 wide without a log, with the coarse and with the fine one (best of three)."""
    import time

    rows, x0 = [], np.array([_poor_row(spark, d)])
    for n in _DEPTHS:
        rnd = np.random.default_rng(n)
        shape = [46] + [1024] * (n - 1) + [3]
        net = Mlp([(rnd.standard_normal((a, b)) / np.sqrt(a), np.zeros(b)) for a, b in zip(shape, shape[1:])])
        best = {}
        for way, run in (("off", lambda: net.forward(x0)), ("coarse", lambda: net.forward_logged(x0)), ("fine", lambda: net.forward_logged(x0, True))):
            took = []
            for _ in range(3):
                began = time.perf_counter()
                run()
                took.append(time.perf_counter() - began)
            best[way] = min(took)
        rows += [(n, way, s, 100 * (s / best["off"] - 1)) for way, s in best.items()]
    return spark.createDataFrame(rows, "layers int, provenance string, seconds double, overhead_percent double")


@query("w3_ice_depth")
def w3_ice_depth(spark: SparkSession, d: str) -> DataFrame:
    """Influences on ever deeper networks by every way, with the seconds of the searches: on a dense network what-ifs save little."""
    from derivex.workloads.networks import WAYS, explained

    row, graphs = _poor_row(spark, d), []
    for n in _DEPTHS:
        graphs.append(Mlp.dyadic([46] + [16] * (n - 1) + [3]).log(spark, row, f"depth{n:02d}"))
    g = union(graphs)
    outs = g.vertices.where("sub = 'Output'").groupBy("graph_id").agg(F.max("vid").alias("vid"))
    return kernel.per_graph(g, outs, lambda local, name, o: [(name, *r) for r in explained(local, o, None, *_NEAR)], f"graph_id string, {WAYS}")


_TOK = "unnest(list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda x: x <> '')))"
query("w2_word_evidence", f"WITH w AS (SELECT doc_id, {_TOK} AS word FROM documents) SELECT doc_id, word FROM w WHERE word IN (SELECT word FROM w GROUP BY word HAVING count(*) >= 20)")(lambda spark, d: text_topics.word_evidence(spark, d))
query("w2_link_evidence", "SELECT src, dst FROM (SELECT doc_id AS src, unnest([lead(doc_id, 1) OVER w, lead(doc_id, 2) OVER w]) AS dst FROM documents WINDOW w AS (PARTITION BY source ORDER BY doc_id)) WHERE dst IS NOT NULL")(lambda spark, d: text_topics.link_evidence(spark, d))
query("w2_rule_weights", f"""WITH w AS (SELECT doc_id, lang, {_TOK} AS word FROM documents), n AS (SELECT lang, count(*) AS docs FROM documents WHERE lang IN ('de','en','es','fr') GROUP BY lang),
df AS (SELECT word, count(*) AS df FROM w GROUP BY word HAVING count(*) >= 20), b AS (SELECT word, lang, count(*) AS n FROM w GROUP BY word, lang)
SELECT df.word AS word, n.lang AS lang, round(ln(((coalesce(b.n, 0) + 1) / (docs + 2)::DOUBLE) / ((df - coalesce(b.n, 0) + 1) / ((SELECT sum(docs) FROM n) - docs + 2)::DOUBLE)) * 16) / 16 AS weight FROM df CROSS JOIN n LEFT JOIN b ON b.word = df.word AND b.lang = n.lang""")(lambda spark, d: text_topics.rule_weights(spark, d))


@query("w2_sample_mix", "SELECT 'link' AS kind, 30::BIGINT AS n UNION ALL SELECT 'word', 70")
def w2_sample_mix(spark: SparkSession, d: str) -> DataFrame:
    return text_topics.evidence_sample(spark, d, 100).groupBy("kind").agg(F.count("*").alias("n"))


@query("w2_topic_marginals")
def w2_topic_marginals(spark: SparkSession, d: str) -> DataFrame:
    fg, names = text_topics.network(spark, d, 100)
    return propagate(fg, 4).join(names.where("kind = 'topic'"), "node").select(F.col("id1").alias("doc_id"), F.round("p1", 6).alias("p1"))


_CT = "list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda x: x <> '')"
query("w1_evidence_question", f"SELECT case_id, i::BIGINT AS i, t[i] AS x, t[i + 1] AS r, t[i + 2] AS y FROM (SELECT conv_id AS case_id, list_filter(regexp_split_to_array(lower(arg_min(text, turn)), '[^\\p{{L}}]+'), lambda x: x <> '') AS t FROM conversations WHERE role = 'user' GROUP BY conv_id), range(1, 4) q(i) WHERE i + 2 <= len(t)")(lambda spark, d: qa_cases.evidence_question(spark, d))
query("w1_word_prior", f"WITH c AS (SELECT conv_id AS case_id, word, count(*) AS n FROM (SELECT conv_id, unnest({_CT}) AS word FROM conversations WHERE role = 'assistant') GROUP BY 1, 2) SELECT case_id, word, n / max(n) OVER (PARTITION BY case_id)::DOUBLE AS prior FROM c QUALIFY row_number() OVER (PARTITION BY case_id ORDER BY n DESC, encode(word)) <= 10")(lambda spark, d: qa_cases.word_prior(spark, d))
query("w1_picture_item", f"""WITH a AS (SELECT DISTINCT conv_id AS case_id, unnest({_CT}) AS w FROM conversations), b AS (SELECT DISTINCT item_id, unnest({_CT}) AS w FROM benchmark)
SELECT case_id, arg_min(item_id, (-n, item_id)) AS item_id FROM (SELECT case_id, item_id, count(*) AS n FROM a JOIN b USING (w) GROUP BY 1, 2) GROUP BY 1""")(lambda spark, d: qa_cases.picture_item(spark, d))
query("w1_evidence_picture")(lambda spark, d: qa_cases.evidence_picture(spark, d))
query("w1_word_sim")(lambda spark, d: qa_cases.case_similarities(spark, d))
query("w1_ground")(lambda spark, d: qa_cases.ground_rule1(spark, d).groupBy("case_id").agg(F.count("*").alias("groundings"), F.round(F.avg("truth"), 6).alias("mean_truth")))
query("ground_rules")(lambda spark, d: qa_cases.ground_rule3(spark, d).groupBy("case_id").agg(F.count("*").alias("groundings")))
query("soft_ground")(lambda spark, d: qa_cases.ground_rule3(spark, d, "soft").groupBy("case_id").agg(F.round(F.sum("truth"), 6).alias("truth")))


@query("rank_stability")
def rank_stability(spark: SparkSession, d: str) -> DataFrame:
    """Ranks of the full graph's top inputs as edges go: on 75, 50 and 25 per cent of the edges."""
    g, out, _ = _credit_graph(spark, d)
    full = x.ranked(g, kernel.ice_graphs(g, out), "ice").where("rank <= 8").select("vid", F.col("rank").alias("was"))
    rows = []
    for keep in (0.75, 0.5, 0.25):
        small = x.ranked(g, kernel.ice_graphs(g, out, keep=keep, k=10), "ice").select("vid", F.col("rank").alias("now"))
        rows.append(full.join(small, "vid", "left").select(F.lit(keep).alias("kept"), "was", F.coalesce("now", F.lit(99)).cast("int").alias("now")))
    return reduce(DataFrame.unionByName, rows)


query("w4_assign", _kmeans_sql(10, 1))(lambda spark, d: vectors.fitted(spark, d, None, 10, 1)[1].assignments())


query("w4_delete", f"SELECT iter, c, count(*) AS n FROM ({_kmeans_sql(10, 4, 'AND pid <> 33')}) GROUP BY iter, c")(lambda spark, d: delete_points(vectors.fitted(spark, d, None, 10, 4)[1], _ids(spark, 33), 4).log.assignments().groupBy("iter", "c").agg(F.count("*").alias("n")))


def _sweep(spark: SparkSession, d: str, cases: list[tuple[int, int]]) -> DataFrame:
    """Distances that deletion computes beside those that retraining computes, for n vectors and k clusters."""
    rows = []
    for n, k in cases:
        log = vectors.fitted(spark, d, n, k, 3)[1]
        done = delete_points(log, _ids(spark, 133), 3)
        rows.append((n, k, sum(w[4] for w in done.work), sum(sum(t.n.values()) for t in done.log.totals) * k))
    return spark.createDataFrame(rows, "n long, k long, refreshed long, retrained long")


query("w4_n_sweep")(lambda spark, d: _sweep(spark, d, [(n, 10) for n in (500, 1000, 2000)]))
query("w4_k_sweep")(lambda spark, d: _sweep(spark, d, [(2000, k) for k in (10, 50, 100)]))
