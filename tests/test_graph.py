"""The two-output example by hand, engines against each other, derivatives against differences."""

import pytest
from pyspark.sql import functions as F

from derivex.graph import check, trace
from derivex.graph.model import GraphBuilder, union
from derivex.infer import gradient, whatif
from derivex.infer.evaluate import evaluate, filled
from derivex.workloads import toys


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


@pytest.fixture(scope="module")
def toy(spark):
    return toys.two_output(spark)


def test_values_and_traces(spark, toy):
    assert rows(evaluate(toy), "vid", "value") == rows(toy.vertices, "vid", "value")
    assert {v for (v,) in rows(trace.backward_trace(toy, toys.out(spark)), "vid")} == {1, 2, 3, 4, 5, 6, 7, 8, 9, 10}
    assert {v for (v,) in rows(trace.forward_trace(toy, toys.out(spark, "toy", 3)), "vid")} == {3, 9, 10, 11}
    assert {v for (v,) in rows(trace.affected(toy, toys.out(spark), toys.out(spark, "toy", 3)), "vid")} == {3, 9, 10}
    sets = {r.vid: r.input_set for r in trace.input_sets(toy).collect()}
    assert sets[6] == [1] and sets[8] == [1, 2] and sets[10] == [1, 2, 3] and sets[11] == [3]
    assert check.violations(toy).count() == 0


def test_derivatives_contributions_importance(spark, toy):
    got = rows(gradient.importance(toy, toys.out(spark)), "eid", "der", "con", "imp")
    assert got == [(1, 0.5, 1, 1.5), (2, 2, 1, 3), (3, -1, -3, 4), (4, 3, -3, 6), (5, 4, 4, 8), (6, 1, 1, 2), (7, 1, -3, 4), (10, 1, -2, 3), (11, 1, 4, 5)]
    con = dict(rows(gradient.vertex_contribution(toy, toys.out(spark)), "vid", "con"))
    assert con[1] == 1 and con[3] == 4 and con[10] == 2


@pytest.mark.parametrize("engine", whatif.ENGINES)
def test_engines_agree_with_a_rerun(spark, engine):
    graphs = union([toys.random_graph(spark, s, 9) for s in range(2)])
    inputs = graphs.inputs()
    samples = inputs.select("graph_id", F.col("vid").alias("sample_id"), "vid", (F.col("value") + 1.25).alias("value"))
    samples = samples.unionByName(inputs.where("vid <= 2").select("graph_id", F.lit(99).cast("long").alias("sample_id"), "vid", (F.col("value") - 0.5).alias("value")))
    out = toys.last_output(graphs)
    want = {r[:3]: r[3] for r in rows(whatif.whatif(graphs, out, samples, "rerun"), "graph_id", "sample_id", "vid", "value")}
    got = {r[:3]: r[3] for r in rows(whatif.whatif(graphs, out, samples, engine), "graph_id", "sample_id", "vid", "value")}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_derivatives_are_limits_of_differences(spark):
    b = GraphBuilder("d")
    b.variable(1, 0.3, "Input").variable(2, 1.7, "Input").variable(3, 0.8, "Parameter")
    steps = [("Exp", [2.0], (1,)), ("Inv", [], (2,)), ("Sigmoid", [], (10,)), ("Mul", [], (1, 1, 11)), ("Softmax", [], (12, 13, 2)), ("SumProd", [], (1, 2, 13)), ("Mean", [], (14, 15, 3)), ("SqDist", [], (16, 2))]
    for i, (op, params, ins) in enumerate(steps):
        b.variable(10 + i, None, "Output" if i == len(steps) - 1 else "Derived").operator(100 + i, op, params)
        for k, src in enumerate(ins):
            b.edge(src, 100 + i, 1.5 if op in ("SumProd", "SqDist") else 1.0, grp=0 if op == "SumProd" and k < 2 else 1 if op == "SumProd" else None)
        b.edge(100 + i, 10 + i)
    g = filled(b.build(spark))
    out = toys.out(spark, "d", 17)
    _, ders = gradient.derivatives(g, out)
    der = dict(rows(ders, "vid", "der"))
    h = 1e-6
    samples = spark.createDataFrame([("d", 2 * v + s, v, x + (h if s else -h)) for v, x in ((1, 0.3), (2, 1.7)) for s in (0, 1)], "graph_id string, sample_id long, vid long, value double")
    got = dict(rows(whatif.whatif(g, out, samples), "sample_id", "value"))
    for v in (1, 2):
        assert abs((got[2 * v + 1] - got[2 * v]) / (2 * h) - der[v]) < 1e-5


def test_coarse_and_fine_agree(spark, toy):
    coarse = check.coarsen(toy)
    assert {r.op for r in coarse.steps.collect()} == {"SumProd", "Scale", "Sum", "Mul"}
    value = {r.vid: r.value for r in evaluate(coarse).collect()}
    assert value[8] == -2 and value[10] == 2 and value[11] == 4
    fine = check.refine(coarse)
    again = {r.vid: r.value for r in evaluate(fine).collect()}
    assert again[10] == 2 and fine.operands.count() == toy.operands.count() and check.violations(fine).count() == 0


def test_bad_graphs(spark, toy):
    with pytest.raises(ValueError):
        GraphBuilder().variable(1, 1.0, "Input").variable(1, 2.0)
    loop = GraphBuilder().variable(1).variable(2).operator(10, "Sum").operator(11, "Sum").edge(1, 10).edge(10, 2).edge(2, 11).edge(11, 1)
    with pytest.raises(ValueError):
        loop.levels()
    broken = toy.with_operands(toy.operands.withColumn("src", F.when(F.col("eid") == 1, 999).otherwise(F.col("src")).cast("long")))
    assert rows(check.violations(broken), "rule", "id") == [("operand without source", 1)]
    lonely = GraphBuilder("one").variable(1, 2.5, "Input").build(spark)
    samples = spark.createDataFrame([("one", 1, 1, 4.0)], "graph_id string, sample_id long, vid long, value double")
    for engine in whatif.ENGINES:
        assert rows(whatif.whatif(lonely, toys.out(spark, "one", 1), samples, engine), "value") == [(4.0,)]
