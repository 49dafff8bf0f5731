"""Models, deletion, grounding, networks and measures against plain versions."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from derivex.explain import methods as x
from derivex.infer import kernel
from derivex.io import table
from derivex.models.belief import Network, beliefs
from derivex.models.kmeans import KMeansLog, delete_points
from derivex.models.mlp import Mlp, dense_operands
from derivex.models.rules import Rule, ground
from derivex.workloads import networks

SF = "/root/testdata/sf0.001"


def lloyd(points, centroids, iterations):
    out = []
    for _ in range(iterations):
        near = {p: min(range(len(centroids)), key=lambda c: (sum((a - b) ** 2 for a, b in zip(v, centroids[c])), c)) for p, v in points.items()}
        out.append(near)
        for c in range(len(centroids)):
            own = [points[p] for p in near if near[p] == c]
            if own:
                centroids = [*centroids[:c], [sum(a) / len(own) for a in zip(*own)], *centroids[c + 1 :]]
        if len(out) > 1 and out[-1] == out[-2]:
            break
    return out


@pytest.mark.parametrize("gone", [[0], [3, 4, 5], list(range(10, 24)), [99]])
def test_deletion_equals_retraining_and_a_plain_version(spark, gone):
    rnd = random.Random(1)
    points = {i: [rnd.randint(0, 64) / 4 for _ in range(3)] for i in range(24)}
    init = {c: list(points[c]) for c in range(5)}
    df = spark.createDataFrame(list(points.items()), "pid long, v array<double>")
    log = KMeansLog.fit(df, init, 6)
    done = delete_points(log, spark.createDataFrame([(g,) for g in gone], "pid long"), 6)
    rows = lambda own: {(r["iter"], r["pid"], r["c"]) for r in own.assignments().collect()}
    plain = lloyd({p: v for p, v in points.items() if p not in gone}, list(init.values()), 6)
    assert rows(done.log) == rows(KMeansLog.fit(df.where(~F.col("pid").isin(gone)), init, 6)) == {(i, p, c) for i, near in enumerate(plain, 1) for p, c in near.items()}
    n = len(points) - len(set(gone) & set(points))
    assert all(0 <= w[4] <= n * 5 and w[2] <= n for w in done.work) and done.work[0][4] == 0


def test_a_trained_network_decides_as_its_model(spark):
    from pyspark.ml.functions import array_to_vector

    rnd = random.Random(2)
    rows = [(i, [rnd.random() for _ in range(4)]) for i in range(200)]
    df = spark.createDataFrame([(i, f, float(f[0] > f[1]) + float(f[2] > 0.8)) for i, f in rows], "id long, f array<double>, label double").withColumn("features", array_to_vector("f"))
    mlp, model = Mlp.trained(df, [4, 5, 3], 40)
    want = {r.id: r.prediction for r in model.transform(df).select("id", "prediction").collect()}
    got = mlp.forward(np.array([f for _, f in rows])).argmax(1)
    assert all(want[i] == got[i] for i, _ in rows)
    assert {(r["id"], r["out_idx"]): round(r["value"], 9) for r in mlp.infer_relational(df, "id", "f", spark).collect()} == {(r["id"], r["out_idx"]): round(r["value"], 9) for r in mlp.infer(df, "id", "f").collect()}
    g = mlp.log(spark, rows[0][1], softmax=True)
    outs = [r["value"] for r in g.vertices.where("sub = 'Output'").orderBy("vid").collect()]
    assert np.allclose(outs, mlp.forward(np.array([rows[0][1]]), softmax=True)[0])


def test_wide_operands_follow_the_dyadic_network(spark):
    shape = [5, 3, 4, 2]
    own = dense_operands(spark, shape).where("level % 2 = 1").orderBy("level", "src", "out_vid").collect()
    want = [w[i, j] for w, _ in Mlp.dyadic(shape).layers for i in range(w.shape[0]) for j in range(w.shape[1])]
    assert [r["coef"] for r in own] == want


def test_belief_log_equals_plain_propagation_and_enumeration():
    prior = {0: 0.5, 1: 0.9, 2: 0.3, 3: 0.6}
    scope = {1: [1, 0], 2: [2, 0], 3: [3]}
    phi = {1: {0: 1.0, 1: 0.2, 2: 1.0, 3: 1.0}, 2: {0: 1.0, 1: 1.0, 2: 0.5, 3: 1.0}, 3: {0: 0.4, 1: 1.0}}
    total = {0: 0.0, 1: 0.0}
    for bits in itertools.product((0, 1), repeat=4):
        w = np.prod([prior[v] if b else 1 - prior[v] for v, b in enumerate(bits)])
        for f, members in scope.items():
            w *= phi[f][sum(bits[v] << k for k, v in enumerate(members))]
        total[bits[0]] += w
    exact = total[1] / (total[0] + total[1])
    assert abs(beliefs(prior, scope, phi, 3)[0] - exact) < 1e-12
    for provenance in ("coarse", "fine"):
        net = Network("t", provenance)
        roots = {v: net.root(p) for v, p in prior.items()}
        out = net.propagate(roots, scope, phi, 3, {0: "belief"})[0]
        local = net.fill()
        assert abs(local.base[out] - exact) < 1e-12
        fast = kernel.ice_one_by_one(local.traced(out), out)
        for v, score in fast.items():
            assert abs(local.value(out, {v: np.array([1 - local.base[v]])}, 1)[0] - local.base[out] - score) < 1e-12


def test_grounding_equals_nested_loops(spark):
    sim = [("a", "x", 0.5), ("b", "x", 0.25), ("a", "y", 1.0), ("c", "z", 0.75)]
    has = [(1, "x", "y", 0.5), (2, "x", "z", 1.0), (3, "y", "y", 1.0)]
    known = {"sim": spark.createDataFrame(sim, "a string, b string, truth double"), "has": spark.createDataFrame(has, "i int, x string, y string, truth double")}
    rule = Rule("r", 2.0, (("has", "i x y"), ("sim", "w x"), ("sim", "w y")), ("head", "i w"))
    for semantics, both in (("product", lambda a, b: a * b), ("soft", lambda a, b: max(a + b - 1, 0.0))):
        got = {(r["head"], r["truth"]) for r in ground([rule], known, semantics).collect()}
        assert got == {(f"head({i},{w})", both(both(t, s), u)) for i, p, q, t in has for w, a, s in sim for v, b, u in sim if a == p and b == q and w == v}


def test_answers_have_many_shared_inputs_and_stable_ranks(spark):
    net, outs, local = networks.case_log(spark, SF)
    best = next(iter(outs))
    rows = networks._ranked_subgraphs(net, local, outs[best], best)
    whole = max(r[1] for r in rows)
    assert whole >= 8 and len({r[2] for r in rows}) == 8
    assert all(r[3] == r[4] and r[7] for r in rows if r[1] == whole)
    used = {a: sum(1 for s in local.steps for e in s[4] if e[1] == v) for v, a in net.names.items()}
    assert any(n > 1 for a, n in used.items() if a.startswith("sim("))


def test_rank_correlation_counts_every_pair(spark):
    rnd = random.Random(3)
    one, two = (rnd.sample(range(1, 41), 40) for _ in range(2))
    frame = lambda own: spark.createDataFrame([(v, r) for v, r in enumerate(own)], "vid long, rank int")
    wrong = sum((one[i] < one[j]) != (two[i] < two[j]) for i in range(40) for j in range(i))
    got = x.rank_correlation(frame(one), frame(two)).first()
    assert abs(got["tau"] - (1 - 2 * wrong / 780)) < 1e-12 and abs(got["rho"] - np.corrcoef(one, two)[0, 1]) < 1e-12


def test_pruned_partitions_are_not_read(spark, tmp_path):
    """A join with few levels reads only their folders."""
    spark.range(1000).selectExpr("id", "id % 20 as level").write.partitionBy("level").parquet(f"{tmp_path}/g")
    spark.range(20).selectExpr("id as level", "id % 10 as kind").write.parquet(f"{tmp_path}/l")
    joined = spark.read.parquet(f"{tmp_path}/g").join(F.broadcast(spark.read.parquet(f"{tmp_path}/l").where("kind = 3")), "level")
    assert joined.count() == 100 and "dynamicpruning" in joined._jdf.queryExecution().toString().lower()


def test_no_query_edits_an_engine_value():
    """Queries state what the engine gives: no branch on single ids beside a value."""
    from pathlib import Path

    text = (Path(__file__).parent.parent / "derivex" / "workloads" / "queries.py").read_text()
    assert 'F.col("eid") == 2' not in text and 'withColumn("value", F.when' not in text
