"""The task-local kernel against the set-oriented forms and the worked example."""

from derivex.approx import search
from derivex.graph.model import union
from derivex.infer import gradient, kernel
from derivex.workloads import toys


def test_slimming_and_contributions_by_hand(spark):
    g, out = toys.two_output(spark), toys.out(spark)
    rows = kernel.per_graph(g, out, lambda x, n, o: [(e, float(x.traced(o).gradients(o, {}, 1)[0][e][0]), c) for e, c in x.traced(o).contributions(o).items()], "eid long, der double, con double").collect()
    assert sorted((r.eid, r.der, r.con) for r in rows) == [(1, 0.5, 1), (2, 2, 1), (3, -1, -3), (4, 3, -3), (5, 4, 4), (6, 1, 1), (7, 1, -3), (10, 1, -2), (11, 1, 4)]
    assert sorted(r.eid for r in kernel.slim_graphs(g, out, 1.0, 0.5).collect()) == [3, 4, 5, 7, 10, 11]
    first = kernel.slim_logs(g, out, 1.0, 0.5).orderBy("round").first()
    assert (first.edges, first.loss_output, first.loss_gradient, first.accepted) == (6, 1.0, 0.5, True)
    assert sorted(r.eid for r in kernel.slim_graphs(g, out, 0.0, 0.0).collect()) == [1, 2, 3, 4, 5, 6, 7, 10, 11]


def test_kernel_equals_set_oriented(spark):
    g = union([toys.random_graph(spark, s, 8) for s in (3, 4)])
    out = toys.last_output(g)
    want = {}
    for o in out.collect():
        one = spark.createDataFrame([(o.graph_id, o.vid)], "graph_id string, vid long")
        for r in gradient.importance(g, one).collect():
            want[r.graph_id, r.eid] = (round(r.der, 9), round(r.con, 9))
    rows = kernel.per_graph(g, out, lambda x, n, o: [(n, e, float(x.traced(o).gradients(o, {}, 1)[0][e][0]), c) for e, c in x.traced(o).contributions(o).items()], "graph_id string, eid long, der double, con double").collect()
    assert {(r.graph_id, r.eid): (round(r.der, 9), round(r.con, 9)) for r in rows} == want
