import os

import duckdb
import pytest

from derivex.catalogue import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"
TABLES = {"approximation_archetypes": "lineitem", "adjacent_known": "lineitem", "closeness_point": "supplier", "closeness_radius": "supplier", "conv_refine_equal": "part"}


@pytest.mark.parametrize("name", [x for x in TABLES if x != "conv_refine_equal"])
def test_given_tables_are_read_by_spark(spark, name):
    assert f"{TABLES[name]}.parquet" in {os.path.basename(f) for f in QUERIES[name](spark, SF).inputFiles()}


@pytest.mark.parametrize("name", [x for x in TABLES if x != "closeness_radius"])
def test_rows_are_those_of_sql(spark, name):
    c = duckdb.connect()
    for t in ("lineitem", "part", "supplier"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = QUERIES[name](spark, SF)
    want = sorted(c.execute(f"SELECT {', '.join(df.columns)} FROM ({ORACLES[name]})").fetchall())
    assert len(want) >= 4 and sorted(tuple(r) for r in df.collect()) == want


def test_losses_around_every_supplier(spark):
    at, around = ({r.s_suppkey: r for r in QUERIES[x](spark, SF).collect()} for x in ("closeness_point", "closeness_radius"))
    assert set(at) == set(around) and len(at) == duckdb.sql(f"SELECT count(*) FROM '{SF}/supplier.parquet'").fetchall()[0][0]
    assert all(abs(around[k].loss_output - at[k].loss_output) <= 0.125 and around[k].loss_gradient == 0.5 for k in at)


MOVED = ("coarsen_graph", "counterfactual_search", "counterfactual_check")


@pytest.mark.parametrize("name", MOVED)
def test_suppliers_are_read_by_spark(spark, name):
    df = QUERIES[name](spark, SF)
    got = sorted(tuple(r) for r in df.collect())
    assert {r[0] for r in got} == {r[0] for r in duckdb.sql(f"SELECT s_suppkey FROM '{SF}/supplier.parquet'").fetchall()}
    if name in ORACLES:
        c = duckdb.connect()
        c.execute(f"CREATE VIEW supplier AS SELECT * FROM '{SF}/supplier.parquet'")
        assert got == sorted(c.execute(f"SELECT {', '.join(df.columns)} FROM ({ORACLES[name]})").fetchall())
    else:
        x1 = dict(duckdb.sql(f"SELECT s_suppkey, floor(s_acctbal) / 1024 FROM '{SF}/supplier.parquet'").fetchall())
        answers = {}
        for r in df.collect():
            answers.setdefault((r.s_suppkey, r.answer), []).append(r)
        assert len(answers) == 2 * len(x1)
        for (key, _), rows in answers.items():
            at = {1: x1[key], 2: 3.0, 3: 1.0}
            new = at | {r.vid: r.value for r in rows}
            assert rows[0].output == 0.5 * new[1] - new[2] + 4 * new[3] >= 0.5 * at[1] - 3 + 4 + 4.5
            assert rows[0].distance == sum(abs(new[v] - at[v]) for v in at)


def test_search_in_a_task_is_the_search_over_a_graph(spark):
    from derivex.explain import methods
    from derivex.workloads import toys

    g, out = toys.two_output(spark), toys.out(spark)
    want = [(i, f, d, v, y) for i, (f, d, c) in enumerate(methods.counterfactual(g, out, target=6.5, max_changes=3, engine="local")) for v, y in sorted(c.items())]
    assert [tuple(r)[1:] for r in methods.counterfactual_graphs(g, out, rise=4.5, max_changes=3).orderBy("answer", "vid").collect()] == want
