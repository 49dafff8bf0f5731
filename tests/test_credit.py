import duckdb

from derivex.workloads import credit
from derivex.workloads import queries as q

SF = "/root/testdata/sf0.001"


def _plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_items_of_a_customer_are_shuffled_once(spark):
    """Distinct counts do not multiply the lines, and are those of SQL."""
    df = credit.features(spark, SF)
    assert "Expand" not in _plan(df)
    got = {r["c_custkey"]: (r["f42"], r["f43"], r["f44"], r["f19"], r["f20"], r["f21"]) for r in df.collect()}
    t = lambda name: f"'{SF}/{name}.parquet'"
    want = duckdb.sql(f"""SELECT c_custkey, count(DISTINCT l_partkey), count(DISTINCT l_suppkey), count(DISTINCT p_brand),
coalesce(avg((l_returnflag = 'A')::INT), 0), coalesce(avg((l_returnflag = 'N')::INT), 0), coalesce(avg((l_returnflag = 'R')::INT), 0)
FROM {t("customer")} LEFT JOIN {t("orders")} ON o_custkey = c_custkey LEFT JOIN {t("lineitem")} ON l_orderkey = o_orderkey LEFT JOIN {t("part")} ON p_partkey = l_partkey GROUP BY 1""").fetchall()
    assert len(got) == len(want)
    for key, np_, ns, nb, *shares in want:
        own = got[key]
        assert own[:3] == (np_, ns, nb)
        assert max(abs(x - y) for x, y in zip(own[3:], shares)) < 1e-9


def test_training_reads_features_that_are_written_once(spark):
    """Passes of the training, and the customer's row, do not join the lines again."""
    rows = q.credit_rows(spark, SF)
    assert "l_orderkey" not in _plan(rows)
    again = q.credit_rows(spark, SF)
    assert sorted(rows.inputFiles()) == sorted(again.inputFiles())
    assert {r["c_custkey"]: r["f"] for r in rows.collect()} == {r["c_custkey"]: r["f"] for r in credit.scaled(spark, SF).collect()}
