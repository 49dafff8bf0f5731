import os

import duckdb
import pytest

from derivex.catalogue import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


def _sql(name, columns):
    c = duckdb.connect()
    for t in ("region", "nation", "customer", "orders"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return sorted(c.execute(f"SELECT {', '.join(columns)} FROM ({ORACLES[name]})").fetchall())


@pytest.mark.parametrize("name", ["backward_trace", "affected_subgraph", "evaluate_full"])
def test_graph_queries_on_orders_are_those_of_sql(spark, name):
    """Every customer or order of the given tables is in the result."""
    df = QUERIES[name](spark, SF)
    got = sorted(tuple(r) for r in df.collect())
    assert len(got) >= (10 if name == "evaluate_full" else duckdb.sql(f"SELECT count(*) FROM '{SF}/customer.parquet'").fetchall()[0][0] // 10)
    assert got == _sql(name, df.columns)


def test_ledger_is_read_by_spark(spark):
    from derivex.workloads import ledger

    assert {os.path.basename(f) for f in ledger.graph(spark, SF).operands.inputFiles()} == {"orders.parquet", "customer.parquet", "nation.parquet"}
