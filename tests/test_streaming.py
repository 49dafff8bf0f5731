import datetime as dt
import os

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import functions as F

from derivex.streaming import requests


def _events(path, parts):
    os.makedirs(path, exist_ok=True)
    kinds = (pa.int64(), pa.timestamp("us"), pa.int64(), pa.string(), pa.float64(), pa.string())
    for k, rows in enumerate(parts):
        names = ["event_id", "ts", "user_id", "event_type", "value", "props"]
        pq.write_table(pa.table({n: pa.array(c, t) for n, c, t in zip(names, zip(*rows), kinds)}), f"{path}/events{k or ''}.parquet")


def _row(event, minute, user, value):
    return event, dt.datetime(2024, 1, 1) + dt.timedelta(minutes=minute), user, "view", value, ""


def test_complete_results_are_not_collected_by_the_driver(spark, tmp_path, monkeypatch):
    """Sessions grow with the input: tasks write them, no memory table holds them."""
    _events(str(tmp_path), [[_row(i, 90 * (i % 3) + i // 300, i % 100, 1.0) for i in range(300)]])
    before = {t.name for t in spark.catalog.listTables()}
    got = {r["user_id"]: r["sessions"] for r in requests.stream_session(spark, str(tmp_path)).collect()}
    assert got == {u: len({i % 3 for i in range(300) if i % 100 == u}) for u in range(100)}
    assert {t.name for t in spark.catalog.listTables()} == before


def test_latest_value_over_parts_of_a_batch_and_over_batches(spark, tmp_path):
    """The latest row comes first: in another part of the same batch, and in an earlier batch."""
    first = [_row(1000, 5000, 1, 7.0)] + [_row(i, i, 1, float(i)) for i in range(60)] + [_row(2000, 9, 2, 3.0), _row(2001, 10, 2, None)]
    _events(str(tmp_path), [first])
    size = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 10)
    try:
        got = {r["user_id"]: (r["n"], r["last_value"]) for r in requests.stream_state(spark, str(tmp_path)).collect()}
        assert got == {1: (61, 7.0), 2: (2, 3.0)}
        base = f"{requests.shared_dir(spark)}/{tmp_path.name}-state"
        rows = lambda: requests.latest_value(requests.event_stream(spark, str(tmp_path)))
        requests.drain(rows(), "update", base)
        _events(f"{tmp_path}/more", [[_row(3000, 1, 1, 0.5)]])
        last = requests.drain(rows(), "update", base).groupBy("user_id").agg(F.max_by("last_value", "n").alias("v"), F.max("n").alias("n"))
        assert {r["user_id"]: (r["n"], r["v"]) for r in last.collect()} == {1: (62, 7.0), 2: (2, 3.0)}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
