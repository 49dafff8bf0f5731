"""What users can plug in or call from SQL: scalar and grouped functions, table functions, SQL functions and views."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from derivex.graph.model import Graph
from derivex.io import table
from derivex.registry import query


def softplus():
    """A user's operator without a Column form: log(1 + exp(x)), in Arrow batches."""

    @F.pandas_udf("double")
    def run(x: pd.Series) -> pd.Series:
        return pd.Series(np.logaddexp(0.0, x.to_numpy(float)))

    return run


def weighted_mean():
    """A grouped aggregate; built-in sums are faster and are what the library uses."""

    @F.pandas_udf("double")
    def run(x: pd.Series, w: pd.Series) -> float:
        return float((x * w).sum() / w.sum())

    return run


def draws():
    """Table function: reproducible neighbourhood draws around a value."""

    class Draws:
        def eval(self, value: float, radius: float, n: int):
            state = 12345
            for i in range(n):
                state = (state * 1103515245 + 12345) % 2147483648
                yield i, value + radius * (2 * state / 2147483648 - 1)

    return F.udtf(Draws, returnType="i: int, x: double")


def dense_forward(df: DataFrame, weights: np.ndarray, key: str, features: str) -> DataFrame:
    """Rows of arrays through one dense layer as Arrow batches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.array(batch.column(1).to_pylist(), float).reshape(len(batch), -1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array((x @ weights).tolist(), pa.list_(pa.float64()))], names=[key, "y"])

    return df.select(key, features).mapInArrow(run, f"{key} long, y array<double>")


def register_sql(spark: SparkSession, graph: Graph | None = None) -> None:
    """SQL verbs: importance(con, der, a, b) and, for a graph, the views steps, operands and vertices."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION importance(con DOUBLE, der DOUBLE, a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN a * abs(con) + b * abs(der)")
    if graph is not None:
        for name in ("steps", "operands", "vertices"):
            getattr(graph, name).createOrReplaceTempView(f"derivex_{name}")


class BuilderSource(DataSource):
    """A Python data source over an instrumented process's buffer: options carry the rows as JSON."""

    @classmethod
    def name(cls) -> str:
        return "derivex_buffer"

    def schema(self) -> str:
        return "eid long, src long, op_id long"

    def reader(self, schema) -> DataSourceReader:
        return BufferReader(self.options.get("rows", "[]"))


class BufferReader(DataSourceReader):
    def __init__(self, rows: str) -> None:
        self.rows = rows

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(0)]

    def read(self, partition: InputPartition):
        import json

        yield from (tuple(r) for r in json.loads(self.rows))


@query("udf_scalar", "SELECT event_id, round(ln(1 + exp(value / 100)), 6) AS y FROM events")
def udf_scalar(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.round(softplus()(F.col("value") / 100), 6).alias("y"))


@query("udf_grouped_map", "SELECT c_mktsegment, count(*) AS n, max(c_custkey) AS top FROM customer GROUP BY 1")
def udf_grouped_map(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_mktsegment", "c_custkey").groupBy("c_mktsegment").applyInPandas(lambda p: pd.DataFrame({"c_mktsegment": [p.c_mktsegment.iloc[0]], "n": [len(p)], "top": [int(p.c_custkey.max())]}), "c_mktsegment string, n long, top long")


@query("udf_aggregate", "SELECT l_returnflag, round(sum(l_extendedprice * l_quantity) / sum(l_quantity), 3) AS m FROM lineitem GROUP BY 1")
def udf_aggregate(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(weighted_mean()("l_extendedprice", "l_quantity"), 3).alias("m"))


@query("udf_table", "SELECT n_nationkey, i::INT AS i FROM nation, range(0, 3) r(i)")
def udf_table(spark: SparkSession, d: str) -> DataFrame:
    spark.udtf.register("derivex_draws", draws())
    return spark.sql("SELECT n_nationkey, i FROM {nation}, LATERAL derivex_draws(cast(n_nationkey AS double), 0.5D, 3)", nation=table(spark, d, "nation"))


@query("udf_arrow_map", "SELECT vec_id, round(2 * floor(embedding[1]::DOUBLE * 1024) / 1024, 6) AS y FROM embeddings")
def udf_arrow_map(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "embeddings").select("vec_id", F.array(F.floor(F.col("embedding")[0].cast("double") * 1024) / 1024).alias("f"))
    return dense_forward(rows, np.array([[2.0]]), "vec_id", "f").select("vec_id", F.round(F.col("y")[0], 6).alias("y"))


@query("sql_function", "SELECT l_linenumber, round(max(0.5 * abs(l_discount) + 2 * abs(l_tax)), 6) AS imp FROM lineitem GROUP BY 1")
def sql_function(spark: SparkSession, d: str) -> DataFrame:
    register_sql(spark)
    return spark.sql("SELECT l_linenumber, round(max(importance(l_discount, l_tax, 0.5D, 2D)), 6) AS imp FROM {lines} GROUP BY 1", lines=table(spark, d, "lineitem"))


@query("python_source")
def python_source(spark: SparkSession, d: str) -> DataFrame:
    spark.dataSource.register(BuilderSource)
    return spark.read.format("derivex_buffer").option("rows", "[[1, 1, 101], [2, 4, 101]]").load()
