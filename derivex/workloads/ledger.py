"""Derivation graph of the regions' turnover: orders add up to customers, customers to nations, nations to regions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from derivex.graph.model import Graph
from derivex.io import table
from derivex.schema import OPERAND, STEP, VERTEX

NAME = "ledger"
ORDER, CUSTOMER, NATION, REGION = range(4)


def vid(key: str, kind: int) -> Column:
    """Vertex of a row, told by its key and its table."""
    return F.col(key).cast("long") * 4 + kind


def graph(spark: SparkSession, d: str) -> Graph:
    """Orders are the inputs, in whole units, so that sums are exact; every sum of a customer, nation or region is a step.  Values of
    sums are left open for evaluation to fill."""
    orders, customer, nation, region = (table(spark, d, x) for x in ("orders", "customer", "nation", "region"))
    ends = ((orders, "o_orderkey", "o_custkey", CUSTOMER), (customer, "c_custkey", "c_nationkey", NATION), (nation, "n_nationkey", "n_regionkey", REGION))
    operand = {"graph_id": F.lit(NAME), "eid": F.col("src"), "op_id": F.col("out_vid"), "pos": F.lit(0), "grp": F.lit(0), "coef": F.lit(1.0)}
    edges = [rows.where(F.col(a).isNotNull() & F.col(b).isNotNull()).select(vid(a, kind - 1).alias("src"), vid(b, kind).alias("out_vid"), F.lit(kind).alias("level")) for rows, a, b, kind in ends]
    operands = reduce(DataFrame.unionByName, edges).select(*[operand.get(f.name, F.col(f.name)).cast(f.dataType).alias(f.name) for f in OPERAND])
    sums = reduce(DataFrame.unionByName, (rows.where(F.col(key).isNotNull()).select(vid(key, kind).alias("vid"), F.lit(kind).alias("level")) for rows, key, kind in ((customer, "c_custkey", CUSTOMER), (nation, "n_nationkey", NATION), (region, "r_regionkey", REGION))))
    step = {"graph_id": F.lit(NAME), "op_id": F.col("vid"), "op": F.lit("Sum"), "params": F.array().cast("array<double>"), "out_vid": F.col("vid"), "missing": F.lit("neutral")}
    steps = sums.select(*[step.get(f.name, F.col(f.name)).cast(f.dataType).alias(f.name) for f in STEP])
    inputs = orders.where("o_orderkey is not null").select(vid("o_orderkey", ORDER).alias("vid"), F.lit("Input").alias("sub"), F.floor("o_totalprice").cast("double").alias("value"), F.lit(0).alias("level"))
    derived = sums.select("vid", F.when(F.col("level") == REGION, "Output").otherwise("Derived").alias("sub"), F.lit(None).cast("double").alias("value"), "level")
    vertex = {"graph_id": F.lit(NAME), "name": F.concat(F.lit("v"), F.col("vid").cast("string"))}
    vertices = inputs.unionByName(derived).select(*[vertex.get(f.name, F.col(f.name)).cast(f.dataType).alias(f.name) for f in VERTEX])
    return Graph(steps, operands, vertices, REGION)


def regions(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "region").where("r_regionkey is not null").select(F.lit(NAME).alias("graph_id"), vid("r_regionkey", REGION).alias("vid"))


def first_region(spark: SparkSession, d: str) -> DataFrame:
    return regions(spark, d).groupBy("graph_id").agg(F.min("vid").alias("vid"))


def customers(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").where("c_custkey is not null").select(F.lit(NAME).alias("graph_id"), vid("c_custkey", CUSTOMER).alias("vid"))


def changed_orders(spark: SparkSession, d: str) -> DataFrame:
    """Sample 1: orders in part (P) are worth nothing; sample 2: open ones (O) are worth half."""
    value = F.floor("o_totalprice").cast("double")
    cases = ((1, "P", F.lit(0.0)), (2, "O", value / 2))
    orders = table(spark, d, "orders").where("o_orderkey is not null")
    return reduce(DataFrame.unionByName, (orders.where(F.col("o_orderstatus") == status).select(F.lit(NAME).alias("graph_id"), F.lit(k).cast("long").alias("sample_id"), vid("o_orderkey", ORDER).alias("vid"), new.alias("value")) for k, status, new in cases))
