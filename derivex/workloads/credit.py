"""Tabular credit model: 46 scaled features per customer, three classes, and dyadic networks on them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.io import table

# Categories in the order of their feature columns.
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
REGIONS = ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]
PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]


def _distinct(spark: SparkSession, d: str, name: str, column: str, n: int) -> list[str]:
    """The categories as the table has them, in order; at most ``n`` of a column that is known to have so few."""
    return [r[0] for r in table(spark, d, name).select(column).distinct().orderBy(column).limit(n).collect()]


def features(spark: SparkSession, d: str) -> DataFrame:
    """c_custkey and f01..f46, unscaled.  Orders and lines are aggregated by customer before the star is joined."""
    segments, regions = _distinct(spark, d, "customer", "c_mktsegment", 5), _distinct(spark, d, "region", "r_name", 5)
    priorities, status = _distinct(spark, d, "orders", "o_orderpriority", 5), _distinct(spark, d, "orders", "o_orderstatus", 3)
    flags, lines = _distinct(spark, d, "lineitem", "l_returnflag", 3), _distinct(spark, d, "lineitem", "l_linestatus", 2)
    o, l = table(spark, d, "orders"), table(spark, d, "lineitem")
    last = o.agg(F.max(F.to_date("o_orderdate"))).first()[0]
    share = lambda c, v: F.avg((F.col(c) == v).cast("double"))
    price = F.col("o_totalprice")
    orders = o.groupBy(F.col("o_custkey").alias("c_custkey")).agg(
        *[share("o_orderpriority", p).alias(f"op{i}") for i, p in enumerate(priorities)], *[share("o_orderstatus", s).alias(f"os{i}") for i, s in enumerate(status)],
        F.count("*").cast("double").alias("on"), F.sum(price.cast("decimal(18,4)")).cast("double").alias("osum"), (F.sum(price.cast("decimal(18,4)")).cast("double") / F.count("*")).alias("oavg"), F.min(price).alias("omin"), F.max(price).alias("omax"), F.coalesce(F.stddev_samp(price), F.lit(0.0)).alias("osd"),
        F.datediff(F.lit(last), F.max(F.to_date("o_orderdate"))).cast("double").alias("recency"), F.datediff(F.max(F.to_date("o_orderdate")), F.min(F.to_date("o_orderdate"))).cast("double").alias("tenure"))
    dsum = lambda c: F.sum(F.col(c).cast("decimal(18,4)")).cast("double")
    code = lambda c, values: F.when(F.col(c).isNotNull(), F.coalesce(*[F.when(F.col(c) == v, F.lit(i)) for i, v in enumerate(values)], F.lit(-1))) if values else F.lit(None).cast("int")
    slim = l.select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", code("l_returnflag", flags).alias("rf"), code("l_linestatus", lines).alias("ls"))
    joined = slim.join(o.select("o_orderkey", F.col("o_custkey").alias("c_custkey")), F.col("l_orderkey") == F.col("o_orderkey")).drop("l_orderkey", "o_orderkey").join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"), "left").drop("p_partkey")
    # a customer's lines come together once, as they are; distinct counts by expanded rows would shuffle each line four times
    joined = joined.repartition("c_custkey")
    distinct = lambda c: F.size(F.collect_set(c)).cast("double")
    items = joined.groupBy("c_custkey").agg(
        *[share("rf", i).alias(f"rf{i}") for i in range(len(flags))], *[share("ls", i).alias(f"ls{i}") for i in range(len(lines))],
        F.count("*").cast("double").alias("ln"), dsum("l_quantity").alias("qsum"), (dsum("l_quantity") / F.count("*")).alias("qavg"), F.max("l_quantity").cast("double").alias("qmax"),
        dsum("l_extendedprice").alias("esum"), (dsum("l_extendedprice") / F.count("*")).alias("eavg"), F.max("l_extendedprice").alias("emax"), (dsum("l_discount") / F.count("*")).alias("davg"), F.min("l_discount").alias("dmin"), F.max("l_discount").alias("dmax"),
        (dsum("l_tax") / F.count("*")).alias("tavg"), F.max("l_tax").alias("tmax"), distinct("l_partkey").alias("np"), distinct("l_suppkey").alias("ns"), distinct("p_brand").alias("nb"))
    dims = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    base = table(spark, d, "customer").join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"), "left").join(orders, "c_custkey", "left").join(items, "c_custkey", "left")
    one = [(F.col("c_mktsegment") == s).cast("double") for s in segments] + [(F.col("r_name") == r).cast("double") for r in regions]
    rest = [f"op{i}" for i in range(5)] + [f"os{i}" for i in range(3)] + [f"rf{i}" for i in range(3)] + [f"ls{i}" for i in range(2)] + ["on", "osum", "oavg", "omin", "omax", "osd", "ln", "qsum", "qavg", "qmax", "esum", "eavg", "emax", "davg", "dmin", "dmax", "tavg", "tmax", "np", "ns", "nb", "recency", "tenure"]
    columns = one + [F.coalesce(F.col(c), F.lit(0.0)) if c in base.columns else F.lit(0.0) for c in rest]
    return base.select("c_custkey", *[F.coalesce(c, F.lit(0.0)).alias(f"f{i:02d}") for i, c in enumerate(columns, 1)])


N_FEATURES = 46


def target(spark: SparkSession, d: str) -> DataFrame:
    """c_custkey and class 0, 1, 2: tercile of the account balance."""
    return table(spark, d, "customer").select("c_custkey", (F.ntile(3).over(W.orderBy("c_acctbal", "c_custkey")) - 1).cast("long").alias("class"))


def scaled(spark: SparkSession, d: str, keep: Callable[[DataFrame], DataFrame] = lambda df: df) -> DataFrame:
    """c_custkey and f: array of features scaled to [0, 1] and cut to sixteenths, so that sums of products are exact.

    ``keep`` may write the unscaled features, which are read twice.
    """
    raw = keep(features(spark, d))
    names = [c for c in raw.columns if c != "c_custkey"]
    bounds = raw.agg(*[F.min(c).alias(f"lo_{c}") for c in names], *[F.max(c).alias(f"hi_{c}") for c in names])
    both = raw.join(F.broadcast(bounds), how="cross")  # one row
    one = lambda c: F.when(F.col(f"hi_{c}") > F.col(f"lo_{c}"), F.floor((F.col(c) - F.col(f"lo_{c}")) / (F.col(f"hi_{c}") - F.col(f"lo_{c}")) * 16) / 16).otherwise(0.0)
    return both.select("c_custkey", F.array(*[one(c) for c in names]).alias("f"))


def weight(layer: int, i: int, j: int) -> float:
    """Reproducible dyadic weight of input i to unit j."""
    return ((31 * layer + 17 * i + 7 * j) % 13 - 6) / 16
