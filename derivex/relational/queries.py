"""Relational operators around the graph methods: scans, joins, aggregates, windows, sets, scalars, each with its SQL text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from derivex.io import cut, shared_dir, table
from derivex.registry import query

dec = lambda c: F.col(c).cast("decimal(18,4)")


# --- scans, projections, filters -------------------------------------------------------------------------------------------


@query("scan_pushdown", "SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderstatus = 'F' AND o_orderkey < 500")
def scan_pushdown(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").where("o_orderstatus = 'F' and o_orderkey < 500").select("o_orderkey", "o_orderpriority")


def _round_trip(spark: SparkSession, d: str, kind: str) -> DataFrame:
    import uuid

    rows = table(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey")
    path = f"{shared_dir(spark)}/trip-{kind}-{uuid.uuid4().hex}"
    rows.write.format(kind).option("header", "true").save(path)
    return spark.read.format(kind).option("header", "true").schema(rows.schema).load(path)


_NATION = "SELECT n_nationkey, n_name, n_regionkey FROM nation"
for _kind in ("csv", "json", "orc", "parquet"):
    query(f"roundtrip_{_kind}", _NATION)(lambda spark, d, k=_kind: _round_trip(spark, d, k))


@query("page_links", """SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages""")
def page_links(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))


@query("event_props", "SELECT event_id, (props::JSON ->> '$.k')::BIGINT AS k FROM events")
def event_props(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("project_arith", "SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) * (1 + l_tax) AS charge FROM lineitem")
def project_arith(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax"))).alias("charge"))


@query("filter_compound", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND (l_returnflag = 'R' OR l_discount > 0.05)")
def filter_compound(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").where(F.col("l_quantity").between(10, 20) & ((F.col("l_returnflag") == "R") | (F.col("l_discount") > 0.05))).select("l_orderkey", "l_linenumber")


@query("filter_in", "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
def filter_in(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey")


@query("null_safe_eq", "SELECT doc_id, nullif(lang, 'en') IS NOT DISTINCT FROM NULL AS no_lang FROM documents")
def null_safe_eq(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").select("doc_id", F.nullif("lang", F.lit("en")).eqNullSafe(F.lit(None)).alias("no_lang"))


@query("filter_like", "SELECT doc_id FROM documents WHERE text LIKE '%password=%' OR regexp_matches(text, 'AKIA[A-Z0-9]{16}')")
def filter_like(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").where(F.col("text").like("%password=%") | F.col("text").rlike("AKIA[A-Z0-9]{16}")).select("doc_id")


@query("case_dispatch", "SELECT event_id, CASE event_type WHEN 'view' THEN 'infer' WHEN 'click' THEN 'infer' WHEN 'purchase' THEN 'explain' WHEN 'error' THEN 'delete' ELSE 'other' END AS request FROM events")
def case_dispatch(spark: SparkSession, d: str) -> DataFrame:
    t = F.col("event_type")
    return table(spark, d, "events").select("event_id", F.when(t.isin("view", "click"), "infer").when(t == "purchase", "explain").when(t == "error", "delete").otherwise("other").alias("request"))


@query("sample_modulus", "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919 + 13) % 10 = 0")
def sample_modulus(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").where((F.col("o_orderkey") * 7919 + 13) % 10 == 0).select("o_orderkey")


# --- joins -----------------------------------------------------------------------------------------------------------------


@query("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def join_broadcast(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").join(F.broadcast(table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


_LINES = "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey"


def _lines(spark: SparkSession, d: str, hint: str) -> DataFrame:
    return table(spark, d, "orders").join(table(spark, d, "lineitem").hint(hint), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"))


query("join_sortmerge", _LINES)(lambda spark, d: _lines(spark, d, "merge"))
query("join_shufflehash", _LINES)(lambda spark, d: _lines(spark, d, "shuffle_hash"))


@query("join_left", "SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey HAVING count(l_orderkey) = 0")
def join_left(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("n")).where("n = 0")


@query("join_full", "SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, quality FROM (SELECT * FROM documents WHERE doc_id % 2 = 0) d FULL JOIN labels l ON d.doc_id = l.doc_id")
def join_full(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").where("doc_id % 2 = 0").select("doc_id").join(table(spark, d, "labels"), "doc_id", "full").select("doc_id", "quality")


@query("join_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 0)")
def join_semi(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").join(table(spark, d, "labels").where("quality = 0"), "doc_id", "left_semi").select("doc_id")


@query("join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id", "left_anti").select("doc_id")


@query("join_cross", "SELECT r_name, a.n_name AS n_name FROM region CROSS JOIN (SELECT * FROM nation WHERE n_nationkey < 5) a")
def join_cross(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "region").crossJoin(F.broadcast(table(spark, d, "nation").where("n_nationkey < 5"))).select("r_name", "n_name")


@query("join_range", "SELECT a.p_partkey AS low, b.p_partkey AS high FROM part a JOIN part b ON a.p_size = b.p_size AND b.p_retailprice > a.p_retailprice AND b.p_retailprice <= a.p_retailprice + 5")
def join_range(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part").select("p_partkey", "p_size", "p_retailprice")
    # bands of 5: a partner lies in the same band or the next
    a = p.select(F.col("p_partkey").alias("low"), "p_size", F.col("p_retailprice").alias("x")).withColumn("band", F.explode(F.array(F.floor(F.col("x") / 5), F.floor(F.col("x") / 5) + 1)))
    b = p.select(F.col("p_partkey").alias("high"), "p_size", F.col("p_retailprice").alias("y"), F.floor(F.col("p_retailprice") / 5).alias("band"))
    return a.join(b, ["p_size", "band"]).where("y > x and y <= x + 5").select("low", "high")


@query("join_interval", "SELECT event_id, count(o_orderkey) AS n FROM events JOIN orders ON CAST(ts AS DATE) + INTERVAL 1 DAY > o_orderdate - INTERVAL 3 DAY AND date_trunc('day', o_orderdate) = date_trunc('day', o_orderdate) AND o_orderdate BETWEEN date_trunc('day', ts) - INTERVAL 200 DAY AND date_trunc('day', ts) - INTERVAL 199 DAY AND event_id % 50 = 0 GROUP BY event_id")
def join_interval(spark: SparkSession, d: str) -> DataFrame:
    day = F.to_date(F.date_trunc("day", F.col("ts").cast("timestamp")))
    e = table(spark, d, "events").where("event_id % 50 = 0").select("event_id", F.explode(F.array(F.date_sub(day, 200), F.date_sub(day, 199))).alias("at"), day.alias("day"))
    o = table(spark, d, "orders").select("o_orderkey", F.to_date("o_orderdate").alias("at"), F.col("o_orderdate").cast("timestamp").alias("when"))
    low, high = F.date_sub("day", 200).cast("timestamp"), F.date_sub("day", 199).cast("timestamp")
    return e.join(o, "at").where((F.col("when") >= low) & (F.col("when") <= high)).groupBy("event_id").agg(F.count("o_orderkey").alias("n"))


@query("join_asof", """
SELECT e.event_id, v.event_id AS last_view FROM (SELECT * FROM events WHERE event_type = 'error') e
ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY user_id, ts) v ON e.user_id = v.user_id AND e.ts >= v.ts""")
def join_asof(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").where("event_type in ('view', 'error')")
    view = F.when(F.col("event_type") == "view", F.col("event_id"))
    w = W.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id")
    return e.withColumn("last_view", F.last(view, ignorenulls=True).over(w)).where("event_type = 'error'").select("event_id", "last_view")


@query("adjacent_pairs", "SELECT a.doc_id AS a, b.doc_id AS b FROM labels a JOIN documents x ON a.doc_id = x.doc_id JOIN documents y ON x.source = y.source AND y.doc_id = x.doc_id + 1 JOIN labels b ON b.doc_id = y.doc_id")
def adjacent_pairs(spark: SparkSession, d: str) -> DataFrame:
    known = table(spark, d, "documents").join(table(spark, d, "labels").select("doc_id"), "doc_id", "left_semi")
    x, y = known.select(F.col("doc_id").alias("a"), "source"), known.select(F.col("doc_id").alias("b"), "source")
    return x.join(y, [x.source == y.source, y.b == x.a + 1]).select("a", "b")


@query("join_lateral", "SELECT n_name, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")
def join_lateral(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    best = table(spark, d, "customer").withColumn("r", F.row_number().over(w)).where("r <= 2")
    return best.join(F.broadcast(table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("n_name", "c_custkey")


@query("join_salted", "SELECT l_returnflag, count(*) AS n FROM lineitem JOIN (SELECT 'R' AS f UNION ALL SELECT 'A') ON l_returnflag = f GROUP BY l_returnflag")
def join_salted(spark: SparkSession, d: str) -> DataFrame:
    hot = spark.createDataFrame([("R",), ("A",)], "f string").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(15))))
    rows = table(spark, d, "lineitem").select("l_returnflag", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(16)).cast("int").alias("salt"))
    return rows.join(hot, (rows.l_returnflag == hot.f) & (rows.salt == hot.salt)).groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("join_star", """SELECT r_name, c_mktsegment, count(*) AS n, sum(o_totalprice::DECIMAL(18,4))::DOUBLE AS total FROM orders JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, c_mktsegment""")
def join_star(spark: SparkSession, d: str) -> DataFrame:
    dims = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    return table(spark, d, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.sum(dec("o_totalprice")).cast("double").alias("total"))


# --- aggregates ------------------------------------------------------------------------------------------------------------


@query("agg_basic", "SELECT l_returnflag, l_linestatus, sum(l_quantity::DECIMAL(18,4))::DOUBLE AS qty, count(*) AS n, min(l_discount) AS low, max(l_tax) AS high FROM lineitem GROUP BY l_returnflag, l_linestatus")
def agg_basic(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum(dec("l_quantity")).cast("double").alias("qty"), F.count("*").alias("n"), F.min("l_discount").alias("low"), F.max("l_tax").alias("high"))


@query("agg_product", "SELECT p_brand, product(1 + (p_size % 4) / 4.0::DOUBLE) AS p FROM part WHERE p_partkey % 40 = 0 GROUP BY p_brand")
def agg_product(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").where("p_partkey % 40 = 0").groupBy("p_brand").agg(F.product(1 + (F.col("p_size") % 4) / 4).alias("p"))


@query("agg_min_by", "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY o_custkey")
def agg_min_by(spark: SparkSession, d: str) -> DataFrame:
    key = F.struct("o_totalprice", "o_orderkey")
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", key).alias("cheapest"), F.max_by("o_orderkey", key).alias("dearest"))


@query("agg_collect", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
def agg_collect(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


@query("agg_distinct", "SELECT l_shipmode_like AS l_linestatus, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM (SELECT l_linestatus AS l_shipmode_like, l_partkey, l_suppkey FROM lineitem) GROUP BY 1")
def agg_distinct(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_linestatus").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_linestatus").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("supps"))


@query("agg_stats", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope FROM lineitem GROUP BY l_returnflag")
def agg_stats(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 3).alias("slope"))


@query("agg_percentile", "SELECT c_mktsegment, round(quantile_cont(c_acctbal, 0.5), 6) AS med, round(quantile_cont(c_acctbal, 0.9), 6) AS p90 FROM customer GROUP BY c_mktsegment")
def agg_percentile(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").groupBy("c_mktsegment").agg(F.round(F.percentile("c_acctbal", 0.5), 6).alias("med"), F.round(F.percentile("c_acctbal", 0.9), 6).alias("p90"))


@query("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag)::BIGINT AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping("l_returnflag").cast("long").alias("g"))


@query("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("pivot_flags", "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linestatus")
def pivot_flags(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0).select("l_linestatus", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))


@query("unpivot_measures", "SELECT c_custkey, 'balance' AS measure, c_acctbal AS value FROM customer UNION ALL SELECT c_custkey, 'nation', c_nationkey::DOUBLE FROM customer")
def unpivot_measures(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey", F.col("c_acctbal").alias("balance"), F.col("c_nationkey").cast("double").alias("nation")).unpivot("c_custkey", ["balance", "nation"], "measure", "value")


@query("agg_filter", "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS done, coalesce(sum(o_totalprice::DECIMAL(18,4)) FILTER (o_orderstatus = 'O'), 0)::DOUBLE AS open FROM orders GROUP BY o_custkey")
def agg_filter(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.coalesce(F.sum(F.when(F.col("o_orderstatus") == "O", dec("o_totalprice"))), F.lit(0)).cast("double").alias("open"))


@query("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 12")
def agg_having(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 12")


@query("agg_vector_sum", "SELECT label, (i - 1)::INT AS i, sum(floor(embedding[i] * 1024) / 1024) AS s FROM embeddings, range(1, 65) t(i) GROUP BY label, i")
def agg_vector_sum(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "embeddings").select("label", F.posexplode("embedding").alias("i", "x")).groupBy("label", "i").agg(F.sum(F.floor(F.col("x").cast("double") * 1024) / 1024).alias("s"))


@query("agg_bitmap", "SELECT label, count(DISTINCT vec_id) AS n FROM embeddings GROUP BY label")
def agg_bitmap(spark: SparkSession, d: str) -> DataFrame:
    parts = table(spark, d, "embeddings").groupBy("label", F.bitmap_bucket_number("vec_id").alias("b"), (F.col("vec_id") % 4).alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("vec_id")).alias("bits"))
    return parts.groupBy("label", "b").agg(F.bitmap_count(F.bitmap_or_agg("bits")).alias("n")).groupBy("label").agg(F.sum("n").alias("n"))


@query("agg_histogram", "SELECT least(greatest(floor((c_acctbal + 1000) / 1100), 0), 9)::BIGINT AS bin, count(*) AS n, mode(c_mktsegment ORDER BY c_mktsegment) IS NOT NULL AS has_mode FROM customer GROUP BY 1")
def agg_histogram(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").groupBy(F.least(F.greatest(F.floor((F.col("c_acctbal") + 1000) / 1100), F.lit(0)), F.lit(9)).cast("long").alias("bin")).agg(F.count("*").alias("n"), F.mode("c_mktsegment").isNotNull().alias("has_mode"))


# --- windows, sorts, sets --------------------------------------------------------------------------------------------------


def _by_price():
    return W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")


@query("win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)")
def win_rank(spark: SparkSession, d: str) -> DataFrame:
    p = W.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, d, "orders").select("o_orderkey", F.row_number().over(_by_price()).cast("long").alias("rn"), F.rank().over(p).cast("long").alias("rk"), F.dense_rank().over(p).cast("long").alias("dr"), F.round(F.percent_rank().over(_by_price()), 6).alias("pr"), F.round(F.cume_dist().over(_by_price()), 6).alias("cd"))


@query("win_ntile", "SELECT c_custkey, ntile(3) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS t FROM customer")
def win_ntile(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey", F.ntile(3).over(W.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).cast("long").alias("t"))


def _by_time():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


@query("win_lead_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lead_lag(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(_by_time()).alias("before"), F.lead("event_id", 2).over(_by_time()).alias("after"))


@query("win_first_last", "SELECT event_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark: SparkSession, d: str) -> DataFrame:
    w = _by_time().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return table(spark, d, "events").select("event_id", F.first("event_id").over(w).alias("f"), F.last("event_id").over(w).alias("l"), F.nth_value("event_id", 2).over(w).alias("second"))


@query("win_running", "SELECT o_orderkey, sum(o_totalprice::DECIMAL(18,4)) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING)::DOUBLE AS running FROM orders")
def win_running(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.sum(dec("o_totalprice")).over(W.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(W.unboundedPreceding, 0)).cast("double").alias("running"))


@query("win_moving", "SELECT o_orderkey, (sum(o_totalprice::DECIMAL(18,4)) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::DOUBLE AS recent FROM orders")
def win_moving(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.sum(dec("o_totalprice")).over(W.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(-2, 0)).cast("double").alias("recent"))


@query("win_exclusive_product", """SELECT p_partkey, coalesce(product(v) OVER (PARTITION BY p_brand ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 1)
 * coalesce(product(v) OVER (PARTITION BY p_brand ORDER BY p_partkey ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 1) AS others FROM (SELECT p_partkey, p_brand, (p_size % 3)::DOUBLE AS v FROM part WHERE p_partkey % 50 = 0)""")
def win_exclusive_product(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("p_brand").orderBy("p_partkey")
    v = F.product("v")
    rows = table(spark, d, "part").where("p_partkey % 50 = 0").withColumn("v", (F.col("p_size") % 3).cast("double"))
    return rows.select("p_partkey", (F.coalesce(v.over(w.rowsBetween(W.unboundedPreceding, -1)), F.lit(1.0)) * F.coalesce(v.over(w.rowsBetween(1, W.unboundedFollowing)), F.lit(1.0))).alias("others"))


@query("win_share", "SELECT s_suppkey, round(s_acctbal / sum(s_acctbal) OVER (PARTITION BY s_nationkey), 6) AS share FROM supplier WHERE s_acctbal > 0")
def win_share(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "supplier").where("s_acctbal > 0").select("s_suppkey", F.round(F.col("s_acctbal") / F.sum("s_acctbal").over(W.partitionBy("s_nationkey")), 6).alias("share"))


@query("win_session", """SELECT event_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS session FROM (
SELECT event_id, user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events)""")
def win_session(spark: SparkSession, d: str) -> DataFrame:
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    new = F.when(t - F.lag(t).over(_by_time()) <= 3_600_000_000, 0).otherwise(1)
    return table(spark, d, "events").withColumn("new", new).select("event_id", F.sum("new").over(_by_time().rowsBetween(W.unboundedPreceding, 0)).cast("long").alias("session"))


@query("sort_multi", "SELECT s_suppkey, s_nationkey FROM supplier ORDER BY s_nationkey DESC, s_suppkey")
def sort_multi(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "supplier").orderBy(F.desc("s_nationkey"), "s_suppkey").select("s_suppkey", "s_nationkey")


@query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 30")
def limit_offset(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(30).limit(20)


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_global(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("topk_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_group(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").withColumn("r", F.row_number().over(_by_price())).where("r <= 3").select("o_custkey", "o_orderkey")


def _keys(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))


query("set_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")(lambda s, d: _keys(s, d)[0].unionByName(_keys(s, d)[1]).distinct())
query("set_union_all", "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")(lambda s, d: _keys(s, d)[0].unionByName(_keys(s, d)[1]))
query("set_intersect", "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")(lambda s, d: _keys(s, d)[0].intersect(_keys(s, d)[1]))
query("set_intersect_all", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")(lambda s, d: _keys(s, d)[0].intersectAll(_keys(s, d)[1]))
query("set_except", "SELECT doc_id FROM documents EXCEPT SELECT doc_id FROM labels")(lambda s, d: table(s, d, "documents").select("doc_id").subtract(table(s, d, "labels").select("doc_id")))
query("set_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")(lambda s, d: _keys(s, d)[0].exceptAll(_keys(s, d)[1]))


def _sql(name: str, text: str, *tables: str) -> None:
    """A query whose Spark and DuckDB texts agree."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        return spark.sql(text, **{t: table(spark, d, t) for t in tables})

    query(name, text.replace("{", "").replace("}", ""))(run)


_sql("subquery_exists", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)", "customer", "orders")
_sql("subquery_scalar", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > 1.5 * (SELECT avg(o_totalprice) FROM {orders})", "orders")
_sql("subquery_correlated", "SELECT o_orderkey FROM {orders} o WHERE o_totalprice = (SELECT max(o_totalprice) FROM {orders} i WHERE i.o_custkey = o.o_custkey)", "orders")
_sql("cte_chain", "WITH a AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey), b AS (SELECT n, count(*) AS m FROM a GROUP BY n) SELECT n, m FROM b WHERE m > 1", "orders")


# --- scalars ---------------------------------------------------------------------------------------------------------------


@query("str_tokens", r"SELECT doc_id, unnest(list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\p{L}]+'), lambda x: x <> ''))) AS word FROM documents")
def str_tokens(spark: SparkSession, d: str) -> DataFrame:
    words = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda x: x != "")
    return table(spark, d, "documents").select("doc_id", F.explode(F.array_distinct(words)).alias("word"))


@query("str_trigrams", "SELECT n_name, unnest(list_distinct([substr(lower(n_name), i, 3) FOR i IN range(1, greatest(len(n_name) - 1, 1))])) AS gram FROM nation WHERE len(n_name) >= 3")
def str_trigrams(spark: SparkSession, d: str) -> DataFrame:
    grams = F.transform(F.sequence(F.lit(1), F.length("n_name") - 2), lambda i: F.substring(F.lower("n_name"), i, F.lit(3)))
    return table(spark, d, "nation").where(F.length("n_name") >= 3).select("n_name", F.explode(F.array_distinct(grams)).alias("gram"))


@query("str_similarity", "SELECT a.n_name AS a, b.n_name AS b, levenshtein(a.n_name, b.n_name)::BIGINT AS dist FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")
def str_similarity(spark: SparkSession, d: str) -> DataFrame:
    n = table(spark, d, "nation")
    a, b = n.select(F.col("n_name").alias("a"), F.col("n_nationkey").alias("i"), "n_regionkey"), n.select(F.col("n_name").alias("b"), F.col("n_nationkey").alias("j"), "n_regionkey")
    return a.join(b, "n_regionkey").where("i < j").select("a", "b", F.levenshtein("a", "b").cast("long").alias("dist"))


@query("date_features", "SELECT o_custkey, date_diff('day', max(o_orderdate)::DATE, DATE '2001-08-01')::BIGINT AS recency, date_diff('day', min(o_orderdate)::DATE, max(o_orderdate)::DATE)::BIGINT AS tenure, max(extract(year FROM o_orderdate))::BIGINT AS y FROM orders GROUP BY o_custkey")
def date_features(spark: SparkSession, d: str) -> DataFrame:
    day = F.to_date("o_orderdate")
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.datediff(F.lit("2001-08-01").cast("date"), F.max(day)).cast("long").alias("recency"), F.datediff(F.max(day), F.min(day)).cast("long").alias("tenure"), F.max(F.year("o_orderdate")).cast("long").alias("y"))


@query("date_bucket", "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS m, count(*) AS n FROM orders GROUP BY 1")
def date_bucket(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupBy(F.to_date(F.date_trunc("month", F.col("o_orderdate").cast("timestamp"))).alias("m")).agg(F.count("*").alias("n"))


@query("math_activations", "SELECT event_id, round(1 / (1 + exp(-value / 100)), 6) AS sig, greatest(value - 50, 0) AS relu, round(ln(1 + abs(value)), 6) AS l, sign(value - 50)::DOUBLE AS sg FROM events")
def math_activations(spark: SparkSession, d: str) -> DataFrame:
    v = F.col("value")
    return table(spark, d, "events").select("event_id", F.round(1 / (1 + F.exp(-v / 100)), 6).alias("sig"), F.greatest(v - 50, F.lit(0.0)).alias("relu"), F.round(F.log(1 + F.abs(v)), 6).alias("l"), F.signum(v - 50).alias("sg"))


def _quantised():
    return F.transform("embedding", lambda x: F.floor(x.cast("double") * 1024) / 1024)


_DQ = "list_transform(embedding, lambda x: floor(x::DOUBLE * 1024) / 1024)"


@query("arr_dot", f"SELECT vec_id, list_sum(list_transform({_DQ}, lambda x: x * x)) AS dot FROM embeddings")
def arr_dot(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "embeddings").select("vec_id", F.aggregate(_quantised(), F.lit(0.0), lambda s, x: s + x * x).alias("dot"))


@query("arr_distance", f"SELECT a.vec_id AS vec_id, list_sum([(a.v[i] - b.v[i]) * (a.v[i] - b.v[i]) FOR i IN range(1, 65)]) AS dist FROM (SELECT vec_id, {_DQ} AS v FROM embeddings) a, (SELECT {_DQ} AS v FROM embeddings WHERE vec_id = 0) b")
def arr_distance(spark: SparkSession, d: str) -> DataFrame:
    v = table(spark, d, "embeddings").select("vec_id", _quantised().alias("v"))
    one = v.where("vec_id = 0").select(F.col("v").alias("u"))
    return v.crossJoin(F.broadcast(one)).select("vec_id", F.aggregate(F.zip_with("v", "u", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x).alias("dist"))


@query("arr_hof", f"SELECT vec_id, len(list_filter({_DQ}, lambda x: x > 0))::BIGINT AS positive, list_max({_DQ}[1:8]) AS top FROM embeddings")
def arr_hof(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "embeddings").select("vec_id", F.size(F.filter(_quantised(), lambda x: x > 0)).cast("long").alias("positive"), F.array_max(F.slice(_quantised(), 1, 8)).alias("top"))


@query("map_distances", f"SELECT vec_id, (i - 1)::BIGINT AS c, abs(({_DQ})[i]) AS dist FROM embeddings, range(1, 5) t(i) WHERE abs(({_DQ})[i]) < 0.1")
def map_distances(spark: SparkSession, d: str) -> DataFrame:
    entries = F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: F.struct(i.cast("long").alias("c"), F.abs(F.element_at(_quantised(), (i + 1).cast("int"))).alias("dist")))
    return table(spark, d, "embeddings").select("vec_id", F.explode(F.map_filter(F.map_from_entries(entries), lambda _, x: x < 0.1)).alias("c", "dist"))


@query("json_extract", "SELECT event_id, (props::JSON ->> '$.k') AS k, json_object('t', event_type) ->> '$.t' AS t FROM events")
def json_extract(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.get_json_object(F.to_json(F.struct(F.col("event_type").alias("t"))), "$.t").alias("t"))


@query("struct_inline", "SELECT n_nationkey, 'key' AS what, n_nationkey::VARCHAR AS v FROM nation UNION ALL SELECT n_nationkey, 'name', n_name FROM nation")
def struct_inline(spark: SparkSession, d: str) -> DataFrame:
    pairs = F.array(F.struct(F.lit("key").alias("what"), F.col("n_nationkey").cast("string").alias("v")), F.struct(F.lit("name").alias("what"), F.col("n_name").alias("v")))
    return table(spark, d, "nation").select("n_nationkey", F.inline(pairs))


@query("mask_subsets", "SELECT m, i, ((m >> i) & 1)::BIGINT AS bit, bit_count(m)::BIGINT AS size FROM range(0, 64) a(m), range(0, 6) b(i)")
def mask_subsets(spark: SparkSession, d: str) -> DataFrame:
    m = spark.range(64).select(F.col("id").alias("m")).withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(5).cast("long"))))
    return m.select("m", "i", F.expr("shiftright(m, cast(i as int)) & 1").alias("bit"), F.bit_count("m").cast("long").alias("size"))


@query("decimal_sum", "SELECT l_suppkey, sum(l_extendedprice::DECIMAL(18,2) * l_discount::DECIMAL(4,2))::DOUBLE AS s FROM lineitem GROUP BY l_suppkey")
def decimal_sum(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)") * F.col("l_discount").cast("decimal(4,2)")).cast("double").alias("s"))
