"""Text topics: documents' languages from word evidence and links, as a Markov network; and the grounding of weighted rules."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.io import cut, table
from derivex.models.factor_graph import FactorGraph

LANGS = ["de", "en", "es", "fr"]
LINK_WEIGHT = 0.5
LEAST_DF = 20


def words(spark: SparkSession, d: str) -> DataFrame:
    """(doc_id, word): distinct lowercase letter-only tokens."""
    tokens = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda x: x != "")
    return table(spark, d, "documents").select("doc_id", "lang", F.explode(F.array_distinct(tokens)).alias("word"))


def word_evidence(spark: SparkSession, d: str) -> DataFrame:
    own = words(spark, d)
    frequent = own.groupBy("word").agg(F.count("*").alias("df")).where(F.col("df") >= LEAST_DF).select("word")
    return own.join(frequent, "word").select("doc_id", "word")


def link_evidence(spark: SparkSession, d: str) -> DataFrame:
    """(src, dst): a document and the next and next but one of its source."""
    w = W.partitionBy("source").orderBy("doc_id")
    rows = table(spark, d, "documents").select("doc_id", F.lead("doc_id", 1).over(w).alias("a"), F.lead("doc_id", 2).over(w).alias("b"))
    return rows.select(F.col("doc_id").alias("src"), F.explode(F.array("a", "b")).alias("dst")).where("dst is not null")


def rule_weights(spark: SparkSession, d: str) -> DataFrame:
    """(word, lang, weight): smoothed log-odds of a word in a language against the others, in sixteenths."""
    own = words(spark, d)
    docs = table(spark, d, "documents").where(F.col("lang").isin(LANGS)).groupBy("lang").agg(F.count("*").alias("docs"))
    total = docs.agg(F.sum("docs").alias("all"))
    df = own.groupBy("word").agg(F.count("*").alias("df")).where(F.col("df") >= LEAST_DF)
    by = own.where(F.col("lang").isin(LANGS)).groupBy("word", "lang").agg(F.count("*").alias("n"))
    grid = df.join(docs.join(total, how="cross"), how="cross").join(by, ["word", "lang"], "left").na.fill(0, ["n"])
    odds = F.log(((F.col("n") + 1) / (F.col("docs") + 2)) / ((F.col("df") - F.col("n") + 1) / (F.col("all") - F.col("docs") + 2)))
    return grid.select("word", "lang", (F.round(odds * 16) / 16).alias("weight"))


def ranked_evidence(spark: SparkSession, d: str, m: int) -> DataFrame:
    """(kind, id1, id2, rank): known nodes, three links to seven words, in an order by integer congruence, the same in every engine.

    The first m' nodes of this sample are the sample of size m': word ranks up to m' - 3 m' // 10, link ranks up to 3 m' // 10.
    """
    w = word_evidence(spark, d).select(F.lit("word").alias("kind"), F.col("doc_id").alias("id1"), F.col("word").alias("id2"), ((F.col("doc_id") * 7919 + F.length("word") * 104729 + F.ascii("word") * 1299709) % 1000003).alias("h"))
    l = link_evidence(spark, d).select(F.lit("link").alias("kind"), F.col("src").alias("id1"), F.col("dst").cast("string").alias("id2"), ((F.col("src") * 7919 + F.col("dst") * 104729) % 1000003).alias("h"))
    links = m * 3 // 10
    some = w.orderBy("h", "id1", "id2").limit(m - links).unionByName(l.orderBy("h", "id1", "id2").limit(links))  # m rows
    return some.withColumn("rank", F.row_number().over(W.partitionBy("kind").orderBy("h", "id1", "id2"))).drop("h")


def evidence_sample(spark: SparkSession, d: str, m: int) -> DataFrame:
    return ranked_evidence(spark, d, m).drop("rank")


def network(spark: SparkSession, d: str, m: int = 100, lang: str = "en") -> tuple[FactorGraph, DataFrame]:
    """The network of one language's topics over a sample of evidence, and the names of its nodes (node, kind, id1, id2).

    word evidence: having the word without the topic costs the rule's weight (or having it with the topic, if negative);
    links: neighbours that disagree cost LINK_WEIGHT.
    """
    sample = cut(evidence_sample(spark, d, m))
    pairs = sample.where("kind = 'word'").join(rule_weights(spark, d).where(F.col("lang") == lang), F.col("id2") == F.col("word")).select("kind", "id1", "id2", "weight")
    links = sample.where("kind = 'link'")
    topics = sample.select(F.col("id1").alias("doc")).unionByName(links.select(F.col("id2").cast("long").alias("doc"))).distinct()
    names = topics.select(F.lit("topic").alias("kind"), F.col("doc").alias("id1"), F.lit(None).cast("string").alias("id2")).unionByName(sample)
    named = cut(names.withColumn("node", F.row_number().over(W.orderBy("kind", "id1", "id2")).cast("long")))
    topic = named.where("kind = 'topic'").select(F.col("id1").alias("doc"), F.col("node").alias("t"))
    known = named.where("kind <> 'topic'")
    word_f = known.where("kind = 'word'").join(pairs.select("id1", "id2", "weight"), ["id1", "id2"]).join(topic, F.col("id1") == F.col("doc")).select("node", "t", "weight")
    link_f = known.where("kind = 'link'").join(topic, F.col("id1") == F.col("doc")).select("node", "t", F.col("id2").cast("long").alias("other")).join(topic.select(F.col("doc").alias("other"), F.col("t").alias("u")), "other")
    scope = word_f.select(F.col("node").alias("factor"), F.explode(F.array(F.struct(F.col("node"), F.lit(0).alias("pos")), F.struct(F.col("t").alias("node"), F.lit(1).alias("pos")))).alias("x")).unionByName(
        link_f.select(F.col("node").alias("factor"), F.explode(F.array(F.struct(F.col("node"), F.lit(0).alias("pos")), F.struct(F.col("t").alias("node"), F.lit(1).alias("pos")), F.struct(F.col("u").alias("node"), F.lit(2).alias("pos")))).alias("x"))).select("factor", "x.node", "x.pos")
    masks = lambda n: F.explode(F.sequence(F.lit(0), F.lit((1 << n) - 1)))
    cost_w = F.when((F.col("mask") == 1) & (F.col("weight") > 0), F.exp(-F.col("weight"))).when((F.col("mask") == 3) & (F.col("weight") < 0), F.exp(F.col("weight"))).otherwise(1.0)
    cost_l = F.when(F.col("mask").isin(3, 5), F.exp(F.lit(-LINK_WEIGHT))).otherwise(1.0)
    potential = word_f.select(F.col("node").alias("factor"), "weight", masks(2).alias("mask")).select("factor", "mask", cost_w.alias("phi")).unionByName(link_f.select(F.col("node").alias("factor"), masks(3).alias("mask")).select("factor", "mask", cost_l.alias("phi")))
    node = named.select("node", F.when(F.col("kind") == "topic", 0.5).otherwise(0.96875).alias("p"))
    return FactorGraph(cut(node), cut(scope), cut(potential)), named
