"""Question answering over two kinds of evidence: triples of the question and of a picture's text, candidate words and similarities."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.io import table

QUESTION, PICTURE, WORDS = 3, 5, 10


def _tokens(column: str):
    return F.filter(F.split(F.lower(column), r"[^\p{L}]+"), lambda x: x != "")


def _triples(df: DataFrame, key: str, tokens: str, limit: int) -> DataFrame:
    """(key, i, x, r, y): the first windows of three tokens."""
    n = F.least(F.size(tokens) - 2, F.lit(limit))
    rows = df.where(F.size(tokens) >= 3).select(key, tokens, F.explode(F.sequence(F.lit(1), n)).alias("i"))
    at = lambda k: F.element_at(tokens, (F.col("i") + k).cast("int"))
    return rows.select(key, F.col("i").cast("long").alias("i"), at(0).alias("x"), at(1).alias("r"), at(2).alias("y"))


def evidence_question(spark: SparkSession, d: str) -> DataFrame:
    first = table(spark, d, "conversations").where("role = 'user'").groupBy(F.col("conv_id").alias("case_id")).agg(F.min_by("text", "turn").alias("text"))
    return _triples(first.withColumn("t", _tokens("text")), "case_id", "t", QUESTION)


def picture_item(spark: SparkSession, d: str) -> DataFrame:
    """(case_id, item_id): the benchmark item that shares most distinct tokens with the conversation, ties to the lowest id."""
    talk = table(spark, d, "conversations").select(F.col("conv_id").alias("case_id"), F.explode(_tokens("text")).alias("w")).distinct()
    item = table(spark, d, "benchmark").select("item_id", F.explode(F.array_distinct(_tokens("text"))).alias("w"))
    shared = talk.join(item, "w").groupBy("case_id", "item_id").agg(F.count("*").alias("n"))
    return shared.groupBy("case_id").agg(F.min_by("item_id", F.struct(-F.col("n"), F.col("item_id"))).alias("item_id"))


def evidence_picture(spark: SparkSession, d: str) -> DataFrame:
    items = picture_item(spark, d).join(table(spark, d, "benchmark").select("item_id", _tokens("text").alias("t")), "item_id")
    return _triples(items, "case_id", "t", PICTURE)


def word_prior(spark: SparkSession, d: str) -> DataFrame:
    """(case_id, word, prior): the most frequent tokens of the answers, by count over the largest count."""
    counts = table(spark, d, "conversations").where("role = 'assistant'").select(F.col("conv_id").alias("case_id"), F.explode(_tokens("text")).alias("word")).groupBy("case_id", "word").agg(F.count("*").alias("n"))
    w = W.partitionBy("case_id")
    return counts.withColumn("r", F.row_number().over(w.orderBy(F.desc("n"), "word"))).withColumn("top", F.max("n").over(w)).where(F.col("r") <= WORDS).select("case_id", "word", (F.col("n") / F.col("top")).alias("prior"))


def _grams(c: str):
    return F.when(F.length(c) >= 3, F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(c) - 2, F.lit(1))), lambda i: F.substring(F.col(c), i, F.lit(3))))).otherwise(F.array(F.col(c)))


def word_similarity(pairs: DataFrame) -> DataFrame:
    """``pairs`` (a, b) with sim = (1 + 3 * trigram Jaccard) / 4, in [1/4, 1]."""
    return pairs.select("*", ((1 + 3 * F.size(F.array_intersect(_grams("a"), _grams("b"))) / F.size(F.array_union(_grams("a"), _grams("b")))) / 4).alias("sim"))


def case_similarities(spark: SparkSession, d: str) -> DataFrame:
    """(case_id, a, b, sim) between candidate words and the tokens of the picture's triples."""
    tokens = evidence_picture(spark, d).select("case_id", F.explode(F.array("x", "y")).alias("b")).distinct()
    return word_similarity(word_prior(spark, d).select("case_id", F.col("word").alias("a")).join(tokens, "case_id")).select("case_id", "a", "b", "sim")


def ground_rule1(spark: SparkSession, d: str) -> DataFrame:
    """(case_id, i, word, truth): a picture triple widened to a candidate word, as far as the word is like subject and object."""
    triples = evidence_picture(spark, d)
    sims = case_similarities(spark, d)
    x = sims.select("case_id", F.col("a").alias("word"), F.col("b").alias("x"), F.col("sim").alias("sx"))
    y = sims.select("case_id", F.col("a").alias("word"), F.col("b").alias("y"), F.col("sim").alias("sy"))
    return triples.join(x, ["case_id", "x"]).join(y, ["case_id", "y", "word"]).select("case_id", "i", "word", (F.col("sx") * F.col("sy")).alias("truth"))


def ground_rule3(spark: SparkSession, d: str, semantics: str = "product") -> DataFrame:
    """(case_id, qi, i, word, truth): a question triple supports a candidate whose widened triple is like it in all three places.

    product: truths are multiplied; soft: bounded sums, max(a + b - 1, 0).
    """
    q = evidence_question(spark, d).select("case_id", F.col("i").alias("qi"), F.col("x").alias("qx"), F.col("r").alias("qr"), F.col("y").alias("qy"))
    p = evidence_picture(spark, d)
    w = word_prior(spark, d).select("case_id", "word")
    rows = q.join(p, "case_id").join(w, "case_id")
    sim = lambda a, b: ((1 + 3 * F.size(F.array_intersect(_grams(a), _grams(b))) / F.size(F.array_union(_grams(a), _grams(b)))) / 4)
    a, b, c = sim("qx", "x"), sim("qr", "r"), sim("qy", "word")
    truth = a * b * c if semantics == "product" else F.greatest(F.greatest(a + b - 1, F.lit(0.0)) + c - 1, F.lit(0.0))
    return rows.select("case_id", "qi", "i", "word", truth.alias("truth"))


def case_network(spark: SparkSession, d: str, case_id: int | None = None):
    """The factor graph of one case: per candidate word an answer node, a candidate node and its evidence; see bp_log for its graph.

    Known nodes: the word's prior and the similarities of the first question and picture triples; weights 1, 1, 2, 2.
    """
    from derivex.models.factor_graph import FactorGraph

    prior = word_prior(spark, d)
    if case_id is None:
        has = prior.join(evidence_question(spark, d).select("case_id").distinct(), "case_id", "left_semi")
        case_id = has.agg(F.min("case_id")).first()[0]
    truth = {r["word"]: (r["t"], r["n"]) for r in ground_rule3(spark, d).where(F.col("case_id") == case_id).groupBy("word").agg(F.max("truth").alias("t"), F.count("*").alias("n")).collect()}
    import math

    nodes, scope, potential, names = [], [], [], {}
    for k, r in enumerate(prior.where(F.col("case_id") == case_id).orderBy(F.desc("prior"), "word").collect()):
        t = truth.get(r["word"], (1 / 64, 1))[0]
        kp, ks, cand, ans = 10 * k + 1, 10 * k + 2, 10 * k + 3, 10 * k + 4
        names[ans] = r["word"]
        names[kp], names[ks] = f"word({r['word']})", f"sim({r['word']})"
        nodes += [(kp, min(max(r["prior"], 0.01), 0.99)), (ks, min(max(t, 0.01), 0.99)), (cand, 0.4), (ans, 0.4)]
        for f, (u, v, w) in enumerate(((kp, cand, 1.0), (ks, cand, 2.0), (cand, ans, 2.0))):
            fid = 100 * k + f + 1
            scope += [(fid, u, 0), (fid, v, 1)]
            potential += [(fid, m, math.exp(-w) if m == 1 else 1.0) for m in range(4)]
    return FactorGraph.from_rows(spark, nodes, scope, potential), names, case_id
