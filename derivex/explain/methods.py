"""Explanations by sampling and what-if inference, and measures of their agreement.

Every method builds its samples as rows, asks one batched what-if for all of them and aggregates the answers.
"""

from __future__ import annotations

from collections.abc import Callable

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from derivex.approx.neighborhood import _uniform
from derivex.graph.model import Graph
from derivex.graph.trace import traced
from derivex.infer.evaluate import KEYS
from derivex.infer.gradient import derivatives
from derivex.infer.whatif import whatif
from derivex.io import cut


def _offsets(graph: Graph, out: DataFrame, mode: str, grid: list[float]) -> DataFrame:
    """(graph_id, sample_id, vid, value): one changed input per sample."""
    inputs = traced(graph, out).inputs().select("graph_id", "vid", F.col("value").alias("base"))
    points = [1.0] if mode == "flip" else grid
    rows = inputs.withColumn("x", F.explode(F.array(*map(F.lit, points)))).withColumn("k", F.row_number().over(W.partitionBy("graph_id", "vid").orderBy("x")))
    value = {"flip": 1 - F.col("base"), "offset": F.col("base") + F.col("x"), "grid": F.col("x")}[mode]
    return rows.withColumn("value", value).select("graph_id", (F.col("vid") * (len(points) + 1) + F.col("k")).cast("long").alias("sample_id"), "vid", "value")


def ice_curve(graph: Graph, out: DataFrame, mode: str = "flip", grid: list[float] | None = None, engine: str = "fast") -> DataFrame:
    """(graph_id, out_vid, vid, value, delta): the output's change for every probed value of every input."""
    samples = cut(_offsets(graph, out, mode, grid or [1.0]))
    got = whatif(graph, out, samples, engine).withColumnRenamed("vid", "out_vid").withColumnRenamed("value", "f")
    base = graph.base().select("graph_id", F.col("vid").alias("out_vid"), "base")
    return samples.join(got, KEYS).join(base, ["graph_id", "out_vid"]).select("graph_id", "out_vid", "vid", "value", (F.col("f") - F.col("base")).alias("delta"))


def ice(graph: Graph, out: DataFrame, mode: str = "flip", grid: list[float] | None = None, engine: str = "fast", normalize: str = "maxabs") -> DataFrame:
    """Influence of each input: its signed largest change (ties to the lowest probed value), normalised and ranked."""
    curve = ice_curve(graph, out, mode, grid, engine)
    score = curve.groupBy("graph_id", "out_vid", "vid").agg(F.max_by("delta", F.struct(F.abs("delta"), -F.col("value"))).alias("score"))
    return ranked(graph, score, "ice", normalize)


def ranked(graph: Graph, score: DataFrame, method: str, normalize: str = "maxabs") -> DataFrame:
    every = W.partitionBy("graph_id", "out_vid")
    norm = F.max(F.abs("score")).over(every) if normalize == "maxabs" else F.sum(F.abs("score")).over(every)
    names = graph.vertices.select("graph_id", "vid", "name")
    return score.withColumn("norm", norm).join(names, ["graph_id", "vid"]).select("graph_id", "out_vid", F.lit(method).alias("method"), "vid", "name", "score", F.when(F.col("norm") > 0, F.col("score") / F.col("norm")).otherwise(0.0).alias("score_norm"),
                                                                                  F.row_number().over(every.orderBy(F.desc(F.abs("score")), "vid")).alias("rank"))


def shapley(graph: Graph, out: DataFrame, background: DataFrame, mode: str = "exact", permutations: int = 64, seed: int = 3, engine: str = "fast") -> DataFrame:
    """Shapley values of the output's inputs against one background value each (graph_id, vid, value).

    exact: all coalitions, for 12 inputs at most; sampled: marginal gains along hash-ordered permutations.
    """
    inputs = cut(traced(graph, out).inputs().select("graph_id", "vid", "value").withColumn("i", F.row_number().over(W.partitionBy("graph_id").orderBy("vid")) - 1))
    n = inputs.groupBy("graph_id").count().agg(F.max("count")).first()[0]
    back = background.select("graph_id", "vid", F.col("value").alias("bg"))
    both = inputs.join(back, ["graph_id", "vid"])
    if mode == "exact":
        if n > 12:
            raise ValueError("exact Shapley values are for 12 inputs at most")
        masks = both.withColumn("mask", F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << n) - 1).cast("long"))))
        on = F.expr("(shiftright(mask, cast(i as int)) & 1) = 1")
        samples = cut(masks.select("graph_id", F.col("mask").alias("sample_id"), "vid", F.when(on, F.col("value")).otherwise(F.col("bg")).alias("value")))
        f = whatif(graph, out, samples, engine).select("graph_id", F.col("sample_id").alias("mask"), F.col("vid").alias("out_vid"), F.col("value").alias("f"))
        fact = [1.0]
        for k in range(1, n + 1):
            fact.append(fact[-1] * k)
        weight: Column = F.element_at(F.array(*[F.lit(fact[k] * fact[n - k - 1] / fact[n]) for k in range(n)]), (F.bit_count("mask") + 1).cast("int"))
        without = masks.where(~on).select("graph_id", "vid", "mask", F.expr("mask | shiftleft(1L, cast(i as int))").alias("with"))
        gain = without.join(f, ["graph_id", "mask"]).join(f.select("graph_id", F.col("mask").alias("with"), "out_vid", F.col("f").alias("g")), ["graph_id", "with", "out_vid"])
        score = gain.groupBy("graph_id", "out_vid", "vid").agg(F.sum(weight * (F.col("g") - F.col("f"))).alias("score"))
    else:
        order = W.partitionBy("graph_id", "p").orderBy(_uniform(seed, F.col("p"), F.col("vid")), "vid")
        placed = both.withColumn("p", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(permutations - 1).cast("long")))).withColumn("at", F.row_number().over(order))
        steps = placed.withColumn("step", F.explode(F.sequence(F.lit(0), F.lit(n))))
        samples = cut(steps.select("graph_id", (F.col("p") * (n + 1) + F.col("step")).alias("sample_id"), "vid", F.when(F.col("at") <= F.col("step"), F.col("value")).otherwise(F.col("bg")).alias("value")))
        f = whatif(graph, out, samples, engine).select("graph_id", "sample_id", F.col("vid").alias("out_vid"), F.col("value").alias("f"))
        here = placed.select("graph_id", "vid", (F.col("p") * (n + 1) + F.col("at")).alias("sample_id"))
        before = here.withColumn("before", F.col("sample_id") - 1)
        gain = before.join(f, KEYS).join(f.select("graph_id", F.col("sample_id").alias("before"), "out_vid", F.col("f").alias("g")), ["graph_id", "before", "out_vid"])
        score = gain.groupBy("graph_id", "out_vid", "vid").agg(F.avg(F.col("f") - F.col("g")).alias("score"))
    return ranked(graph, score, f"shapley_{mode}")


def prediction_difference(graph: Graph, out: DataFrame, background: DataFrame, log_odds: bool = False, engine: str = "fast") -> DataFrame:
    """The output less its mean when one input takes each of its background values (graph_id, vid, value); or the difference in log2 odds."""
    mine = traced(graph, out).inputs().select("graph_id", "vid")
    rows = background.join(mine, ["graph_id", "vid"], "left_semi").withColumn("k", F.row_number().over(W.partitionBy("graph_id", "vid").orderBy("value")))
    rows = cut(rows)
    widest = rows.agg(F.coalesce(F.max("k"), F.lit(0))).first()[0]
    samples = rows.select("graph_id", (F.col("vid") * (widest + 1) + F.col("k")).cast("long").alias("sample_id"), "vid", "value")
    got = whatif(graph, out, samples, engine).select("graph_id", "sample_id", F.col("vid").alias("out_vid"), F.col("value").alias("f"))
    mean = samples.join(got, KEYS).groupBy("graph_id", "out_vid", "vid").agg(F.avg("f").alias("mean")).join(graph.base().select("graph_id", F.col("vid").alias("out_vid"), "base"), ["graph_id", "out_vid"])

    def odds(c: str) -> Column:
        p = F.least(F.greatest(F.col(c), F.lit(1e-6)), F.lit(1 - 1e-6))
        return F.log2(p / (1 - p))

    score = odds("base") - odds("mean") if log_odds else F.col("base") - F.col("mean")
    return ranked(graph, mean.select("graph_id", "out_vid", "vid", score.alias("score")), "pda")


def surrogate_gram(graph: Graph, out: DataFrame, samples: DataFrame, width: float = 1.0, engine: str = "fast") -> DataFrame:
    """Normal equations of the local weighted linear surrogate: (graph_id, i, j, s) with j = -1 for the right-hand side and vid 0 for the intercept."""
    base = graph.base().withColumnRenamed("base", "b")
    z = samples.join(base, ["graph_id", "vid"]).select(*KEYS, "vid", (F.col("value") - F.col("b")).alias("z"))
    weight = z.groupBy(*KEYS).agg(F.exp(-F.sum(F.col("z") * F.col("z")) / (width * width)).alias("w"))
    y = whatif(graph, out, samples, engine).select(*KEYS, F.col("value").alias("y"))
    full = z.unionByName(weight.select(*KEYS, F.lit(0).cast("long").alias("vid"), F.lit(1.0).alias("z"))).join(weight, KEYS)
    right = full.join(y, KEYS).groupBy("graph_id", F.col("vid").alias("i")).agg(F.sum(F.col("w") * F.col("z") * F.col("y")).alias("s")).select("graph_id", "i", F.lit(-1).cast("long").alias("j"), "s")
    other = full.select(*KEYS, F.col("vid").alias("j"), F.col("z").alias("z2"))
    left = full.join(other, KEYS).groupBy("graph_id", F.col("vid").alias("i"), "j").agg(F.sum(F.col("w") * F.col("z") * F.col("z2")).alias("s"))
    return left.unionByName(right)


def local_surrogate(graph: Graph, out: DataFrame, samples: DataFrame, width: float = 1.0, ridge: float = 1e-6, engine: str = "fast") -> DataFrame:
    """Coefficients of the surrogate, solved on the driver: one row and column per input of the explained output."""
    import numpy as np

    rows = surrogate_gram(graph, out, samples, width, engine).collect()
    ids = sorted({r["i"] for r in rows})
    at = {v: k for k, v in enumerate(ids)}
    a, b = np.eye(len(ids)) * ridge, np.zeros(len(ids))
    for r in rows:
        if r["j"] < 0:
            b[at[r["i"]]] += r["s"]
        else:
            a[at[r["i"]], at[r["j"]]] += r["s"]
    x = np.linalg.solve(a, b)
    g, o = out.first()["graph_id"], out.first()["vid"]
    score = graph.steps.sparkSession.createDataFrame([(g, o, v, float(x[at[v]])) for v in ids if v], "graph_id string, out_vid long, vid long, score double")
    return ranked(graph, score, "surrogate")


def anchor_precision(graph: Graph, out: DataFrame, samples: DataFrame, bins: float = 0.5, threshold: float = 0.0, confidence: float = 0.05, engine: str = "fast") -> DataFrame:
    """Single-input anchors: among samples where the input stays in its bin, the share whose thresholded output agrees, with its lower bound and coverage."""
    base = graph.base().withColumnRenamed("base", "b")
    f0 = out.join(graph.base(), ["graph_id", "vid"]).select("graph_id", (F.col("base") > threshold).alias("same_as"))
    y = whatif(graph, out, samples, engine).join(f0, "graph_id").select(*KEYS, ((F.col("value") > threshold) == F.col("same_as")).alias("agrees"))
    total = samples.select(*KEYS).distinct().groupBy("graph_id").agg(F.count("*").alias("total"))
    holds = samples.join(base, ["graph_id", "vid"]).where(F.floor(F.col("value") / bins) == F.floor(F.col("b") / bins)).join(y, KEYS)
    per = holds.groupBy("graph_id", "vid").agg(F.avg(F.col("agrees").cast("double")).alias("precision"), F.count("*").alias("n")).join(total, "graph_id")
    import math

    bound = F.greatest(F.lit(0.0), F.col("precision") - F.sqrt(F.lit(math.log(1 / confidence)) / (2 * F.col("n"))))
    return per.select("graph_id", "vid", "precision", bound.alias("lower"), (F.col("n") / F.col("total")).alias("coverage"))


def anchors(graph: Graph, out: DataFrame, samples: DataFrame, precision: float = 0.9, beam: int = 4, bins: float = 0.5, threshold: float = 0.0, confidence: float = 0.05, engine: str = "fast") -> list[tuple[tuple[int, ...], float, float]]:
    """Smallest input sets whose bins pin the decision: beam search over sets, at most ``beam`` sets per size on the driver."""
    import math

    base = graph.base().withColumnRenamed("base", "b")
    f0 = out.join(graph.base(), ["graph_id", "vid"]).first()["base"] > threshold
    y = whatif(graph, out, samples, engine).select("sample_id", ((F.col("value") > threshold) == F.lit(f0)).alias("agrees"))
    held = cut(samples.join(base, ["graph_id", "vid"]).where(F.floor(F.col("value") / bins) == F.floor(F.col("b") / bins)).groupBy("sample_id").agg(F.collect_set("vid").alias("held")).join(y, "sample_id"))
    inputs = sorted(r["vid"] for r in samples.select("vid").distinct().collect())
    sets: list[tuple[int, ...]] = [()]
    for _ in inputs:
        grown = sorted({tuple(sorted({*s, v})) for s in sets for v in inputs if v not in s})
        if not grown:
            break
        spark = graph.steps.sparkSession
        cand = spark.createDataFrame([(list(s),) for s in grown], "s array<long>")
        stats = cand.join(held, F.size(F.array_except("s", "held")) == 0).groupBy("s").agg(F.avg(F.col("agrees").cast("double")).alias("p"), F.count("*").alias("n"))
        best = stats.withColumn("lower", F.col("p") - F.sqrt(F.lit(math.log(1 / confidence)) / (2 * F.col("n")))).orderBy(F.desc("lower"), F.desc("n"), "s").limit(beam).collect()
        good = [(tuple(r["s"]), r["p"], r["lower"]) for r in best if r["lower"] >= precision]
        if good:
            return good
        sets = [tuple(r["s"]) for r in best]
    return []


def relevance(graph: Graph, out: DataFrame, eps: float = 0.0) -> DataFrame:
    """Layer-wise relevance, a comparator for networks: each step hands its output's relevance to operands by their share z / sum z.

    (graph_id, vid, rel); Affine operands weigh coef * value, activations pass all on.
    """
    from derivex.graph.trace import Parts

    mine = traced(graph, out)
    base = graph.base()
    wide = cut(mine.wide().join(base.withColumnRenamed("vid", "src"), ["graph_id", "src"]).withColumn("z", F.when(F.col("op").isin("Affine"), F.col("coef") * F.col("base")).otherwise(F.col("base"))))
    rel = Parts(out.select("graph_id", "vid").join(base, ["graph_id", "vid"]).select("graph_id", "vid", F.col("base").alias("rel")))
    for level in range(graph.depth(), 0, -1):
        now = rel.all().groupBy("graph_id", "vid").agg(F.sum("rel").alias("rel")).withColumnRenamed("vid", "out_vid")
        here = wide.where(F.col("level") == level).join(now, ["graph_id", "out_vid"])
        total = F.sum("z").over(W.partitionBy("graph_id", "op_id"))
        rel.add(here.withColumn("t", total).select("graph_id", F.col("src").alias("vid"), F.when(F.col("t") != 0, F.col("z") / (F.col("t") + eps * F.signum("t")) * F.col("rel")).otherwise(0.0).alias("rel")))
    return rel.all().groupBy("graph_id", "vid").agg(F.sum("rel").alias("rel"))


def np_first(x) -> float:
    return float(x[0]) if hasattr(x, "__len__") else float(x)


def counterfactual(graph: Graph, out: DataFrame, target: float, max_changes: int = 4, steps: tuple[float, ...] = (-1.0, -0.5, 0.5, 1.0), bounds: tuple[float, float] | None = None, beam: int = 4, want: int = 2, allowed: DataFrame | None = None, engine: str = "fast") -> list[tuple[float, float, dict[int, float]]]:
    """Small changes of few inputs that bring the output to ``target`` or past it: several answers with different input sets.

    Each round every kept candidate is extended by one input, the strongest by |derivative| first, at every step of the grid;
    all are one batched what-if.  The driver keeps ``beam`` candidates.  Answers: (output, distance, changes), re-evaluated.
    """
    spark = graph.steps.sparkSession
    g, o = out.first()["graph_id"], out.first()["vid"]
    if engine == "local":
        from derivex.infer.kernel import per_graph

        ders = per_graph(graph, out, lambda own, name, v: [(name, i, float(np_first(x))) for i, x in own.traced(v).gradients(v, {}, 1)[1].items()], "graph_id string, vid long, der double")
    else:
        _, ders = derivatives(graph, out)
    inputs = graph.inputs()  # those the output does not derive from have no derivative and drop out below
    if allowed is not None:
        inputs = inputs.join(allowed, ["graph_id", "vid"], "left_semi")
    top = inputs.join(ders.select("graph_id", "vid", "der"), ["graph_id", "vid"]).orderBy(F.desc(F.abs("der")), "vid").limit(4 * max_changes).collect()
    base = {r["vid"]: r["value"] for r in top}
    f0 = graph.vertices.where((F.col("vid") == o) & (F.col("graph_id") == g)).first()["value"]
    def values(tried: list[dict[int, float]]) -> dict[int, float]:
        rows = [(g, i, v, float(x)) for i, c in enumerate(tried) for v, x in c.items()]
        return {r["sample_id"]: r["value"] for r in whatif(graph, out, spark.createDataFrame(rows, "graph_id string, sample_id long, vid long, value double"), engine).collect()}

    return small_changes(base, f0, target, values, max_changes, steps, bounds, beam, want)


def small_changes(base: dict[int, float], f0: float, target: float, values: Callable[[list[dict[int, float]]], dict[int, float]], max_changes: int, steps: tuple[float, ...], bounds: tuple[float, float] | None, beam: int, want: int) -> list[tuple[float, float, dict[int, float]]]:
    """The search of ``counterfactual`` over inputs ``base``, the strongest first; ``values`` tells the output of every candidate."""
    up = target >= f0
    done: list[tuple[float, float, dict[int, float]]] = []
    queue: list[dict[int, float]] = [{}]
    for _ in range(max_changes):
        tried: list[dict[int, float]] = []
        for own in queue:
            for v in base:
                if v in own:
                    continue
                for s in steps:
                    x = base[v] + s if bounds is None else min(max(base[v] + s, bounds[0]), bounds[1])
                    if x != base[v]:
                        tried.append(own | {v: x})
        if not tried:
            break
        got = values(tried)
        distance = [sum(abs(x - base[v]) for v, x in c.items()) for c in tried]
        hit = [i for i in got if (got[i] >= target if up else got[i] <= target)]
        names = {frozenset(c) for _, _, c in done}
        for i in sorted(hit, key=lambda i: (len(tried[i]), distance[i], i)):
            if frozenset(tried[i]) not in names and len(done) < want:
                names.add(frozenset(tried[i]))
                done.append((got[i], distance[i], tried[i]))
        if len(done) >= want:
            break
        order = sorted((i for i in got if i not in set(hit)), key=lambda i: (abs(target - got[i]), distance[i], i))
        queue, sets = [], set()
        for i in order:
            if frozenset(tried[i]) not in sets and len(queue) < beam:
                sets.add(frozenset(tried[i]))
                queue.append(tried[i])
    return done


def counterfactual_graphs(graph: Graph, out: DataFrame, rise: float, max_changes: int = 4, steps: tuple[float, ...] = (-1.0, -0.5, 0.5, 1.0), bounds: tuple[float, float] | None = None, beam: int = 4, want: int = 2) -> DataFrame:
    """(graph_id, answer, output, distance, vid, value): the counterfactuals of every graph, whose output is to rise by ``rise`` or
    more.  The same search as ``counterfactual``, whole in one task for each graph."""
    from derivex.infer.kernel import LocalGraph, per_graph

    def work(local: LocalGraph, name: str, o: int) -> list[tuple]:
        own = local.traced(o)
        ders = own.gradients(o, {}, 1)[1]
        top = sorted((v for v in own.inputs if v in ders), key=lambda v: (-abs(np_first(ders[v])), v))[: 4 * max_changes]
        base = {v: own.base[v] for v in top}

        def values(tried: list[dict[int, float]]) -> dict[int, float]:
            changed = {v: np.array([c.get(v, base[v]) for c in tried]) for v in base}
            return dict(enumerate(own.value(o, changed, len(tried)).tolist()))

        found = small_changes(base, own.base[o], own.base[o] + rise, values, max_changes, steps, bounds, beam, want)
        return [(name, i, float(f), float(distance), v, float(y)) for i, (f, distance, c) in enumerate(found) for v, y in sorted(c.items())]

    return per_graph(graph, out, work, "graph_id string, answer long, output double, distance double, vid long, value double")


TOOLS = [("ICE", "post-hoc", True, ""), ("SHAP", "post-hoc", True, ""), ("PDA", "post-hoc", True, ""), ("counterfactual objective", "post-hoc", True, ""), ("LIME", "post-hoc", True, ""), ("anchors", "post-hoc", True, ""),
         ("LRP", "post-hoc", False, "reads the model's layers itself"), ("tree ensemble feature tweaking", "post-hoc", False, "reads the trees themselves"), ("ante-hoc", "ante-hoc", False, "acts before inference")]
MODELS = [("linear regression", "not essential"), ("logistic regression", "not essential"), ("neural network", "suitable"), ("decision tree", "not essential"), ("random forest", "suitable"), ("naive Bayes", "not essential"), ("Bayesian network", "suitable"), ("Markov network", "suitable"), ("k-means", "suitable"), ("Gaussian mixture", "not suitable"), ("deep Q network", "suitable"), ("Q table", "not essential")]


def explain(graph: Graph, out: DataFrame, method: str = "ice", slim: Graph | None = None, engine: str = "fast", **options) -> DataFrame:
    """Run an explanation by name on the full graph or a slimmed one; tools that do not fit are refused with the reason."""
    g = slim or graph
    run = {"ice": ice, "shapley": shapley, "pda": prediction_difference, "surrogate": local_surrogate}
    if method not in run:
        raise ValueError(next((f"{n}: {why}" for n, _, ok, why in TOOLS if n.lower() == method.lower() and not ok), f"no method {method}"))
    return run[method](g, out, engine=engine, **options)


# --- agreement of explanations ---------------------------------------------------------------------------------------------


def topk_overlap(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """(k, shared, share, jaccard, prefix): how many of the top k inputs two explanations share, and how long they agree from the top."""
    x, y = a.where(F.col("rank") <= k).select("vid", F.col("rank").alias("ra")), b.where(F.col("rank") <= k).select("vid", F.col("rank").alias("rb"))
    both = x.join(y, "vid", "full")
    same = a.select("rank", "vid").join(b.select("rank", F.col("vid").alias("other")), "rank", "left").where(F.col("rank") <= k).agg(F.coalesce(F.min(F.when(~F.col("vid").eqNullSafe(F.col("other")), F.col("rank"))) - 1, F.max("rank")).cast("long").alias("prefix"))
    shared = F.sum((F.col("ra").isNotNull() & F.col("rb").isNotNull()).cast("long"))
    return both.agg(shared.alias("shared"), (shared / k).alias("share"), (shared / F.count("*")).alias("jaccard")).join(same, how="cross").select(F.lit(k).alias("k"), "shared", "share", "jaccard", "prefix")


def inversions(order: list[int]) -> int:
    """Pairs in the wrong order, by a tree of counts over the ranks' places."""
    place = {v: k for k, v in enumerate(sorted(order), 1)}
    tree, found = [0] * (len(order) + 1), 0
    for seen, v in enumerate(order):
        k, smaller = place[v], 0
        while k:
            smaller += tree[k]
            k &= k - 1
        found += seen - smaller
        k = place[v]
        while k < len(tree):
            tree[k] += 1
            k += k & -k
    return found


def rank_correlation(a: DataFrame, b: DataFrame) -> DataFrame:
    """Kendall's tau and Spearman's rho over the inputs both explanations rank; one explanation's inputs fit a task."""
    import numpy as np
    import pandas as pd

    both = a.select("vid", F.col("rank").alias("ra")).join(b.select("vid", F.col("rank").alias("rb")), "vid")

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        n = len(pdf)
        wrong = inversions(pdf.sort_values("ra").rb.tolist())
        return pd.DataFrame({"tau": [1 - 4 * wrong / (n * (n - 1)) if n > 1 else float("nan")], "rho": [float(np.corrcoef(pdf.ra, pdf.rb)[0, 1]) if n > 1 else float("nan")]})

    return both.groupBy(F.lit(1).alias("g")).applyInPandas(one, "tau double, rho double")


def influence_histogram(explained: DataFrame, thresholds: tuple[float, ...] = (0.01, 0.0001)) -> DataFrame:
    parts = [explained.agg(F.count_if(F.abs("score") > t).alias("n")).select(F.lit(t).alias("threshold"), "n") for t in thresholds]
    return reduce(DataFrame.unionByName, parts)
