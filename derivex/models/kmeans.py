"""Lloyd's k-means with a log of every iteration, and exact deletion of points from the log.

The model (k centroids with their sizes and sums) is of a size that its shape fixes; it stands on the driver and goes to every
task.  Points and assignments stay in tables.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from derivex.io import cut

Vectors = dict[int, list[float]]


def quantised(embeddings: DataFrame, key: str = "vec_id", column: str = "embedding") -> DataFrame:
    """(pid, v): vectors cut to multiples of 1/1024, so that sums are exact in any order."""
    return embeddings.select(F.col(key).alias("pid"), F.transform(column, lambda x: F.floor(x.cast("double") * 1024) / 1024).alias("v"))


def first_points(points: DataFrame, k: int) -> DataFrame:
    """(c, vec): copies of the k points with the lowest ids, constants from then on."""
    rows = points.orderBy("pid").limit(k).collect()
    return points.sparkSession.createDataFrame([(i, list(r["v"])) for i, r in enumerate(rows)], "c int, vec array<double>")


def _model_row(spark: SparkSession, name: str, vectors: Vectors) -> DataFrame:
    return spark.createDataFrame([([(c, vectors[c]) for c in sorted(vectors)],)], f"{name} array<struct<c:int,vec:array<double>>>")


def _nearest(name: str) -> Column:
    """(dist, c) of the nearest of the centroids in ``name``, ties to the lowest id."""
    return F.array_min(F.transform(name, lambda x: F.struct(F.aggregate(F.zip_with("v", x["vec"], lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, y: s + y).alias("dist"), x["c"].alias("c"))))


def _placed(rows: DataFrame, best: Column) -> DataFrame:
    return rows.withColumn("best", best).select("pid", "v", F.col("best")["c"].alias("c"), F.col("best")["dist"].alias("dist"), "was")


def assign(rows: DataFrame, vectors: Vectors) -> DataFrame:
    """(pid, v, c, dist, was): nearest centroid and the one before.  ``rows``: pid, v, was."""
    return _placed(rows.join(F.broadcast(_model_row(rows.sparkSession, "cs", vectors)), how="cross"), _nearest("cs"))


@dataclass
class Totals:
    """Sizes and vector sums of the clusters, and how many points moved into this iteration."""

    n: dict[int, int] = field(default_factory=dict)
    vsum: Vectors = field(default_factory=dict)
    moved: int = 0


def sums(rows: DataFrame, dims: int) -> Totals:
    """``rows``: c, v, sign, moved; one aggregation, combined before the shuffle; k rows come to the driver."""
    got = rows.groupBy("c").agg(F.sum("sign").alias("n"), F.sum("moved").alias("moved"), F.array(*[F.sum(F.col("sign") * F.col("v")[i]) for i in range(dims)]).alias("s")).collect()
    return Totals({r["c"]: r["n"] for r in got}, {r["c"]: list(r["s"]) for r in got}, sum(r["moved"] for r in got))


def means(totals: Totals, before: Vectors) -> Vectors:
    """Means; an empty cluster keeps its vector."""
    return {c: [x / totals.n[c] for x in totals.vsum[c]] if totals.n.get(c) else v for c, v in before.items()}


@dataclass
class KMeansLog:
    """assigns[i]: (pid, v, c, dist, was) under centroids[i]; totals[i] their sums; centroids[i + 1] the means of these."""

    assigns: list[DataFrame]
    totals: list[Totals]
    centroids: list[Vectors]

    @property
    def stopped_at(self) -> int:
        return len(self.assigns)

    @classmethod
    def fit(cls, points: DataFrame, init: DataFrame | Vectors, max_iter: int = 20, log: "KMeansLog | None" = None) -> "KMeansLog":
        """Iterate until no point moves.  With ``log``, continue from its last iteration."""
        if log is None:
            log = cls([], [], [init if isinstance(init, dict) else {r["c"]: list(r["vec"]) for r in init.collect()}])
        dims = len(next(iter(log.centroids[0].values()), []))
        while len(log.assigns) < max_iter:
            before = log.assigns[-1].select("pid", "v", F.col("c").alias("was")) if log.assigns else points.select("pid", "v", F.lit(None).cast("int").alias("was"))
            log.assigns.append(cut(assign(before, log.centroids[-1])))
            log.totals.append(sums(log.assigns[-1].select("c", "v", F.lit(1).cast("long").alias("sign"), F.expr("cast(was is null or was <> c as long)").alias("moved")), dims))
            log.centroids.append(means(log.totals[-1], log.centroids[-1]))
            if not log.totals[-1].moved:
                break
        return log

    def assignments(self) -> DataFrame:
        return reduce(DataFrame.unionByName, (a.select(F.lit(i + 1).alias("iter"), "pid", "c") for i, a in enumerate(self.assigns)))


@dataclass
class Deletion:
    log: KMeansLog
    work: list[tuple[int, int, int, int, int]]  # iteration, touched centroids, points compared with all k, points that left the log, distances


def delete_points(log: KMeansLog, ids: DataFrame, max_iter: int = 20) -> Deletion:
    """The log as if the points ``ids`` (pid) had never been there, by replaying what the deletion touches.

    In iteration i only centroids that lost a deleted point, or that points moved in or out of against the log in iteration
    i - 1, differ from the log; an empty cluster stays touched while the vector it keeps is.  A point keeps its logged nearest
    unless that one is touched or a touched one came nearer: points whose own centroid is touched compare with all k, the rest
    with the touched few, in one pass over the logged rows.  Sums change by what went and what moved.  While nothing is touched
    the logged rows stand as they are and nothing is written.  When the new run is stable earlier, the later log is dropped; when
    the logged run ends first, training goes on.
    """
    new = KMeansLog([], [], [log.centroids[0]])
    work: list[tuple[int, int, int, int, int]] = []
    spark, k = ids.sparkSession, len(log.centroids[0])
    dims = len(next(iter(log.centroids[0].values()), []))
    ids = cut(ids.select("pid").distinct())
    moved: DataFrame | None = None  # pid, now: points that are elsewhere than in the log's iteration before
    for i, logged in enumerate(log.assigns):
        vectors = new.centroids[-1]
        touched = {c: v for c, v in vectors.items() if v != log.centroids[i][c]}
        left = logged.join(ids, "pid", "left_anti")
        rows = left.withColumn("logged", F.col("c"))
        if moved is not None:
            rows = rows.join(moved, "pid", "left").withColumn("was", F.coalesce("now", "was"))
        if touched:
            own = F.col("c").isin(list(touched))
            both = rows.join(F.broadcast(_model_row(spark, "cs", vectors).join(_model_row(spark, "few", touched), how="cross")), how="cross")
            best = F.when(own, _nearest("cs")).otherwise(F.least(F.struct("dist", "c"), _nearest("few")))
            rows = both.withColumn("best", best).select("pid", "v", F.col("best")["c"].alias("c"), F.col("best")["dist"].alias("dist"), "was", "logged")
        if touched or moved is not None:
            rows = cut(rows)
        new.assigns.append(rows.select("pid", "v", "c", "dist", "was"))
        # one aggregation: what the log's totals lose and gain, and whether any point moved
        sign = lambda x: F.lit(x).cast("long").alias("sign")
        none = F.lit(0).cast("long").alias("moved")
        gone = logged.join(ids, "pid", "left_semi")
        parts = [gone.select("c", "v", sign(-1), none), gone.select((-2 - F.col("c")).alias("c"), "v", sign(1), none)]
        if i:
            parts.append(rows.where("was <> c").select("c", "v", sign(0), F.lit(1).cast("long").alias("moved")))
        if touched:
            off = rows.where("c <> logged")
            parts += [off.select(F.col("logged").alias("c"), "v", sign(-1), none), off.select("c", "v", sign(1), none), off.select(F.lit(-1).alias("c"), "v", sign(1), none)]
        delta = sums(reduce(DataFrame.unionByName, parts), dims)
        elsewhere = delta.n.pop(-1, 0)
        lost = {-2 - c: delta.n.pop(c) for c in [c for c in delta.n if c < -1]}
        old = log.totals[i]
        totals = Totals(dict(old.n), dict(old.vsum), delta.moved)
        for c, n in delta.n.items():
            totals.n[c] = totals.n.get(c, 0) + n
            totals.vsum[c] = [a + b for a, b in zip(totals.vsum.get(c, [0.0] * dims), delta.vsum[c])]
        new.totals.append(totals)
        new.centroids.append(means(totals, vectors))
        total = sum(totals.n.values())
        # compared with all k are the points that the log has in touched centroids, less the deleted ones among them
        redone = sum(old.n.get(c, 0) - lost.get(c, 0) for c in touched)
        work.append((i + 1, len(touched), redone, elsewhere, redone * k + (total - redone) * len(touched)))
        moved = rows.where("c <> logged").select("pid", F.col("c").alias("now")) if elsewhere else None
        if i and not delta.moved:
            return Deletion(new, work)
    points = log.assigns[0].join(ids, "pid", "left_anti").select("pid", "v")
    done = KMeansLog.fit(points, log.centroids[0], max_iter, new)
    for i in range(len(work), done.stopped_at):  # training that went on compares all points with all centroids
        work.append((i + 1, k, sum(done.totals[i].n.values()), done.totals[i].moved, sum(done.totals[i].n.values()) * k))
    return Deletion(done, work)
