"""Clustering and deletion on the embeddings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from derivex.io import table
from derivex.models.kmeans import KMeansLog, first_points, quantised


def points(spark: SparkSession, d: str, n: int | None = None) -> DataFrame:
    """All vectors, or the n with the lowest ids: the sizes of a sweep."""
    rows = table(spark, d, "embeddings")
    return quantised(rows if n is None else rows.where(f"vec_id < {n}"))


def fitted(spark: SparkSession, d: str, n: int | None, k: int, max_iter: int) -> tuple[DataFrame, KMeansLog]:
    own = points(spark, d, n)
    return own, KMeansLog.fit(own, first_points(own, k), max_iter)
