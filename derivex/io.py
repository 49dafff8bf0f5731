"""Loaders of the given tables, intermediate tables and the graph store."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
_written: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors (``spark.checkpoint.dir``); a local one only where none is named."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            import tempfile

            named = tempfile.mkdtemp(prefix="derivex-shared-")
        context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def _clean() -> None:
    for spark, path in _written:
        try:
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the JVM may be gone when the interpreter ends
            return


atexit.register(_clean)


def cut(df: DataFrame) -> DataFrame:
    """Cut a loop's lineage: write to the shared folder and read again; survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    _written.append((spark, path))
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def save_graph(graph, path: str, buckets: int = 16) -> None:
    """Write a graph: operands by bucket of graph_id and by level, so that level loops prune partitions."""
    from pyspark.sql import functions as F

    for name in ("steps", "operands", "vertices"):
        part = getattr(graph, name).withColumn("bucket", F.pmod(F.hash("graph_id"), F.lit(buckets)))
        part.repartition("bucket", "level").sortWithinPartitions("graph_id").write.mode("overwrite").partitionBy("bucket", "level").parquet(f"{path}/{name}")


def load_graph(spark: SparkSession, path: str):
    from derivex.graph.model import Graph
    from derivex.schema import OPERAND, STEP, VERTEX

    def one(name: str, schema):
        return spark.read.parquet(f"{path}/{name}").select(*[f.name for f in schema])

    return Graph(one("steps", STEP), one("operands", OPERAND), one("vertices", VERTEX))
