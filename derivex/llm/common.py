"""Helpers shared by the text operators: loading, shared-folder stashes, batch slicing."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, the only separator of words in every operator here.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
#: Bytes of text that a Python kernel holds as one working block.
BLOCK_BYTES = 4 << 20
#: Rows of a batch that goes to Python.
ROWS_PER_BATCH = 1000
#: Spark's setting that removes a query's shuffle files when it ends.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_stashed: list[tuple[SparkSession, str]] = []


def small_batches(spark: SparkSession) -> None:
    """Bound the bytes of a batch of rows on its way to Python: batches are counted in rows, and texts can be long."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", ROWS_PER_BATCH)
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", BLOCK_BYTES)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``); a local one only where none is named."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            import tempfile

            named = tempfile.mkdtemp(prefix="derivex-shared-")
        context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def _remove_stashed() -> None:
    for spark, path in _stashed:
        try:
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the JVM may be gone when the interpreter ends
            return


atexit.register(_remove_stashed)


def stash(df: DataFrame) -> DataFrame:
    """Cut lineage: write ``df`` as Parquet in the shared folder and read it back.

    Unlike executor-local caches this survives lost executors; the files go when the driver ends.  The shuffles of the write go
    with its end: nothing reads them again.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stash-{uuid.uuid4().hex}"
    _stashed.append((spark, path))
    before = spark.conf.get(SHUFFLES_GO, None)
    spark.conf.set(SHUFFLES_GO, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        if before is None:
            spark.conf.unset(SHUFFLES_GO)
        else:
            spark.conf.set(SHUFFLES_GO, before)
    return spark.read.schema(df.schema).parquet(path)


def most_frequent(counted: DataFrame, size: int) -> list:
    """The ``size`` most frequent words of partial counts (word, n), ties by the word; at most ``size`` words come to the driver."""
    summed = stash(counted.groupBy("word").agg(F.sum("n").alias("n")))
    # a coarse histogram of counts bounds what the final sort takes: each task would else send ``size`` rows of its own
    level = F.floor(F.log2("n") * 16).cast("int")
    cut, held = 0, 0
    for r in sorted(summed.groupBy(level.alias("level")).count().collect(), key=lambda r: -r["level"]):  # at most 16 * 64 rows
        cut, held = r["level"], held + r["count"]
        if held >= size:
            break
    return [r.word for r in summed.where(level >= cut).orderBy(F.desc("n"), "word").limit(size).collect()]


def checked_broadcast(df: DataFrame, rows: int, limit: int) -> DataFrame:
    """Mark ``df`` for broadcast if ``rows`` (its counted size) is within ``limit``; else leave the choice to the planner."""
    return F.broadcast(df) if rows <= limit else df


def blocks(batches: Iterator[pa.RecordBatch], text: str, limit: int = BLOCK_BYTES) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Slices of the batches whose texts have about ``limit`` bytes (one text may have more), with the texts; null is empty."""
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(text))
        sizes = np.asarray(pa.compute.fill_null(pa.compute.binary_length(column), 0)) if len(batch) else np.zeros(0, int)
        start, held = 0, 0
        for i, size in enumerate(sizes):
            if held and held + size > limit:
                yield batch.slice(start, i - start), [x or "" for x in column.slice(start, i - start).to_pylist()]
                start, held = i, 0
            held += int(size)
        if start < len(batch):
            yield batch.slice(start), [x or "" for x in column.slice(start).to_pylist()]
