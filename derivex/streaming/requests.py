"""Streams of inference, explanation and delete requests: windows, late data, dedup, joins, state, maintenance.

The event table's timestamps carry no zone; they become instants in the session's zone before any watermark.
"""

from __future__ import annotations

import json
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from derivex.io import shared_dir, table
from derivex.models.kmeans import KMeansLog, delete_points
from derivex.registry import query


_FIRST, _LAST = -(1 << 63), (1 << 63) - 1


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a file stream with an event time in ``at``."""
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").option("recursiveFileLookup", "true").parquet(sf_dir).withColumn("at", F.col("ts").cast("timestamp"))


def event_batches(spark: SparkSession, schema, path: str) -> DataFrame:
    """A stream over folders of events that are added one after another."""
    return spark.readStream.schema(schema).option("recursiveFileLookup", "true").parquet(path).withColumn("at", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append", base: str | None = None, progress: list[dict] | None = None) -> DataFrame:
    """Run a stream over what is there, into Parquet in the shared folder, and return the rows.

    append: the rows let out.  complete: the last batch's whole result.  update: the rows of every batch that changed; a key may come
    in several batches.  With ``base``, a later call goes on from there.  ``progress`` takes the batches' reports.
    """
    spark = stream.sparkSession
    base = base or f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    out = f"{base}/out"
    writer = stream.writeStream.option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True)
    if mode == "append":
        writer = writer.format("parquet").option("path", out)
    else:
        # written by the tasks, as results grow with the input; a batch that is replayed overwrites its own folder
        spark.createDataFrame([], stream.schema).write.mode("ignore").parquet(f"{out}/batch" if mode == "complete" else f"{out}/none")
        writer = writer.foreachBatch(lambda batch, number: batch.write.mode("overwrite").parquet(f"{out}/batch" if mode == "complete" else f"{out}/batch-{number}"))
    run = writer.start()
    run.awaitTermination()
    if progress is not None:
        progress += [json.loads(p.json) if hasattr(p, "json") else dict(p) for p in run.recentProgress]
    reader = spark.read.schema(stream.schema)
    return reader.parquet(out) if mode == "append" else reader.option("recursiveFileLookup", "true").parquet(out)


def tumbling(events: DataFrame, width: str = "1 day", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("at", late).groupBy(F.window("at", width), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("at", width, slide)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    return events.withWatermark("at", gap).groupBy(F.session_window("at", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str = "2 hours") -> DataFrame:
    return events.withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, template: DataFrame) -> DataFrame:
    """Requests joined with a static table by event type."""
    return events.join(template, "event_type")


def explained_predictions(events: DataFrame, within: str = "1 day") -> DataFrame:
    """Purchases (explanation requests) with the views (predictions) of the same user up to a day before; both sides bounded by watermarks."""
    views = events.where("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("at").alias("seen"), F.col("event_id").alias("view_id")).withWatermark("seen", "2 hours")
    asks = events.where("event_type = 'purchase'").select("user_id", F.col("at").alias("asked"), F.col("event_id").alias("ask_id")).withWatermark("asked", "2 hours")
    return asks.join(views, F.expr(f"user_id = viewer and seen <= asked and seen >= asked - interval {within}")).select("ask_id", "view_id")


def latest_value(events: DataFrame) -> DataFrame:
    """Arbitrary state: each user's count and latest value that is not null, updated per batch.

    A user's rows come in several parts and in any order, within a batch too, so the state holds the time and id of its value.
    """

    def update(key, parts, state):
        count, at, event, last = state.get if state.exists else (0, _FIRST, _FIRST, None)
        for pdf in parts:
            count += len(pdf)
            own = pdf[pdf.held]
            if len(own):
                newest = own.iloc[np.lexsort((own.event_id, own.us))[-1]]
                if last is None or (newest.us, newest.event_id) >= (at, event):
                    at, event, last = int(newest.us), int(newest.event_id), float(newest.value)
        state.update((count, at, event, last))
        yield pd.DataFrame({"user_id": [key[0]], "n": [count], "last_value": [last]})

    # null times and ids come last, as in SQL's order of structs
    rows = events.select("user_id", F.coalesce(F.unix_micros("at"), F.lit(_LAST)).alias("us"), F.coalesce("event_id", F.lit(_LAST)).alias("event_id"), "value", F.col("value").isNotNull().alias("held"))
    return rows.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, last_value double", "n long, us long, event_id long, last_value double", "update", "NoTimeout")


def maintain(stream: DataFrame, path: str) -> None:
    """Append a stream's rows batch by batch; a batch that is replayed overwrites its own folder, so restarts add nothing twice."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={number}")

    stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()


def stream_deletes(log: KMeansLog, requests: DataFrame, path: str) -> list[KMeansLog]:
    """Delete requests (pid) applied to a clustering log per micro-batch; the last entry is the current log."""
    logs = [log]

    def apply(batch: DataFrame, number: int) -> None:
        ids = batch.select("pid").distinct()
        if not ids.isEmpty():
            logs.append(delete_points(logs[-1], ids).log)

    requests.writeStream.foreachBatch(apply).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return logs


_DAY = "date_trunc('day', ts)"


def windows(events: DataFrame, width: str = "1 day") -> DataFrame:
    """Counts that are kept for good: every window stays in the result (complete mode)."""
    return events.groupBy(F.window("at", width), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


@query("stream_tumbling", f"SELECT strftime({_DAY}, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    return drain(windows(event_stream(spark, d)), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("stream_sliding", f"SELECT strftime(d, '%Y-%m-%d') AS day, sum(n)::BIGINT AS n FROM (SELECT {_DAY} AS d, count(*) AS n FROM events GROUP BY 1 UNION ALL SELECT {_DAY} - INTERVAL 1 DAY, count(*) FROM events GROUP BY 1) GROUP BY 1")
def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    return drain(sliding(event_stream(spark, d)), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n")


@query("stream_session", """SELECT user_id, count(DISTINCT s) AS sessions FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id""")
def stream_session(spark: SparkSession, d: str) -> DataFrame:
    return drain(sessions(event_stream(spark, d)), "complete").groupBy("user_id").agg(F.count("*").alias("sessions"))


@query("stream_dedup", "SELECT event_id FROM events")
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Requests that come twice are answered once."""
    e = event_stream(spark, d)
    return drain(e.unionByName(event_stream(spark, d).where("event_id % 3 = 0")).dropDuplicates(["event_id"]).select("event_id"))


@query("stream_enrich", "SELECT event_id, CASE event_type WHEN 'purchase' THEN 'explain' ELSE 'infer' END AS verb FROM events WHERE event_type IN ('purchase', 'view')")
def stream_enrich(spark: SparkSession, d: str) -> DataFrame:
    verbs = spark.createDataFrame([("purchase", "explain"), ("view", "infer")], "event_type string, verb string")
    return drain(enriched(event_stream(spark, d), F.broadcast(verbs)).select("event_id", "verb"))


@query("stream_interval_join", "SELECT a.event_id AS ask_id, v.event_id AS view_id FROM events a JOIN events v ON a.user_id = v.user_id AND v.ts <= a.ts AND v.ts >= a.ts - INTERVAL 1 DAY WHERE a.event_type = 'purchase' AND v.event_type = 'view'")
def stream_interval_join(spark: SparkSession, d: str) -> DataFrame:
    return drain(explained_predictions(event_stream(spark, d)))


@query("stream_state", "SELECT user_id, count(*) AS n, arg_max(value, (ts, event_id))::DOUBLE AS last_value FROM events GROUP BY user_id")
def stream_state(spark: SparkSession, d: str) -> DataFrame:
    """A user that comes in several batches has a row of each; the last one has the largest count."""
    rows = drain(latest_value(event_stream(spark, d)), "update")
    return rows.groupBy("user_id").agg(F.max_by(F.struct("n", "last_value"), "n").alias("x")).select("user_id", "x.n", "x.last_value")


@query("stream_maintain", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_maintain(spark: SparkSession, d: str) -> DataFrame:
    """Rows that micro-batches have appended, read back."""
    path = f"{shared_dir(spark)}/maintained-{uuid.uuid4().hex}"
    maintain(event_stream(spark, d), path)
    return spark.read.parquet(f"{path}/rows").groupBy("event_type").agg(F.count("*").alias("n"))


@query("stream_late", "SELECT count(*) AS late, (SELECT count(*) FROM events) AS first_batch FROM events WHERE event_id IN (SELECT event_id FROM events ORDER BY ts, event_id LIMIT 5)")
def stream_late(spark: SparkSession, d: str) -> DataFrame:
    """All events, then the five earliest again: these are behind the watermark of two hours by then, and are dropped and counted."""
    events = table(spark, d, "events")
    path = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    events.coalesce(1).write.parquet(f"{path}/in/batch=1")
    once = lambda: event_batches(spark, events.schema, f"{path}/in").withWatermark("at", "2 hours").dropDuplicates(["event_id", "at"])
    drain(once(), base=path)
    events.orderBy("ts", "event_id").limit(5).coalesce(1).write.parquet(f"{path}/in/batch=2")
    progress: list[dict] = []
    drain(once(), base=path, progress=progress)
    dropped = sum(op["numRowsDroppedByWatermark"] for p in progress for op in p["stateOperators"])
    return spark.createDataFrame([(dropped, events.count())], "late long, first_batch long")


@query("stream_delete_requests", "SELECT * FROM (VALUES (1, 1, 0), (1, 2, 0), (1, 3, 0), (1, 4, 1), (2, 1, 0), (2, 2, 0), (2, 3, 1), (2, 4, 1), (3, 1, 0), (3, 2, 0), (3, 3, 1), (3, 4, 1)) t(iter, pid, c)")
def stream_delete_requests(spark: SparkSession, d: str) -> DataFrame:
    """A stream that asks for the deletion of the last of five points on a line."""
    points = spark.createDataFrame([(i + 1, [float(v)]) for i, v in enumerate((0, 1, 3, 4, 9))], "pid long, v array<double>")
    log = KMeansLog.fit(points, {0: [0.0], 1: [6.0]})
    path = f"{shared_dir(spark)}/deletes-{uuid.uuid4().hex}"
    spark.createDataFrame([(5,)], "pid long").write.parquet(f"{path}/in")
    requests = spark.readStream.schema("pid long").parquet(f"{path}/in")
    return stream_deletes(log, requests, path)[-1].assignments().select(F.col("iter"), F.col("pid").cast("int").alias("pid"), "c")


@query("stream_live_tumbling")
def stream_live_tumbling(spark: SparkSession, d: str) -> DataFrame:
    """What the watermark has let out so far."""
    return drain(tumbling(event_stream(spark, d)))
