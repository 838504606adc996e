"""Streams: inserts matched on arrival, annotation batches applied by the maintenance step, windows with watermarks."""
from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.recommend import recommend_for
from ..sources.io import durable, fresh_path


def stream_of(df: DataFrame, files: int = 3) -> DataFrame:
    """A table replayed as a file stream, one file per trigger."""
    path = fresh_path(df.sparkSession, "replay")
    df.repartition(files).write.parquet(path)
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return its sink. Append sinks are files; complete ones a memory table."""
    spark, name = stream.sparkSession, f"s{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", fresh_path(spark, "progress")).trigger(availableNow=True)
    if mode == "append":
        path = fresh_path(spark, "sink")
        q = writer.format("parquet").option("path", path).start()
    else:
        q = writer.format("memory").queryName(name).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path) if mode == "append" else spark.table(name)


def each_batch(stream: DataFrame, step) -> None:
    """Call step(batch, batch_id) for every micro-batch; a replayed batch_id is skipped."""
    done: set[int] = set()

    def once(batch: DataFrame, batch_id: int) -> None:
        if batch_id not in done:
            step(batch, batch_id)
            done.add(batch_id)

    q = stream.writeStream.foreachBatch(once).option("checkpointLocation", fresh_path(stream.sparkSession, "progress")).trigger(availableNow=True).start()
    q.awaitTermination()


def recommend_on_insert(stream: DataFrame, rules: DataFrame, att: DataFrame) -> DataFrame:
    """The after-insert trigger: each micro-batch of tuples is matched; the sink is one folder per batch."""
    path = fresh_path(stream.sparkSession, "recommended")
    each_batch(stream, lambda batch, i: recommend_for(batch, rules, att).write.mode("overwrite").parquet(f"{path}/batch_id={i}"))
    return stream.sparkSession.read.parquet(path).drop("batch_id")


def apply_delta_stream(state, stream: DataFrame):
    """Micro-batches of new annotations through the maintenance step; returns the last state."""
    from ..operators.maintenance import apply_delta

    held = {"state": state}

    def step(batch: DataFrame, _: int) -> None:
        held["state"] = apply_delta(held["state"], durable(batch, "delta-batch"))

    each_batch(stream, step)
    return held["state"]


def event_stream(spark: SparkSession, events: DataFrame) -> DataFrame:
    """Events in time order with a proper timestamp."""
    e = events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    path = fresh_path(spark, "events")
    e.repartitionByRange(3, "ts").sortWithinPartitions("ts").write.parquet(path)
    return spark.readStream.schema(e.schema).parquet(path)


def windowed(stream: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "user_id", "n")
