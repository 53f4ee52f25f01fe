"""Streams of events and queries: windows, sessions, duplicates, joins, late rows and state."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from headmod.sources.folders import fresh_folder

EVENT_SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The events table as a file stream, with its time as a timestamp (an event time must have a zone)."""
    raw = spark.readStream.schema(EVENT_SCHEMA).option("pathGlobFilter", "events*.parquet").option("maxFilesPerTrigger", files_per_batch).parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all there is, each batch written to the shared folder, and read the result.

    A batch is written to a folder of its own number, so one that is run again after a failure replaces itself.
    """
    spark = stream.sparkSession
    folder, schema = fresh_folder(spark, "stream"), stream.schema

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/{'whole' if mode == 'complete' else f'batch={number}'}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}-progress").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    out = spark.read.schema(schema).parquet(f"{folder}/whole" if mode == "complete" else folder)
    return out.select(*schema.names)


def tumbling(events: DataFrame, length: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, length: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length, step)).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("start"), "n")


def first_seen(events: DataFrame, keys: list[str], late: str = "400 days") -> DataFrame:
    """One row for each key within the watermark's reach."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys).select(*keys)


def click_pairs(events: DataFrame, seconds: int = 3600, late: str = "2 hours") -> DataFrame:
    """Views and the clicks of the same user within some seconds: a join of two streams with bounded state."""
    v = events.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("vt")).withWatermark("vt", late)
    c = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("ts").alias("ct")).withWatermark("ct", late)
    return v.join(c, F.expr(f"user_id = u and ct >= vt and ct <= vt + interval {seconds} seconds")).select("view_id", "click_id")


def running_counts(events: DataFrame, silent_days: int | None = None) -> DataFrame:
    """user_id, n after each batch: events of each user so far.

    With ``silent_days`` a user's state is dropped after so long without an event; such a stream has timers and so
    never ends by itself, not even when all that is available was read.
    """
    timeout = GroupStateTimeout.NoTimeout if silent_days is None else GroupStateTimeout.ProcessingTimeTimeout

    def update(key, batches, state):
        if state.hasTimedOut:
            state.remove()
            return
        n = (state.get[0] if state.exists else 0) + sum(len(pdf) for pdf in batches)
        state.update((n,))
        if silent_days is not None:
            state.setTimeoutDuration(silent_days * 24 * 3600 * 1000)
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    return events.select("user_id").groupBy("user_id").applyInPandasWithState(update, "user_id long, n long", "n long", "update", timeout)
