"""Structured Streaming over x-ordered events: x is event time, so a watermark is the frontier behind which nothing comes."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import by_value, shared_folder


def events_stream(spark: SparkSession, sf_dir: str, columns: tuple[str, ...] = ("event_id", "ts", "user_id", "event_type", "value")) -> DataFrame:
    """The events table as a stream, its timestamps with a zone."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    # a folder with one file is watched; a plain file is watched by its own name
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).select(*columns)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return its sink as a batch frame (a Parquet table in the shared folder).

    Output modes that rewrite results keep the last version of each batch through foreachBatch.
    """
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    else:
        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{base}/out")

        query = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def tumbling(events: DataFrame, length: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", length).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("start"), "event_type", "cnt")


def sliding(events: DataFrame, length: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    return events.groupBy(F.window("ts", length, step).alias("w")).agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("start"), "cnt")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("cnt")).select("user_id", F.col("w.start").alias("start"), "cnt")


def running_window_counts(stream: DataFrame, windows: DataFrame) -> DataFrame:
    """Stream-static join: every arriving point meets the (few, broadcast) windows; counts so far."""
    points = stream.select(F.unix_micros("ts").cast("double").alias("x"), F.col("value").alias("y"))
    met = points.join(F.broadcast(windows), F.expr("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"))  # at most 500 windows
    return met.groupBy("qid").agg(F.count(F.lit(1)).alias("cnt"))


def click_then_purchase(stream: DataFrame, minutes: int = 10) -> DataFrame:
    """Stream-stream join: a click at most some minutes before the same user's purchase."""
    a = stream.where("event_type = 'click'").withWatermark("ts", "1 hour").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("click_id"))
    b = stream.where("event_type = 'purchase'").withWatermark("ts", "1 hour").select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("purchase_id"))
    return a.join(b, F.expr(f"u = user_id AND t0 <= t1 AND t0 >= t1 - INTERVAL {minutes} MINUTES")).select("click_id", "purchase_id")


def strip_states(stream: DataFrame, cuts: list[float]) -> DataFrame:
    """A stateful operator: for each y strip the live counter of the newest page, emitted as pages fill up."""
    from ..operators.sweep import slot

    by_value()
    page_rows = 100

    def update(key, frames, state):
        filled, rows = state.get if state.exists else (0, 0)
        for frame in frames:
            rows += len(frame)
        while rows >= page_rows:
            rows -= page_rows
            filled += 1
        state.update((filled, rows))
        yield pd.DataFrame({"strip": [key[0]], "full_pages": [filled], "in_page": [rows]})

    placed = stream.select(slot(cuts, F.col("value")).alias("strip"), "ts")
    return placed.groupBy("strip").applyInPandasWithState(update, "strip int, full_pages long, in_page long", "full_pages long, in_page long", "append", "NoTimeout")
