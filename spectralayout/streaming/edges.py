"""Edges from an event stream: windowed counts and running degrees."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def event_stream(spark: SparkSession, folder: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def user_type_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """(ts, src user, dst event type), an event once however often it is delivered within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]).select("ts", F.col("user_id").alias("src"), F.col("event_type").alias("dst"))


def window_degrees(events: DataFrame, size: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Edges per user and tumbling window; works on a stream (append mode) and on a table."""
    base = events.withWatermark("ts", late) if events.isStreaming else events
    return base.groupBy(F.window("ts", size), F.col("user_id").alias("vid")).agg(F.count("*").alias("deg")).select(F.col("window.start").alias("start"), "vid", "deg")


def session_degrees(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    base = events.withWatermark("ts", late) if events.isStreaming else events
    return base.groupBy(F.session_window("ts", gap), F.col("user_id").alias("vid")).agg(F.count("*").alias("deg")).select(F.col("session_window.start").alias("start"), "vid", "deg")


def sliding_degrees(events: DataFrame, size: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Edges per user and overlapping window."""
    base = events.withWatermark("ts", late) if events.isStreaming else events
    return base.groupBy(F.window("ts", size, step), F.col("user_id").alias("vid")).agg(F.count("*").alias("deg")).select(F.col("window.start").alias("start"), "vid", "deg")


def running_degrees(events: DataFrame) -> DataFrame:
    """(vid, deg): every user's edges so far, one number of state a user, in update mode."""
    def update(key, frames, state):
        import pandas as pd

        deg = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((deg,))
        yield pd.DataFrame({"vid": [key[0]], "deg": [deg]})

    return events.select("user_id").groupBy("user_id").applyInPandasWithState(update, "vid long, deg long", "deg long", "update", "NoTimeout")


def run_to_table(out: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Run a stream until it has read all that there is, every batch written once under its number; the rows written."""
    schema = out.schema

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")

    query = out.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return out.sparkSession.read.schema(schema).parquet(f"{folder}/rows").select(*schema.names)


def late_rows(query) -> int:
    """Rows that a query's watermark has turned away so far."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in json.loads(p.json)["stateOperators"])


def refresh_layout(edges: DataFrame, folder: str, lay_out, checkpoint: str):
    """Keep a layout current: every batch's edges join those before it, and ``lay_out`` (a function of all edges) is written anew under the batch's number, so a repeated batch overwrites itself."""
    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.select("src", "dst").distinct().write.mode("overwrite").parquet(f"{folder}/edges/batch={number}")
        so_far = spark.read.schema("src long, dst long").parquet(f"{folder}/edges").select("src", "dst").distinct()
        lay_out(so_far).write.mode("overwrite").parquet(f"{folder}/coords/batch={number}")

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
