"""Structured Streaming over events: windows, sessions as validity spans, late rows, repeats."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def stream_events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """The events table as a stream of files, with times that watermarks accept."""
    schema = spark.read.parquet(f"{folder}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "events*.parquet").parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all there is, and return what it wrote."""
    spark = df.sparkSession
    base = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="spangraph-stream-")
    name = f"{base.rstrip('/')}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        df.writeStream.format("parquet").option("checkpointLocation", f"{name}/state").option("path", f"{name}/out").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{name}/out")

    def put(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{name}/out")  # complete mode: each batch has everything

    df.writeStream.foreachBatch(put).option("checkpointLocation", f"{name}/state").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{name}/out")


def daily_counts(spark: SparkSession, folder: str) -> DataFrame:
    """(event_type, day, n) by tumbling windows of a day."""
    w = stream_events(spark, folder).withWatermark("ts", "1 day").groupBy("event_type", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return drain(w.select("event_type", F.col("w.start").cast("timestamp_ntz").alias("day"), "n"), "complete")


def session_spans(spark: SparkSession, folder: str, gap: str = "6 hours") -> DataFrame:
    """(user_id, s, f, events): sessions of each user as spans of whole hours since the epoch; those still open when the stream ends too."""
    w = stream_events(spark, folder).withWatermark("ts", "1 day").groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("events"))
    hour = lambda c: F.floor(F.unix_timestamp(c) / 3600).cast("long")
    return drain(w.select("user_id", hour("w.start").alias("s"), hour("w.end").alias("f"), "events"), "complete")


def distinct_events(spark: SparkSession, folder: str) -> DataFrame:
    """One row: events after repeats within the watermark are dropped."""
    kept = stream_events(spark, folder).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"])
    return drain(kept.select("event_id")).agg(F.count("*").alias("n"))


def view_then_purchase(spark: SparkSession, folder: str) -> DataFrame:
    """(view_id, purchase_id): purchases within an hour of a view by the same user, joined as two streams."""
    kind = lambda k, name: stream_events(spark, folder).where(F.col("event_type") == k).select(F.col("event_id").alias(f"{name}_id"), F.col("user_id").alias(f"{name}_user"), F.col("ts").alias(f"{name}_ts")).withWatermark(f"{name}_ts", "1 day")
    met = kind("view", "view").join(kind("purchase", "purchase"), F.expr("view_user = purchase_user AND purchase_ts >= view_ts AND purchase_ts <= view_ts + INTERVAL 1 HOUR"))
    return drain(met.select("view_id", "purchase_id"))
