"""Windowed user profiles over the event stream, with batch forms on the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.plans.storage import fresh_path

WATERMARK = "1 hour"


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """The table's files as a stream, a file at a time in order of their age."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 8).parquet(f"{sf_dir}/{name}*.parquet")


def window_of(kind: str) -> Column:
    if kind == "tumbling":
        return F.window("ts", "1 day")
    if kind == "sliding":
        return F.window("ts", "1 day", "6 hours")
    if kind == "session":
        return F.session_window("ts", "30 minutes")
    raise ValueError("kind is tumbling, sliding or session")


def profiles(events: DataFrame, kind: str) -> DataFrame:
    """(user_id, start, end, n, total): events of each user and window, batch or stream. A stream drops rows later than the watermark."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", WATERMARK) if events.isStreaming else rows
    grouped = rows.groupBy("user_id", window_of(kind).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return grouped.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "n", "total")


def drain(stream: DataFrame, mode: str = "complete", name: str = "stream") -> DataFrame:
    """Run a stream over all there is now and return its last result (complete) or all rows it gave (append, update)."""
    spark = stream.sparkSession
    path, marks = fresh_path(spark, name), fresh_path(spark, f"{name}-marks")

    def keep(batch: DataFrame, number: int) -> None:
        # One folder a batch, overwritten: a batch that runs again after a failure replaces itself.
        target = path if mode == "complete" else f"{path}/batch={number}"
        batch.write.mode("overwrite").parquet(target)

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", marks).trigger(availableNow=True).start()
    query.awaitTermination()
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(path)
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(path)


def stream_profiles(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """The streamed profiles of all events of the table."""
    return drain(profiles(event_stream(spark, sf_dir), kind), "complete", f"profiles-{kind}")
