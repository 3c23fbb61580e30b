"""Slices as a stream: files in slice order, one per micro-batch, into the progressive session."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.session import ProgressiveSession
from ..storage import scratch_path

EVENT = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def write_slices(df: DataFrame, path: str, days: list[str], by: str) -> None:
    """One file per day, written in order (the file source reads by modification time)."""
    for d in days:
        df.filter(F.to_date(by) == F.lit(d).cast("date")).coalesce(1).write.mode("append").parquet(path)


def read_slices(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def run_session(stream: DataFrame, session: ProgressiveSession, checkpoint: str | None = None) -> list:
    """Feeds every micro-batch of edges to the session and waits until the input is used up.  Returns the results.

    A micro-batch that was committed before a failure is recognised by its number and skipped, also by a session that was
    opened again under the same root.
    """
    out = []

    def on_batch(batch: DataFrame, number: int) -> None:
        if number + 1 not in session.commits and not batch.isEmpty():
            out.append(session.simplify_batch(batch, number + 1))

    spark = stream.sparkSession
    query = stream.writeStream.foreachBatch(on_batch).option("checkpointLocation", checkpoint or scratch_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    return out


def drain(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream until its input is used up and returns all it put out (batches are appended to shared Parquet)."""
    spark = stream.sparkSession
    path = scratch_path(spark, "drained")

    def on_batch(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/n={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(on_batch).option("checkpointLocation", checkpoint or scratch_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.parquet(path)
    if mode == "complete":
        out = out.filter(F.col("n") == out.agg(F.max("n")).first()[0])
    return out.drop("n")


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    """Edges per tumbling window and type, with a watermark for late ones."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("edges")).select(F.col("w.start").alias("start"), "event_type", "edges")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    """Activity sessions of each user."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("w.start").alias("start"), "events")


def without_repeats(events: DataFrame, late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def route_late(batch: DataFrame, closed_until: F.Column) -> DataFrame:
    """Flags edges that belong to a slice that is already closed; they go into the open batch."""
    return batch.withColumn("late", F.col("t") < closed_until)
