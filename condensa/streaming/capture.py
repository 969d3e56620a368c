"""Capturing statements from a stream of events: weights by window, late rows dropped, and incremental compression."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.stage import shared_dir

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream, with ``at``: the time as an instant (a watermark needs one), read as UTC in any session zone."""
    at = F.from_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone())
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("at", at)


def tumbling(stream: DataFrame, watermark: str = "1 hour", size: str = "1 day") -> DataFrame:
    """``starts`` (epoch seconds), ``event_type``, ``n``: a statement template's weight in each window."""
    w = F.window("at", size)
    return stream.withWatermark("at", watermark).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("long").alias("starts"), "event_type", "n")


def sliding(stream: DataFrame, watermark: str = "1 hour", size: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    w = F.window("at", size, step)
    return stream.withWatermark("at", watermark).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("long").alias("starts"), "event_type", "n")


def sessions(stream: DataFrame, watermark: str = "1 hour", gap: str = "30 minutes") -> DataFrame:
    """``user_id``, ``starts``, ``ends``, ``n``: statements of a user with gaps below ``gap``."""
    w = F.session_window("at", gap)
    return stream.withWatermark("at", watermark).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("long").alias("starts"), F.col("w.end").cast("long").alias("ends"), "n")


def weights(stream: DataFrame) -> DataFrame:
    """``event_type``, ``shape``, ``weight``: counts of statement templates over the whole stream."""
    k = F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0))
    return stream.groupBy("event_type", (k % 3).alias("shape")).agg(F.count("*").cast("double").alias("weight"))


def deduplicated(stream: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Statements logged twice within the watermark once."""
    return stream.withWatermark("at", watermark).dropDuplicatesWithinWatermark(["event_id"])


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there and returns the result table, as many rows as windows and templates. Each batch writes it to
    the shared folder as a whole, so no row passes the driver; state lies in RocksDB, on the executors' disks."""
    spark, key = stream.sparkSession, "spark.sql.streaming.stateStore.providerClass"
    path, last, before = f"{shared_dir(spark)}/capture-{uuid.uuid4().hex}", [], spark.conf.get(key, None)

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{batch_id}")
        last.append(batch_id)

    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        q = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{path}/log").outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
    paths = [f"{path}/{i}" for i in (last[-1:] if mode == "complete" else sorted(set(last)))]
    return spark.read.schema(stream.schema).parquet(*paths) if paths else spark.createDataFrame([], stream.schema)


def incremental_compress(path: str, compress: Callable[[DataFrame], DataFrame]) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: each batch's statements and what was kept before it are compressed together, and the result
    becomes the state. ``compress``: rows (stmt_id, weight, ...) to those that stay, with their new weight. State is a table for each
    batch, so a batch that is run again after a failure starts from the same state."""

    def step(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        if batch_id:
            batch = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{path}/{batch_id - 1}"))
        compress(batch).write.mode("overwrite").parquet(f"{path}/{batch_id}")

    return step
