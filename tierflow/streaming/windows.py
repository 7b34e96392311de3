"""Windows, late data and deduplication over a stream of events; the same functions work on tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.plans.storage import settings, shared_root

WATERMARK = "1 hour"
#: Where streams that are drained keep their state, and how much memory all of it takes in an executor.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "200",
}
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", files_at_once: int | None = None) -> DataFrame:
    """The event files of a folder as a stream, with an instant in place of local time."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern)
    rows = (reader.option("maxFilesPerTrigger", files_at_once) if files_at_once else reader).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "6 hours") -> DataFrame:
    grouped = events.withWatermark("ts", WATERMARK).groupBy(F.window("ts", width).alias("w"), "event_type")
    return grouped.agg(F.count(F.lit(1)).alias("n")).select(F.unix_timestamp("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "6 hours", slide: str = "3 hours") -> DataFrame:
    grouped = events.withWatermark("ts", WATERMARK).groupBy(F.window("ts", width, slide).alias("w"))
    return grouped.agg(F.count(F.lit(1)).alias("n"), F.max("event_id").alias("last")).select(F.unix_timestamp("w.start").alias("start"), "n", "last")


def sessions(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    grouped = events.withWatermark("ts", WATERMARK).groupBy(F.session_window("ts", gap).alias("w"), "user_id")
    return grouped.agg(F.count(F.lit(1)).alias("n")).select("user_id", F.unix_timestamp("w.start").alias("start"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", WATERMARK).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, users: DataFrame) -> DataFrame:
    """A stream joined to a table of users."""
    return events.join(users, "user_id")


def handoffs(events: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Pairs of different users whose events are close: an interval join of the stream with itself."""
    a = events.select(F.col("user_id").alias("src"), F.col("ts").alias("ts_a"), F.col("event_type").alias("kind_a")).withWatermark("ts_a", WATERMARK)
    b = events.select(F.col("user_id").alias("dst"), F.col("ts").alias("ts_b"), F.col("event_type").alias("kind_b")).withWatermark("ts_b", WATERMARK)
    close = (F.col("ts_b") >= F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))
    return a.join(b, (F.col("kind_a") == F.col("kind_b")) & close & (F.col("src") != F.col("dst"))).select("src", "dst")


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """All that a stream gives for the data there is now, as a table in the shared folder.

    Each batch is written where it is computed; nothing is gathered on the driver. State lies in RocksDB with bounded memory,
    so it may outgrow the heap. In complete mode the last batch that gave a result is the result.
    """
    spark = stream.sparkSession
    where = f"{shared_root(spark)}/drained-{uuid.uuid4().hex}"
    written = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").option("compression", "zstd").parquet(f"{where}/{number}")
        written.append(f"{where}/{number}")

    with settings(spark, STATE):
        run = stream.writeStream.outputMode(mode).foreachBatch(keep).trigger(availableNow=True).start()
    try:
        run.awaitTermination()
    finally:
        run.stop()
    kept = written[-1:] if mode == "complete" else written
    return spark.read.schema(stream.schema).parquet(*kept) if kept else spark.createDataFrame([], stream.schema)
