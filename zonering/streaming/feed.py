"""Continuous feeding and streaming views over regions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.feeding import by_region, lookup, placed
from ..plans.histogram import Histogram


def assign_stream(stream: DataFrame, h: Histogram, owners: list[tuple] | None = None) -> DataFrame:
    """The stream with cells, z, region_id (and peer): the same lookup as in batches, against a static broadcast."""
    return lookup(placed(stream, h.space), h, owners=owners)


def watermarked(stream: DataFrame, event_time: str, late: str) -> DataFrame:
    """The stream with a watermark on ``__event_time``, the event time as a timestamp (times without zone cannot bear one)."""
    return stream.withColumn("__event_time", F.col(event_time).cast("timestamp")).withWatermark("__event_time", late)


def deduplicated(stream: DataFrame, key: str, event_time: str, late: str) -> DataFrame:
    """The stream without rows whose key came before within the watermark."""
    return watermarked(stream, event_time, late).dropDuplicatesWithinWatermark([key])


def feed_stream(stream: DataFrame, h: Histogram, path: str, checkpoint: str, key: str, event_time: str, late: str = "2 days", owners: list[tuple] | None = None, rows_per_file: int = 5_000_000) -> StreamingQuery:
    """Appends each micro-batch to a store by region; rows that come again within the watermark, or later than it, are dropped.

    A batch is written under its number, so one that runs again after a failure replaces its own files. Its tasks follow
    from its rows, as in ``feed``.
    """
    rows = assign_stream(deduplicated(stream, key, event_time, late), h, owners).drop("__event_time")

    def write(batch: DataFrame, number: int) -> None:
        batch = batch.persist()  # counted, then written
        by_region(batch, batch.count(), rows_per_file).write.mode("overwrite").partitionBy("region_id").parquet(f"{path}/batch={number}")
        batch.unpersist()

    return rows.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def window_counts(stream: DataFrame, h: Histogram, event_time: str, width: str = "1 day", late: str = "2 days", slide: str | None = None) -> DataFrame:
    """(window_start, region_id, n) by event time, in tumbling or sliding windows; rows later than the watermark are left out."""
    rows = assign_stream(watermarked(stream, event_time, late), h)
    counts = rows.groupBy(F.window("__event_time", width, slide).alias("w"), "region_id").agg(F.count("*").alias("n"))
    return counts.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "region_id", "n")


def hot_regions(stream: DataFrame, h: Histogram) -> DataFrame:
    """(region_id, n): a running count for each region, in update mode."""
    return assign_stream(stream, h).groupBy("region_id").agg(F.count("*").alias("n"))


def session_counts(stream: DataFrame, h: Histogram, event_time: str, key: str, gap: str = "30 minutes", late: str = "2 days") -> DataFrame:
    """(key, session_start, n_regions, n): sessions of a key, and how many regions each touched at most (approximate)."""
    rows = assign_stream(watermarked(stream, event_time, late), h)
    counts = rows.groupBy(F.session_window("__event_time", gap).alias("w"), key).agg(F.approx_count_distinct("region_id").alias("n_regions"), F.count("*").alias("n"))
    return counts.select(key, F.col("w.start").cast("timestamp_ntz").alias("session_start"), "n_regions", "n")
