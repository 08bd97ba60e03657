"""What can be kept up to date while data comes in: additive statistics over event-time windows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery


def event_windows(events: DataFrame, width: str = "1 day", late: str = "1 hour", slide: str | None = None, time: str = "ts", kind: str = "event_type") -> DataFrame:
    """(window_start, kind, n) of a stream or a table: rows for each kind and window; a stream drops rows later than `late`."""
    x = events.withColumn("_t", F.col(time).cast("timestamp"))
    if events.isStreaming:
        x = x.withWatermark("_t", late)
    w = F.window("_t", width, slide) if slide else F.window("_t", width)
    return x.groupBy(w.alias("w"), kind).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), kind, "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour", time: str = "ts", key: str = "user_id") -> DataFrame:
    """(key, start, n): runs of a key's rows with no pause over `gap`."""
    x = events.withColumn("_t", F.col(time).cast("timestamp"))
    if events.isStreaming:
        x = x.withWatermark("_t", late)
    return x.groupBy(F.session_window("_t", gap).alias("w"), key).agg(F.count("*").alias("n")).select(key, F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def once(events: DataFrame, key: str = "event_id", late: str = "1 hour", time: str = "ts") -> DataFrame:
    """A stream without repeated keys within the watermark."""
    return events.withColumn("_t", F.col(time).cast("timestamp")).withWatermark("_t", late).dropDuplicatesWithinWatermark([key]).drop("_t")


def maintain(stream: DataFrame, keys: list[str], path: str, checkpoint: str) -> StreamingQuery:
    """Appends each batch's counts by keys to a table; collection sizes and edge counts are their sums. A batch that runs again writes the same folder anew."""

    def add(batch: DataFrame, number: int) -> None:
        batch.groupBy(*keys).agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
