"""Windowed condensed facts from a stream, and mining of closed windows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_KINDS = {"tumbling": lambda ts, size, slide: F.window(ts, size), "sliding": lambda ts, size, slide: F.window(ts, size, slide), "session": lambda ts, size, slide: F.session_window(ts, size)}


def event_time(events: DataFrame, ts: str = "ts") -> DataFrame:
    """Watermarks need a timestamp with a zone."""
    return events.withColumn(ts, F.col(ts).cast("timestamp"))


def dedupe_events(events: DataFrame, key: str = "event_id", ts: str = "ts", watermark: str = "1 day") -> DataFrame:
    return event_time(events, ts).withWatermark(ts, watermark).dropDuplicatesWithinWatermark([key])


def stream_compact(events: DataFrame, keys: list[str | Column], ts: str = "ts", size: str = "7 days", slide: str | None = None, kind: str = "tumbling", watermark: str = "1 day") -> DataFrame:
    """(window_start, window_end, keys, cnt); works on streams and tables. Rows later than the watermark are dropped by a stream."""
    rows = event_time(events, ts)
    if rows.isStreaming:
        rows = rows.withWatermark(ts, watermark)
    out = rows.groupBy(_KINDS[kind](F.col(ts), size, slide).alias("w"), *keys).agg(F.count("*").alias("cnt"))
    rest = [c for c in out.columns if c not in ("w", "cnt")]
    return out.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *rest, "cnt")


def mine_batches(stream: DataFrame, mine: Callable[[DataFrame, int], None], checkpoint: str):
    """Start a query that hands every batch of closed windows to ``mine(batch, batch_id)``."""
    return stream.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(mine).start()
