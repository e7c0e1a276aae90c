"""Streams of facts: routed to the cells of a permanent layout, joined with its dimensions, counted by windows."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from gridweave.operators.layout import append_facts


def append_facts_stream(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Route each arriving fact row to its cell; without state, so late rows land in the same cell as early ones."""
    return stream.writeStream.foreachBatch(lambda batch, _: append_facts(batch, path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_star_join(stream: DataFrame, dims: Mapping[str, DataFrame]) -> DataFrame:
    """Stream-static joins with the dimensions, on the one column that each shares with the stream."""
    for name, dim in dims.items():
        keys = [c for c in dim.columns if c in stream.columns]
        if len(keys) != 1:
            raise ValueError(f"{name} must share one column with the stream")
        stream = stream.join(dim, keys)
    return stream


def _watermarked(events: DataFrame, time: str, late: str) -> DataFrame:
    """Only a stream needs a watermark, and only a timestamp with a time zone can carry one."""
    return events.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late) if events.isStreaming else events


def window_counts(events: DataFrame, time: str, keys: list[str], size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Tumbling or sliding counts by key; on a stream, rows later than ``late`` are dropped here and nowhere before."""
    window = F.window(time, size, slide) if slide else F.window(time, size)
    timed = _watermarked(events, time, late)
    return timed.groupBy(window.alias("w"), *keys).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("window_start"), *keys, "n")


def session_counts(events: DataFrame, time: str, keys: list[str], gap: str, late: str = "1 hour") -> DataFrame:
    """Sessions by key: start, and events in it."""
    timed = _watermarked(events, time, late)
    return timed.groupBy(F.session_window(time, gap).alias("w"), *keys).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("session_start"), *keys, "n")


def first_events(events: DataFrame, key: str, time: str, late: str = "1 hour") -> DataFrame:
    """One row an id, within the watermark on a stream."""
    return _watermarked(events, time, late).dropDuplicatesWithinWatermark([key]) if events.isStreaming else events.dropDuplicates([key])
