"""Alignment of a pattern with each user's events in tumbling, sliding and session windows.

The same functions take batch and streaming frames; on streams the watermark bounds the state.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align import scoring
from ranked_align.alphabet import EVENTS
from ranked_align.operators.full_dp import pairwise

#: The pattern that windows are aligned with: view, click, purchase, view, error.
PATTERN = "vcpve"


def _scored(lists: DataFrame) -> DataFrame:
    seq = F.array_join(F.transform(F.array_sort("x"), lambda v: v["symbol"]), "")
    scheme = scoring.unit(EVENTS, 2, -1, -2)
    return lists.select("user_id", "window_start", pairwise(F.lit(PATTERN), seq, scheme).cast("int").alias("score"))


def _symbols(events: DataFrame) -> DataFrame:
    return events.select("user_id", "ts", F.struct("ts", "event_id", F.substring("event_type", 1, 1).alias("symbol")).alias("x"))


def _late(events: DataFrame, delay: str | None) -> DataFrame:
    """A watermark needs instants; times without a zone are taken in the session's zone."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay) if delay else events


def windowed(events: DataFrame, size: str, slide: str | None = None, delay: str | None = None) -> DataFrame:
    """user_id, window_start, score for each tumbling or sliding window."""
    rows = _late(events, delay)
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    lists = _symbols(rows).groupBy("user_id", w.alias("w")).agg(F.collect_list("x").alias("x"))
    return _scored(lists.select("user_id", F.col("w.start").alias("window_start"), "x"))


def sessions(events: DataFrame, gap: str, delay: str | None = None) -> DataFrame:
    """user_id, window_start, score for each session: events less than `gap` apart."""
    rows = _late(events, delay)
    lists = _symbols(rows).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.collect_list("x").alias("x"))
    return _scored(lists.select("user_id", F.col("w.start").alias("window_start"), "x"))
