"""Streams of rows to streams of edges and to graphs over time windows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def windowed_edges(edges: DataFrame, ts: str, width: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """(window_start, src, dst, n): different edges of each tumbling or sliding window.

    With `late` the watermark drops what comes later than that; batch input has no lateness.
    """
    marked = edges.withWatermark(ts, late) if late and edges.isStreaming else edges
    span = F.window(ts, width, slide) if slide else F.window(ts, width)
    counted = marked.groupBy(span.alias("w"), "src", "dst").agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("w.start").alias("window_start"), "src", "dst", "n")


def session_chains(rows: DataFrame, ts: str, key: str, gap: str, late: str | None = None) -> DataFrame:
    """(key, session_start, session_end, events): the chain of a key's rows without a longer pause."""
    marked = rows.withWatermark(ts, late) if late and rows.isStreaming else rows
    counted = marked.groupBy(F.session_window(ts, gap).alias("s"), key).agg(F.count(F.lit(1)).alias("events"))
    return counted.select(key, F.col("s.start").alias("session_start"), F.col("s.end").alias("session_end"), "events")


def window_components(edges: DataFrame, ts: str, width: str) -> DataFrame:
    """(window_start, vertex, component): one decomposition per tumbling window."""
    from graphscc.plans.scc import scc_grouped

    slim = windowed_edges(edges, ts, width).select("window_start", "src", "dst")
    return scc_grouped(slim, ["window_start"])
