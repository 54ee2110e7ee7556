"""Event-time operators of a stream: tumbling and session windows, deduplication, and interval joins, under a watermark.

State is bounded by the watermark: rows later than lateness behind the latest time seen are dropped, and what can't
change any more is emitted and forgotten. Time columns without a zone are read as UTC timestamps.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def marked(stream: DataFrame, ts: str, lateness: str) -> DataFrame:
    """The stream with a watermark; a watermark takes timestamps with a zone only."""
    return stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, lateness)


def tumbling(stream: DataFrame, ts: str, keys: Sequence[str], length: str, lateness: str, aggs: dict[str, Column], slide: str | None = None) -> DataFrame:
    """Windows of one length, side by side, or a slide apart: start, end, keys and aggregates."""
    window = F.window(ts, length, slide) if slide else F.window(ts, length)
    rows = marked(stream, ts, lateness).groupBy(window.alias("w"), *keys).agg(*[e.alias(c) for c, e in aggs.items()])
    return rows.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, *aggs)


def sessions(stream: DataFrame, ts: str, keys: Sequence[str], gap: str, lateness: str, aggs: dict[str, Column]) -> DataFrame:
    """Runs of rows of one key of which none comes a gap or more after the one before."""
    rows = marked(stream, ts, lateness).groupBy(F.session_window(ts, gap).alias("w"), *keys).agg(*[e.alias(c) for c, e in aggs.items()])
    return rows.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, *aggs)


def deduplicated(stream: DataFrame, ts: str, ids: Sequence[str], lateness: str) -> DataFrame:
    """The first row of each id; another one is known as long as it comes within the lateness."""
    return marked(stream, ts, lateness).dropDuplicatesWithinWatermark(list(ids))


def interval_joined(left: DataFrame, right: DataFrame, keys: Sequence[str], left_ts: str, right_ts: str, within: str, lateness: str) -> DataFrame:
    """Pairs of equal keys of which the right row comes no more than within before the left one, or with it."""
    a, b = marked(left, left_ts, lateness).alias("a"), marked(right, right_ts, lateness).alias("b")
    same = F.lit(True)
    for k in keys:
        same = same & (F.col(f"a.{k}") == F.col(f"b.{k}"))
    near = (F.col(f"b.{right_ts}") <= F.col(f"a.{left_ts}")) & (F.col(f"b.{right_ts}") >= F.col(f"a.{left_ts}") - F.expr(f"INTERVAL {within}"))
    rest = [F.col(f"b.{c}") for c in right.columns if c not in keys]
    return a.join(b, same & near).select("a.*", *rest)
