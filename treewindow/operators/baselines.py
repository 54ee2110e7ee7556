"""What the trees are measured against."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treewindow.functions.algebra import ROWS, Mergeable


def recompute(source: DataFrame, keys: Sequence[str], algebra: Mergeable, windows: Sequence[tuple[int, int]]) -> DataFrame:
    """Every window from its rows, as a plain aggregation: slide_id, keys and values."""
    out = None
    for i, (lo, hi) in enumerate(windows):
        rows = source.filter((F.col("split") >= lo) & (F.col("split") < hi))
        one = algebra.finished(algebra.lifted(rows, list(keys)), list(keys)).withColumn("slide_id", F.lit(i))
        out = one if out is None else out.unionByName(one)
    return out.select("slide_id", *[c for c in out.columns if c != "slide_id"])


def subtract_add(state: DataFrame, gone: DataFrame, new: DataFrame, keys: Sequence[str], sums: Sequence[str]) -> DataFrame:
    """The hand-written way for invertible sums: what left is subtracted, what came is added. state, gone and new have
    keys, sums and the row count; keys without rows go."""
    signed = [gone.select(*keys, *[(-F.col(c)).alias(c) for c in [*sums, ROWS]]), new.select(*keys, *sums, ROWS)]
    rows = state.select(*keys, *sums, ROWS)
    for x in signed:
        rows = rows.unionByName(x)
    return rows.groupBy(*keys).agg(*[F.sum(c).alias(c) for c in [*sums, ROWS]]).filter(F.col(ROWS) > 0)


def native_window(source: DataFrame, ts: str, keys: Sequence[str], length: str, slide: str, aggs: dict) -> DataFrame:
    """Spark's own sliding window: every row is copied into each window that it falls in."""
    return source.groupBy(F.window(ts, length, slide).alias("w"), *keys).agg(*[e.alias(c) for c, e in aggs.items()])
