"""Joins that Spark has no operator for: as-of, range by bins, intervals; and set operations over moving windows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treewindow.functions import agg
from treewindow.functions.algebra import Mergeable, together


def as_of(left: DataFrame, right: DataFrame, by: Sequence[str], left_time: str, right_time: str, payload: Sequence[str], tie: str) -> DataFrame:
    """Every left row with the payload of the latest right row of its group that isn't later (null without one).

    Both sides run by in one order, right rows first where times are equal and then by tie; the last payload so far is
    carried forward. One shuffle by group. A group's rows are sorted, not held: a hot group spills.
    """
    own = [c for c in left.columns]
    a = left.select(*by, F.struct(*own).alias("_left"), F.lit(None).cast(_kind(right, payload)).alias("_right"), F.col(left_time).alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast(right.schema[tie].dataType).alias("_tie"))
    b = right.select(*by, F.lit(None).cast(left.select(F.struct(*own).alias("x")).schema["x"].dataType).alias("_left"), F.struct(*payload).alias("_right"), F.col(right_time).alias("_at"), F.lit(0).alias("_side"), F.col(tie).alias("_tie"))
    order = Window.partitionBy(*by).orderBy("_at", "_side", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("_found", F.last("_right", ignorenulls=True).over(order))
    return both.filter("_side = 1").select("_left.*", *[F.col("_found")[c].alias(c) for c in payload])


def _kind(rows: DataFrame, columns: Sequence[str]):
    return rows.select(F.struct(*columns).alias("x")).schema["x"].dataType


def range_join(rows: DataFrame, value: Column, ranges: DataFrame, low: str, high: str, width: float) -> DataFrame:
    """Rows with each range [low, high) that holds their value: an equi-join on bins of the given width, then a filter.

    A range is copied into each bin that it touches; choose the width near a range's length.
    """
    bins = F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))
    cut = ranges.filter(F.col(high) > F.col(low)).withColumn("_bin", F.explode(bins))
    return rows.withColumn("_value", value).withColumn("_bin", F.floor(F.col("_value") / width)).join(cut, "_bin").filter((F.col("_value") >= F.col(low)) & (F.col("_value") < F.col(high))).drop("_bin", "_value")


def interval_join(left: DataFrame, right: DataFrame, on: Column, at: str, start: str, days: int) -> DataFrame:
    """Pairs on a key where at lies in [start, start + days]."""
    return left.join(right, on).filter((F.col(at) >= F.col(start)) & (F.col(at) <= F.col(start) + F.expr(f"INTERVAL {days} DAYS")))


def two_sided(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of both sides (split and value columns), marked."""
    return a.withColumn("side", F.lit("a")).unionByName(b.withColumn("side", F.lit("b")))


def multiplicities() -> Mergeable:
    """How often a value is on either side: intersect, except and union, distinct or all, follow from it."""
    return together(a=agg.count_if(F.col("side") == "a"), b=agg.count_if(F.col("side") == "b"))


SET_OPERATIONS = {
    "intersect": lambda x: x.filter("a > 0 AND b > 0"),
    "except": lambda x: x.filter("a > 0 AND b = 0"),
    "union": lambda x: x,
    "intersect_all": lambda x: x.filter("a > 0 AND b > 0").withColumn("times", F.least("a", "b")),
    "except_all": lambda x: x.filter("a > b").withColumn("times", F.col("a") - F.col("b")),
}
