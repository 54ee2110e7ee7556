"""Sources as rows with a split number: by day, month, or band of an id; exact whole numbers for money and vectors."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .storage import fresh_path, kept_until_exit

#: First day of the events.
EPOCH = "2024-01-01"
#: Bytes of a row group of landed rows.
ROW_GROUP = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(col: str) -> Column:
    return F.round(F.col(col) * 100).cast("bigint")


@dataclass(frozen=True)
class SplitSpec:
    """How a row finds its split: by_time, by_month, by_band or by_count of an id."""

    expr: Column

    @classmethod
    def by_time(cls, col: str, days: int = 1, start: str = EPOCH) -> SplitSpec:
        return cls(F.floor(F.datediff(F.col(col), F.lit(start).cast("date")) / days).cast("bigint"))

    @classmethod
    def by_month(cls, col: str, start: str = "2000-01-01") -> SplitSpec:
        y, m, _ = start.split("-")
        return cls(((F.year(col) - int(y)) * 12 + F.month(col) - int(m)).cast("bigint"))

    @classmethod
    def by_band(cls, col: str, n: int, bands: float = 80 / 3) -> SplitSpec:
        """Bands of an id that counts rows from 0 to n - 1: 20 of them are three quarters of the table."""
        return cls(F.floor(F.col(col) * 80 / (3 * n)).cast("bigint"))

    @classmethod
    def by_count(cls, col: str, rows: int) -> SplitSpec:
        return cls(F.floor(F.col(col) / rows).cast("bigint"))

    def on(self, rows: DataFrame) -> DataFrame:
        return rows.withColumn("split", self.expr)


def events(spark: SparkSession, sf_dir: str, split: str = "day") -> DataFrame:
    def rows() -> DataFrame:
        own = table(spark, sf_dir, "events")
        spec = SplitSpec.by_time("ts") if split == "day" else SplitSpec.by_band("event_id", own.count())
        return spec.on(own.withColumn("cents", cents("value")))

    return landed_once(spark, sf_dir, f"events-{split}", rows)


def banded(spark: SparkSession, sf_dir: str, name: str, key: str) -> DataFrame:
    """A table whose key counts its rows, in bands."""

    def rows() -> DataFrame:
        own = table(spark, sf_dir, name)
        return SplitSpec.by_band(key, own.count()).on(own)

    return landed_once(spark, sf_dir, f"{name}-{key}", rows)


def banded_by_top(spark: SparkSession, sf_dir: str, name: str, key: str) -> DataFrame:
    """A table with several rows for each key, in bands of keys up to the largest."""

    def rows() -> DataFrame:
        own = table(spark, sf_dir, name)
        top = own.agg(F.max(key)).first()[0]
        return SplitSpec.by_band(key, 1 if top is None else top + 1).on(own)

    return landed_once(spark, sf_dir, f"{name}-{key}", rows)


def fixed_point(col: str) -> Column:
    """A vector of floats as whole ten-thousandths."""
    return F.transform(F.col(col), lambda x: F.floor(x.cast("double") * 10000 + 0.5).cast("bigint"))


def landed(rows: DataFrame, tag: str) -> DataFrame:
    """Rows in a folder for each split, so that a filter on split reads the folders of those splits only. A split with
    many rows is written by several tasks, as the rebalancing cuts partitions at the advisory size; row groups are small,
    so that several tasks can read a file when a slide takes in one split."""
    spark, path = rows.sparkSession, fresh_path(rows.sparkSession, f"landed-{tag}")
    rows.hint("rebalance", "split").write.option("parquet.block.size", ROW_GROUP).partitionBy("split").parquet(path)
    kept_until_exit(spark, path)
    return spark.read.schema(rows.schema).parquet(path)


_landed: dict[tuple[str, str, str], DataFrame] = {}


def landed_once(spark: SparkSession, sf_dir: str, tag: str, rows: Callable[[], DataFrame]) -> DataFrame:
    """What a source's rows are landed as, made when it is first asked for: the ingestion that splits an input. Slides
    then read the folders of their new splits, and no other."""
    name = (spark.sparkContext.applicationId, sf_dir, tag)
    if name not in _landed:
        _landed[name] = landed(rows(), tag)
    return _landed[name]
