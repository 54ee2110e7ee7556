"""The query pipeline: seventeen operator classes over moving windows, each with SQL of its own.

Windows are fixed ones of 20 bands that slide by 5 per cent, twice, and then over all that is left of the table, or the
same appended to or moved as variable.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treewindow.functions import agg
from treewindow.functions.algebra import Mergeable, together
from treewindow.operators.job import WindowJob
from treewindow.operators.pipeline import LaterStage, Pipeline
from treewindow.sources import tables
from treewindow.sources.storage import written

from .scenario import BASE, band_sql, job_for, moves, shape_for, values_sql, windows

EVENTS = f"e AS (SELECT *, CAST(round(value * 100) AS BIGINT) AS cents, {band_sql('event_id', 'events')} AS split, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events)"
LINES = f"l AS (SELECT lineitem.*, o_custkey, o_orderdate, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, {band_sql('o_orderkey', 'orders')} AS split FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"


def events(spark: SparkSession, d: str) -> DataFrame:
    return tables.events(spark, d, "band").withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))


def lines(spark: SparkSession, d: str) -> DataFrame:
    """Order lines with their order's customer and date, split by order."""

    def rows() -> DataFrame:
        orders = tables.banded(spark, d, "orders", "o_orderkey").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "split")
        return tables.table(spark, d, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).withColumn("cents", tables.cents("l_extendedprice"))

    return tables.landed_once(spark, d, "lines", rows)


def customers(spark: SparkSession, d: str) -> DataFrame:
    return tables.table(spark, d, "customer")


@dataclass
class Stage:
    """A query: rows, keys and algebra of the window job; then more stages, or what the answers of all slides become."""

    rows: Callable[[SparkSession, str], DataFrame]
    keys: list[str]
    algebra: Callable[[], Mergeable]
    sql: str
    later: Callable[[], list[LaterStage]] = list
    after: Callable[[SparkSession, str, DataFrame], DataFrame] = lambda spark, d, x: x


def query_mix(spark: SparkSession, sf_dir: str, n: int, mode: str = "fixed", p: int = 5) -> DataFrame:
    q = MIX[n]
    later = q.later()
    if not later:
        return q.after(spark, sf_dir, job_for(q.rows(spark, sf_dir), q.keys, q.algebra(), mode, p).results())
    line = Pipeline(WindowJob(q.rows(spark, sf_dir), q.keys, q.algebra(), shape_for(mode)), *later)
    line.initial(BASE)
    for drop, add in moves(mode, p):
        line.slide(drop, add)
    return q.after(spark, sf_dir, line.results())


def query_sql(n: int, mode: str = "fixed", p: int = 5) -> str:
    return f"WITH {values_sql(windows(mode, p))}, {MIX[n].sql}"


def spend() -> Mergeable:
    return together(spend=agg.sum_of(F.col("cents")), n=agg.count())


_ON = "FROM s JOIN e ON split >= lo AND split < hi"
_USERS = f"u AS (SELECT slide_id, user_id, sum(cents)::BIGINT AS spend, count(*) AS n {_ON} GROUP BY ALL)"


def _ranked(rows: DataFrame, *order) -> DataFrame:
    """Rank within the slide by a total order. Rows are sorted over ranges of slide and order, each range is numbered by
    itself, and starts where the ranges of its slide before it end; no task holds a slide."""
    spread = rows.repartitionByRange("slide_id", *order).withColumn("_range", F.spark_partition_id())
    spread = written(spread, "ranges")
    sizes = spread.groupBy("slide_id", "_range").agg(F.count(F.lit(1)).alias("_n"))
    # a row for each slide and range
    before = Window.partitionBy("slide_id").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select("slide_id", "_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    own = F.row_number().over(Window.partitionBy("slide_id", "_range").orderBy(*order))
    return spread.withColumn("rank", own).join(F.broadcast(sizes), ["slide_id", "_range"]).withColumn("rank", (F.col("rank") + F.col("_before")).cast("int")).drop("_range", "_before")


def _every_slide(spark: SparkSession) -> DataFrame:
    """The numbers of the slides, as many as the scenario has."""
    return spark.range(len(windows("fixed"))).select(F.col("id").cast("int").alias("slide_id"))


MIX: dict[int, Stage] = {
    1: Stage(
        lambda s, d: tables.banded_by_top(s, d, "conversations", "conv_id").select("split", "role", F.explode(F.split("text", r"\s+")).alias("word")).filter("word <> ''"),
        ["role", "word"],
        lambda: together(n=agg.count()),
        r"x AS (SELECT * FROM (SELECT CAST(floor(conv_id * 80 / (3 * (SELECT max(conv_id) + 1 FROM conversations))) AS BIGINT) AS split, role, unnest(string_split_regex(text, '\s+')) AS word FROM conversations) WHERE word <> '') SELECT slide_id, role, word, count(*) AS n FROM s JOIN x ON split >= lo AND split < hi GROUP BY ALL",
    ),
    2: Stage(
        lambda s, d: events(s, d).join(customers(s, d), F.col("user_id") == F.col("c_custkey")),
        ["c_mktsegment"],
        spend,
        f"{EVENTS} SELECT slide_id, c_mktsegment, sum(cents)::BIGINT AS spend, count(*) AS n {_ON} JOIN customer ON user_id = c_custkey GROUP BY ALL",
    ),
    3: Stage(
        lines,
        ["o_custkey", "l_orderkey"],
        lambda: together(revenue=agg.sum_of(F.col("cents"))),
        f"{LINES} SELECT slide_id, o_custkey, sum(cents)::BIGINT AS revenue, count(DISTINCT l_orderkey) AS orders FROM s JOIN l ON split >= lo AND split < hi GROUP BY ALL",
        lambda: [LaterStage(["o_custkey", "l_orderkey"], ["o_custkey"], together(revenue=agg.sum_of(F.col("revenue")), orders=agg.count()))],
    ),
    4: Stage(
        events,
        ["event_type", "user_id"],
        lambda: together(n=agg.count()),
        f"{EVENTS} SELECT slide_id, event_type, count(DISTINCT user_id) AS users {_ON} GROUP BY ALL",
        lambda: [LaterStage(["event_type", "user_id"], ["event_type"], together(users=agg.count()))],
    ),
    5: Stage(
        events,
        ["user_id"],
        lambda: together(n=agg.count()),
        f"{EVENTS} SELECT slide_id, c_custkey FROM s, customer WHERE NOT EXISTS (SELECT 1 FROM e WHERE split >= lo AND split < hi AND user_id = c_custkey)",
        # slides are four rows
        after=lambda s, d, x: customers(s, d).select("c_custkey").join(F.broadcast(_every_slide(s))).join(x.select("slide_id", F.col("user_id").alias("c_custkey")), ["slide_id", "c_custkey"], "left_anti"),
    ),
    6: Stage(
        lambda s, d: lines(s, d).withColumn("month", F.date_format("l_shipdate", "yyyy-MM")),
        ["l_returnflag", "l_linestatus", "l_suppkey", "month"],
        lambda: together(revenue=agg.sum_of(F.col("cents")), n=agg.count()),
        f"{LINES} SELECT slide_id, l_returnflag, l_linestatus, l_suppkey, strftime(l_shipdate, '%Y-%m') AS month, sum(cents)::BIGINT AS revenue, count(*) AS n FROM s JOIN l ON split >= lo AND split < hi GROUP BY ALL",
    ),
    7: Stage(
        events,
        ["user_id"],
        lambda: together(morning=agg.count_if(F.hour("ts") < 12), afternoon=agg.count_if(F.hour("ts") >= 12)),
        f"{EVENTS} SELECT slide_id, user_id, count(*) FILTER (hour(ts) < 12) AS morning, count(*) FILTER (hour(ts) >= 12) AS afternoon {_ON} GROUP BY ALL",
    ),
    8: Stage(
        events,
        [],
        lambda: together(n=agg.count(), spend=agg.sum_of(F.col("cents")), most=agg.max_of(F.col("cents"))),
        f"{EVENTS} SELECT slide_id, count(*) AS n, sum(cents)::BIGINT AS spend, max(cents) AS most {_ON} GROUP BY ALL",
    ),
    9: Stage(
        events,
        ["user_id"],
        spend,
        f"{EVENTS}, {_USERS} SELECT *, row_number() OVER (PARTITION BY slide_id ORDER BY spend DESC, user_id)::INT AS rank FROM u",
        after=lambda s, d, x: _ranked(x, F.desc("spend"), "user_id"),
    ),
    10: Stage(
        lambda s, d: events(s, d).join(customers(s, d), F.col("user_id") == F.col("c_custkey")),
        ["c_mktsegment", "user_id"],
        spend,
        f"{EVENTS}, u AS (SELECT slide_id, c_mktsegment, user_id, sum(cents)::BIGINT AS spend, count(*) AS n {_ON} JOIN customer ON user_id = c_custkey GROUP BY ALL) SELECT *, row_number() OVER (PARTITION BY slide_id ORDER BY c_mktsegment, spend DESC, user_id)::INT AS rank FROM u",
        after=lambda s, d, x: _ranked(x, "c_mktsegment", F.desc("spend"), "user_id"),
    ),
    11: Stage(
        lambda s, d: events(s, d).select("split", F.col("user_id").alias("who")).unionByName(tables.banded(s, d, "orders", "o_orderkey").select("split", F.col("o_custkey").alias("who"))),
        ["who"],
        lambda: together(n=agg.count()),
        f"{EVENTS}, o AS (SELECT {band_sql('o_orderkey', 'orders')} AS split, o_custkey FROM orders) SELECT DISTINCT slide_id, user_id AS who {_ON} UNION SELECT slide_id, o_custkey FROM s JOIN o ON split >= lo AND split < hi",
        after=lambda s, d, x: x.select("slide_id", "who"),
    ),
    12: Stage(
        events,
        ["user_id", "event_type"],
        lambda: together(n=agg.count()),
        f"{EVENTS}, u AS (SELECT slide_id, user_id, event_type, count(*) AS n {_ON} GROUP BY ALL) SELECT 'purchases' AS sink, * FROM u WHERE event_type = 'purchase' UNION ALL SELECT 'errors', * FROM u WHERE event_type = 'error'",
        after=lambda s, d, x: x.filter("event_type = 'purchase'").withColumn("sink", F.lit("purchases")).unionByName(x.filter("event_type = 'error'").withColumn("sink", F.lit("errors"))),
    ),
    13: Stage(
        events,
        ["user_id"],
        spend,
        f"{EVENTS}, {_USERS} SELECT s.slide_id, c_custkey, coalesce(spend, 0) AS spend FROM s CROSS JOIN customer LEFT JOIN u ON u.slide_id = s.slide_id AND user_id = c_custkey",
        after=lambda s, d, x: customers(s, d).select("c_custkey").join(F.broadcast(_every_slide(s))).join(x.select("slide_id", F.col("user_id").alias("c_custkey"), "spend"), ["slide_id", "c_custkey"], "left").select("slide_id", "c_custkey", F.coalesce("spend", F.lit(0)).alias("spend")),
    ),
    14: Stage(
        lambda s, d: tables.table(s, d, "lineitem").withColumn("cents", tables.cents("l_extendedprice")).hint("merge").join(tables.banded(s, d, "orders", "o_orderkey").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")),
        ["o_orderpriority"],
        spend,
        f"x AS (SELECT o_orderpriority, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, {band_sql('o_orderkey', 'orders')} AS split FROM lineitem JOIN orders ON l_orderkey = o_orderkey) SELECT slide_id, o_orderpriority, sum(cents)::BIGINT AS spend, count(*) AS n FROM s JOIN x ON split >= lo AND split < hi GROUP BY ALL",
    ),
    15: Stage(
        lambda s, d: events(s, d).select("split", "event_type", F.inline(F.array(F.struct(F.lit("user").alias("what"), F.col("user_id").alias("which")), F.struct(F.lit("k").alias("what"), F.col("k").alias("which"))))),
        ["event_type", "what", "which"],
        lambda: together(n=agg.count()),
        f"{EVENTS} SELECT slide_id, event_type, count(DISTINCT user_id) AS users, count(DISTINCT k) AS ks {_ON} GROUP BY ALL",
        lambda: [LaterStage(["event_type", "what", "which"], ["event_type"], together(users=agg.count_if(F.col("what") == "user"), ks=agg.count_if(F.col("what") == "k")))],
    ),
    16: Stage(
        lambda s, d: events(s, d).withColumn("day", F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date"))),
        ["user_id", "day"],
        lambda: together(spend=agg.sum_of(F.col("cents"))),
        f"{EVENTS}, u AS (SELECT slide_id, user_id, datediff('day', DATE '2024-01-01', CAST(ts AS DATE))::INT AS day, sum(cents)::BIGINT AS spend {_ON} GROUP BY ALL) SELECT *, sum(spend) OVER (PARTITION BY slide_id, user_id ORDER BY day)::BIGINT AS running FROM u",
        after=lambda s, d, x: x.withColumn("running", F.sum("spend").over(Window.partitionBy("slide_id", "user_id").orderBy("day").rowsBetween(Window.unboundedPreceding, 0))),
    ),
    17: Stage(
        lambda s, d: lines(s, d).withColumn("quantity", tables.cents("l_quantity")).withColumn("discount", tables.cents("l_discount")).withColumn("tax", tables.cents("l_tax")),
        ["l_suppkey"],
        lambda: together(n=agg.count(), price=agg.sum_of(F.col("cents")), least=agg.min_of(F.col("cents")), most=agg.max_of(F.col("cents")), quantity=agg.sum_of(F.col("quantity")), discount=agg.sum_of(F.col("discount")), tax=agg.sum_of(F.col("tax")), mean=agg.avg(F.col("cents"))),
        f"{LINES} SELECT slide_id, l_suppkey, count(*) AS n, sum(cents)::BIGINT AS price, min(cents) AS least, max(cents) AS most, sum(CAST(round(l_quantity * 100) AS BIGINT))::BIGINT AS quantity, sum(CAST(round(l_discount * 100) AS BIGINT))::BIGINT AS discount, sum(CAST(round(l_tax * 100) AS BIGINT))::BIGINT AS tax, round(sum(cents)::DOUBLE / count(cents), 6) AS mean FROM s JOIN l ON split >= lo AND split < hi GROUP BY ALL",
    ),
}
