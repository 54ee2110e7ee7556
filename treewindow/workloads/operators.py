"""Queries of the operators around the windows, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treewindow.functions.tables import SlidesOf, Tokens
from treewindow.operators import joins
from treewindow.plans.rewrite import slide_sql
from treewindow.sources import tables

from .query_mix import EVENTS, events
from .scenario import job_for, values_sql, windows
from .windows import EVENTS as DAYS

BANDS = [(0, 5_000_000), (5_000_000, 12_500_000), (10_000_000, 20_000_000), (20_000_000, 60_000_000)]


def as_of_orders(spark: SparkSession, d: str) -> DataFrame:
    """Every event with its user's latest order before it."""
    left = tables.table(spark, d, "events").select("event_id", "user_id", "ts")
    right = tables.table(spark, d, "orders").select(F.col("o_custkey").alias("user_id"), "o_orderdate", "o_orderkey")
    return joins.as_of(left, right, ["user_id"], "ts", "o_orderdate", ["o_orderkey"], "o_orderkey").select("event_id", "o_orderkey")


def price_bands(spark: SparkSession, d: str) -> DataFrame:
    bands = spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(BANDS)], "band int, low long, high long")
    rows = joins.range_join(tables.table(spark, d, "orders").select("o_orderkey", tables.cents("o_totalprice").alias("price")), F.col("price"), bands, "low", "high", 5_000_000)
    return rows.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.sum("price").alias("total"))


def shipped_soon(spark: SparkSession, d: str) -> DataFrame:
    orders, lines = tables.table(spark, d, "orders"), tables.table(spark, d, "lineitem")
    rows = joins.interval_join(lines, orders, F.col("l_orderkey") == F.col("o_orderkey"), "l_shipdate", "o_orderdate", 30)
    return rows.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum(tables.cents("l_extendedprice")).alias("total"))


def set_operation(spark: SparkSession, d: str, name: str) -> DataFrame:
    """Users of purchases against users of errors, in every window."""
    rows = events(spark, d)
    both = joins.two_sided(rows.filter("event_type = 'purchase'").select("split", "user_id"), rows.filter("event_type = 'error'").select("split", "user_id"))
    return joins.SET_OPERATIONS[name](job_for(both, ["user_id"], joins.multiplicities(), "fixed").results()).drop("a", "b")


def rank_root(spark: SparkSession, d: str) -> DataFrame:
    """Window functions over the answer of each slide."""
    from .query_mix import spend

    rows = job_for(events(spark, d), ["event_type", "user_id"], spend(), "fixed").results()
    w = Window.partitionBy("slide_id", "event_type").orderBy(F.desc("spend"), "user_id")
    return rows.select("slide_id", "event_type", "user_id", F.row_number().over(w).alias("r"), F.rank().over(Window.partitionBy("slide_id", "event_type").orderBy("n")).alias("rk"), F.dense_rank().over(Window.partitionBy("slide_id", "event_type").orderBy("n")).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.coalesce(F.lag("spend").over(w), F.lit(-1)).alias("above"))


ONE_SHOT = "SELECT event_type, user_id % 7 AS residue, sum(cents) AS total, count(*) AS n, min(cents) AS lo, max(cents) AS hi, avg(cents) AS mean FROM src WHERE cents >= 0 GROUP BY event_type, user_id % 7 HAVING sum(cents) > 0"


def transparent(spark: SparkSession, d: str) -> DataFrame:
    """An ordinary one-shot SQL aggregation, slid."""
    return slide_sql(events(spark, d), ONE_SHOT, lambda source, keys, algebra: job_for(source, keys, algebra, "variable")).withColumn("mean", F.round("mean", 6))


MORE = "SELECT event_type, count_if(cents > 5000) AS big, bool_or(cents > 49000) AS top, bool_and(cents > 100) AS every, max_by(user_id, event_id) AS last_user, min_by(user_id, event_id) AS first_user, var_samp(cents) AS spread, stddev_pop(cents) AS deviation FROM src GROUP BY event_type"


def transparent_more(spark: SparkSession, d: str) -> DataFrame:
    """The other aggregates that plain SQL is taken apart into."""
    rows = slide_sql(events(spark, d), MORE, lambda source, keys, algebra: job_for(source, keys, algebra, "fixed"))
    return rows.withColumn("spread", F.round("spread", 2)).withColumn("deviation", F.round("deviation", 4))


def transparent_distinct(spark: SparkSession, d: str) -> DataFrame:
    """A distinct count, cut in two stages."""
    return slide_sql(events(spark, d), "SELECT event_type, count(DISTINCT user_id) AS users FROM src GROUP BY event_type", lambda source, keys, algebra: job_for(source, keys, algebra, "append"))


def reshaped(spark: SparkSession, d: str) -> DataFrame:
    """Answers pivoted: a column for each type of event."""
    from .query_mix import spend

    rows = job_for(events(spark, d), ["user_id", "event_type"], spend(), "append").results()
    kinds = ["click", "error", "purchase"]
    return rows.groupBy("slide_id", "user_id").pivot("event_type", kinds).agg(F.sum("n")).fillna(0, kinds)


def token_places(spark: SparkSession, d: str) -> DataFrame:
    """A table function in the lift: words by place in the text. It shows the surface; posexplode(split()) does the same in the JVM."""
    spark.udtf.register("tokens_of", Tokens)
    tables.table(spark, d, "benchmark").createOrReplaceTempView("bench_texts")
    return spark.sql("SELECT place, count(*) AS n, count(DISTINCT token) AS words FROM bench_texts, LATERAL tokens_of(text) GROUP BY place")


def assigned_windows(spark: SparkSession, d: str) -> DataFrame:
    """A table function as window assigner: each event in every window that holds its day."""
    spark.udtf.register("slides_of", SlidesOf)
    tables.events(spark, d).createOrReplaceTempView("event_rows")
    return spark.sql("SELECT slide_id, event_type, sum(cents) AS total FROM (SELECT event_type, split, sum(cents) AS cents FROM event_rows GROUP BY 1, 2), LATERAL slides_of(CAST(split AS INT), 8, 5) GROUP BY slide_id, event_type")


QUERIES = {
    "udtf_token_places": token_places,
    "udtf_window_assigner": assigned_windows,
    "asof_orders_before_events": as_of_orders,
    "join_range_price_bands": price_bands,
    "join_interval_shipped_soon": shipped_soon,
    "window_rank_root": rank_root,
    "transparent_sql": transparent,
    "transparent_more": transparent_more,
    "transparent_distinct": transparent_distinct,
    "pivot_root": reshaped,
} | {f"setop_{n}": (lambda s, d, n=n: set_operation(s, d, n)) for n in joins.SET_OPERATIONS}

_W = f"WITH {values_sql(windows('fixed'))}, {EVENTS}"
_AB = f"{_W}, m AS (SELECT slide_id, user_id, count(*) FILTER (event_type = 'purchase') AS a, count(*) FILTER (event_type = 'error') AS b FROM s JOIN e ON split >= lo AND split < hi WHERE event_type IN ('purchase', 'error') GROUP BY ALL)"
ORACLES = {
    "udtf_token_places": r"SELECT place, count(*) AS n, count(DISTINCT token) AS words FROM (SELECT unnest(range(0, len(t)))::INT AS place, unnest(t) AS token FROM (SELECT list_filter(string_split_regex(text, '\s+'), lambda x: x <> '') AS t FROM benchmark)) GROUP BY place",
    "udtf_window_assigner": f"WITH {values_sql([(i, i + 8) for i in range(6)])}, {DAYS} SELECT slide_id, event_type, sum(cents)::BIGINT AS total FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL",
    "asof_orders_before_events": "SELECT event_id, (SELECT arg_max(o_orderkey, (o_orderdate, o_orderkey)) FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts) AS o_orderkey FROM events",
    "join_range_price_bands": f"SELECT band, count(*) AS n, sum(CAST(round(o_totalprice * 100) AS BIGINT))::BIGINT AS total FROM orders JOIN (VALUES {', '.join(f'({i}, {a}, {b})' for i, (a, b) in enumerate(BANDS))}) v(band, low, high) ON CAST(round(o_totalprice * 100) AS BIGINT) >= low AND CAST(round(o_totalprice * 100) AS BIGINT) < high GROUP BY band",
    "join_interval_shipped_soon": "SELECT o_orderpriority, count(*) AS n, sum(CAST(round(l_extendedprice * 100) AS BIGINT))::BIGINT AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAYS GROUP BY ALL",
    "window_rank_root": f"{_W}, u AS (SELECT slide_id, event_type, user_id, sum(cents)::BIGINT AS spend, count(*) AS n FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL) SELECT slide_id, event_type, user_id, (row_number() OVER w)::INT AS r, (rank() OVER v)::INT AS rk, (dense_rank() OVER v)::INT AS dr, (ntile(4) OVER w)::INT AS quarter, coalesce(lag(spend) OVER w, -1) AS above FROM u WINDOW w AS (PARTITION BY slide_id, event_type ORDER BY spend DESC, user_id), v AS (PARTITION BY slide_id, event_type ORDER BY n)",
    "transparent_sql": f"WITH {values_sql(windows('variable'))}, {EVENTS} SELECT slide_id, event_type, user_id % 7 AS residue, sum(cents)::BIGINT AS total, count(*) AS n, min(cents) AS lo, max(cents) AS hi, round(sum(cents)::DOUBLE / count(cents), 6) AS mean FROM s JOIN e ON split >= s.lo AND split < s.hi WHERE cents >= 0 GROUP BY ALL HAVING sum(cents) > 0",
    "transparent_more": f"WITH {values_sql(windows('fixed'))}, {EVENTS} SELECT slide_id, event_type, count(*) FILTER (cents > 5000) AS big, bool_or(cents > 49000) AS top, bool_and(cents > 100) AS every, arg_max(user_id, event_id) AS last_user, arg_min(user_id, event_id) AS first_user, round(var_samp(cents), 2) AS spread, round(stddev_pop(cents), 4) AS deviation FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL",
    "transparent_distinct": f"WITH {values_sql(windows('append'))}, {EVENTS} SELECT slide_id, event_type, count(DISTINCT user_id) AS users FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL",
    "pivot_root": f"WITH {values_sql(windows('append'))}, {EVENTS} SELECT slide_id, user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'purchase') AS purchase FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL",
    "setop_intersect": f"{_AB} SELECT slide_id, user_id FROM m WHERE a > 0 AND b > 0",
    "setop_except": f"{_AB} SELECT slide_id, user_id FROM m WHERE a > 0 AND b = 0",
    "setop_union": f"{_AB} SELECT slide_id, user_id FROM m",
    "setop_intersect_all": f"{_AB} SELECT slide_id, user_id, least(a, b) AS times FROM m WHERE a > 0 AND b > 0",
    "setop_except_all": f"{_AB} SELECT slide_id, user_id, a - b AS times FROM m WHERE a > b",
}
