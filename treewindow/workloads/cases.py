"""The case studies: propagation of links, the median of round trips, the audit of logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treewindow.functions import agg
from treewindow.functions.algebra import Mergeable, together
from treewindow.operators.job import WindowJob
from treewindow.operators.pipeline import LaterStage, Pipeline
from treewindow.plans.shapes import CoalescingShape, FoldingShape, RotatingShape
from treewindow.sources import tables
from treewindow.sources.storage import written

#: R follows s when r = (s * m + c) mod U, for these (m, c).
FOLLOWS = [(3, 1), (7, 2), (11, 5)]
#: Seconds between two entries of a log above which it has a gap.
GAP_S = 86_400
#: Splits of four per cent of the events: 20 at first, then one more with each append.
FIRST = 20


def follows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Who follows whom, by rule: s, r."""
    users = tables.table(spark, sf_dir, "events").select(F.col("user_id").alias("s")).distinct()
    total = users.count()
    pairs = F.array(*[F.pmod(F.col("s") * m + c, F.lit(total)) for m, c in FOLLOWS])
    rows = users.select("s", F.explode(F.array_distinct(pairs)).alias("r")).filter("s <> r")
    return rows.join(users.select(F.col("s").alias("r")), "r", "left_semi").select("s", "r")


def propagation_firsts(spark: SparkSession, sf_dir: str, n_appends: int = 4) -> WindowJob:
    """Stage 1, append-only: when each user first posted each link."""
    rows = tables.table(spark, sf_dir, "events")
    n = rows.count()
    rows = rows.select(F.floor(F.col("event_id") * 25 / n).alias("split"), F.get_json_object("props", "$.k").cast("bigint").alias("url"), "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    job = WindowJob(rows, ["url", "user_id"], together(first=agg.min_of(F.col("at"))), CoalescingShape())
    job.initial(FIRST)
    for _ in range(n_appends):
        job.slide(0, 1)
    return job


def edges(firsts: DataFrame, follow: DataFrame, parent_rule: str = "last") -> DataFrame:
    """Stage 2: of each receiver and link, its spreader: among those it follows and that posted before it, the latest
    ("last"), the earliest ("first"), or "all" of them."""
    spread = firsts.select("slide_id", "url", F.col("user_id").alias("s"), F.col("first").alias("sent"))
    got = firsts.select("slide_id", "url", F.col("user_id").alias("r"), F.col("first").alias("seen"))
    all_edges = spread.join(follow, "s").join(got, ["slide_id", "url", "r"]).filter("sent < seen")
    if parent_rule == "all":
        return all_edges.select("slide_id", "url", F.col("s").alias("spreader"), F.col("r").alias("receiver"))
    best = F.max if parent_rule == "last" else F.min
    one = all_edges.groupBy("slide_id", "url", "r").agg(best(F.struct("sent", "s")).alias("x"))
    return one.select("slide_id", "url", F.col("x.s").alias("spreader"), F.col("r").alias("receiver"))


def depths(tree: DataFrame) -> DataFrame:
    """Of each receiver, its distance from the root of its link's tree; each round doubles the levels climbed, until none is left."""
    now = written(tree.select("slide_id", "url", F.col("receiver").alias("node"), F.col("spreader").alias("root"), F.lit(1).alias("depth")), "depths")
    while True:
        above = now.select("slide_id", "url", F.col("node").alias("root"), F.col("root").alias("upper"), F.col("depth").alias("more"))
        step = now.join(above, ["slide_id", "url", "root"], "left")
        if step.filter("upper IS NOT NULL").isEmpty():
            return now
        now = written(step.select("slide_id", "url", "node", F.coalesce("upper", "root").alias("root"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")), "depths")


def propagation(spark: SparkSession, sf_dir: str, parent_rule: str = "last") -> DataFrame:
    return edges(propagation_firsts(spark, sf_dir).results(), follows(spark, sf_dir), parent_rule)


_FIRSTS = """
WITH n AS (SELECT count(*) AS n, count(DISTINCT user_id) AS u FROM events),
e AS (SELECT CAST(floor(event_id * 25 / n.n) AS BIGINT) AS split, CAST(json_extract_string(props, '$.k') AS BIGINT) AS url, user_id, ts FROM events, n),
s(slide_id, hi) AS (VALUES (0, 20), (1, 21), (2, 22), (3, 23), (4, 24)),
f AS (SELECT slide_id, url, user_id, min(ts) AS at FROM s JOIN e ON split < hi GROUP BY ALL),
g AS (SELECT DISTINCT d.user_id AS s, (d.user_id * m + c) % n.u AS r FROM (SELECT DISTINCT user_id FROM events) d, n, (VALUES (3, 1), (7, 2), (11, 5)) x(m, c)),
a AS (SELECT p.slide_id, p.url, g.s, g.r, p.at AS sent FROM f p JOIN g ON p.user_id = g.s AND g.s <> g.r JOIN f q ON q.slide_id = p.slide_id AND q.url = p.url AND q.user_id = g.r AND p.at < q.at)
"""


def propagation_sql(parent_rule: str = "last") -> str:
    if parent_rule == "all":
        return _FIRSTS + "SELECT slide_id, url, s AS spreader, r AS receiver FROM a"
    order = "sent DESC, s DESC" if parent_rule == "last" else "sent, s"
    return _FIRSTS + f"SELECT slide_id, url, s AS spreader, r AS receiver FROM a QUALIFY row_number() OVER (PARTITION BY slide_id, url, r ORDER BY {order}) = 1"


def propagation_depths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of each receiver after the last append, the root of its tree and its distance."""
    last = propagation(spark, sf_dir).filter("slide_id = 4").persist()
    return depths(last).select("url", "node", "root", "depth")


def propagation_depths_sql() -> str:
    tree = propagation_sql("last").replace(_FIRSTS, "")
    body = _FIRSTS.replace("WITH n AS", "WITH RECURSIVE n AS", 1)
    return body + f""", t AS (SELECT url, spreader, receiver FROM ({tree}) WHERE slide_id = 4),
r AS (SELECT url, receiver AS node, spreader AS up, 1 AS depth FROM t UNION ALL SELECT r.url, r.node, t.spreader, r.depth + 1 FROM r JOIN t ON t.url = r.url AND t.receiver = r.up)
SELECT url, node, up AS root, depth FROM r QUALIFY row_number() OVER (PARTITION BY url, node ORDER BY depth DESC) = 1"""


def propagation_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges, receivers and spreaders of each link."""
    return propagation(spark, sf_dir, "all").groupBy("slide_id", "url").agg(F.count(F.lit(1)).alias("edges"), F.countDistinct("receiver").alias("receivers"), F.countDistinct("spreader").alias("spreaders"))


#: Months from the first of 2000 on: the nine windows of three months that the case has; the rest of the orders is in none.
MONTHS = 11
#: Trips that share a step of the first level of the median's search.
STEP = 1 << 16


def medians(counts: DataFrame) -> DataFrame:
    """Median, mean and number of clients of each slide and server, from how many clients have each least trip.

    The middle is sought in steps of trips first, of which there are few whatever the clients, then in its step alone.
    """
    group = ["slide_id", "server"]
    steps = counts.groupBy(*group, F.floor(F.col("least") / STEP).alias("step")).agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("least")).alias("total"))
    whole = steps.groupBy(*group).agg(F.sum("n").alias("clients"), F.sum("total").alias("total"))
    upto = Window.partitionBy(*group).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    ends = steps.withColumn("last", F.sum("n").over(upto)).withColumn("before", F.col("last") - F.col("n")).drop("n", "total")
    middle = whole.select(*group, F.posexplode(F.array(F.floor((F.col("clients") + 1) / 2), F.floor(F.col("clients") / 2) + 1)).alias("copy", "place"))
    asked = middle.join(ends, group).filter("before < place AND place <= last").select(*group, "step", "before", "copy", "place")
    rows = counts.withColumn("step", F.floor(F.col("least") / STEP)).join(asked, [*group, "step"])
    inside = Window.partitionBy(*group, "copy").orderBy("least").rowsBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("last", F.sum("n").over(inside) + F.col("before")).filter("last >= place").groupBy(*group, "copy").agg(F.min("least").alias("least"))
    half = found.groupBy(*group).agg((F.sum("least").cast("double") / 2).alias("median"))
    return half.join(whole, group).select(*group, "median", F.round(F.col("total").cast("double") / F.col("clients"), 6).alias("mean"), "clients")


def rtt(spark: SparkSession, sf_dir: str, months: int = 3, exact: bool = True) -> Pipeline:
    """Stage 1, a ring of months: the least trip of each server and user. Stage 2: how many users have each least trip
    (medians() follows), or a sketch of its quantiles."""
    rows = tables.SplitSpec.by_month("o_orderdate").on(tables.table(spark, sf_dir, "orders")).filter(f"split >= 0 AND split < {MONTHS}")
    rows = rows.select("split", F.col("o_orderpriority").alias("server"), F.col("o_custkey").alias("client"), tables.cents("o_totalprice").alias("trip"))
    least = together(least=agg.min_of(F.col("trip")))
    if exact:
        later = LaterStage(["server", "client"], ["server", "least"], together(n=agg.count()))
    else:
        later = LaterStage(["server", "client"], ["server"], together(median=agg.kll(F.col("least"))))
    line = Pipeline(WindowJob(tables.landed(rows, "trips"), ["server", "client"], least, RotatingShape(n_buckets=months)), later)
    line.initial(months)
    for _ in range(MONTHS - months):
        line.slide(1, 1)
    return line


RTT_SQL = """
WITH s AS (SELECT unnest(range(0, 9))::INT AS slide_id),
o AS (SELECT o_orderpriority AS server, o_custkey AS client, CAST(round(o_totalprice * 100) AS BIGINT) AS trip, (year(o_orderdate) - 2000) * 12 + month(o_orderdate) - 1 AS split FROM orders),
m AS (SELECT slide_id, server, client, min(trip) AS least FROM s JOIN o ON split >= slide_id AND split < slide_id + 3 GROUP BY ALL)
SELECT slide_id, server, median(least)::DOUBLE AS median, round(sum(least)::DOUBLE / count(*), 6) AS mean, count(*) AS clients FROM m GROUP BY ALL"""


def audit_algebra() -> Mergeable:
    """A log's state: first and last time, entries, gaps, and a digest of entry digests in order; a merge looks at the seam."""
    entry = F.array_sort(F.collect_list(F.struct("at", "event_id", "event_type")))
    digest = F.aggregate(entry, F.lit(""), lambda a, x: F.concat(a, F.substring(F.md5(F.concat_ws(":", x["event_id"].cast("string"), x["event_type"])), 1, 4)))
    gaps = F.aggregate(F.zip_with(F.slice(entry, F.lit(2), F.size(entry)), F.slice(entry, F.lit(1), F.size(entry) - 1), lambda b, a: F.when(b["at"] - a["at"] > GAP_S, 1).otherwise(0)), F.lit(0).cast("bigint"), lambda a, x: a + x)
    lift = {"first_at": F.min("at"), "last_at": F.max("at"), "n": F.count(F.lit(1)), "gaps": gaps, "swaps": F.sum(F.lit(0).cast("bigint")), "said": digest}

    def fold(a, b):
        return F.struct(
            F.least(a["first_at"], b["first_at"]).alias("first_at"),
            F.greatest(a["last_at"], b["last_at"]).alias("last_at"),
            (a["n"] + b["n"]).alias("n"),
            (a["gaps"] + b["gaps"] + F.when(b["first_at"] - a["last_at"] > GAP_S, 1).otherwise(0)).cast("bigint").alias("gaps"),
            (a["swaps"] + b["swaps"] + F.when(b["first_at"] < a["last_at"], 1).otherwise(0)).cast("bigint").alias("swaps"),
            F.concat(a["said"], b["said"]).alias("said"),
        )

    verdict = F.when(F.col("swaps") > 0, "out of order").when(F.col("gaps") > 0, "gaps").otherwise("sound")
    return Mergeable(lift, {}, {"n": F.col("n"), "gaps": F.col("gaps"), "digest": F.md5("said"), "verdict": verdict}, commutative=False, fold=fold)


def audit_job(spark: SparkSession, sf_dir: str, pct: int = 100) -> WindowJob:
    """A folding tree over weeks of six days; of the fifth one's logs only pct per cent of the clients have been taken."""
    rows = tables.SplitSpec.by_time("ts", 6).on(tables.table(spark, sf_dir, "events"))
    rows = rows.filter((F.col("split") < 4) | (F.col("user_id") % 20 < pct // 5)).withColumn("at", F.unix_seconds(F.col("ts").cast("timestamp")))
    return WindowJob(rows, ["user_id"], audit_algebra(), FoldingShape())


def log_audit(spark: SparkSession, sf_dir: str, pct: int = 100) -> DataFrame:
    """Four weeks, then the fifth."""
    job = audit_job(spark, sf_dir, pct)
    job.initial(4)
    job.slide(1, 1)
    return job.results()


def log_audit_sql(pct: int = 100) -> str:
    return f"""
WITH s(slide_id, lo, hi) AS (VALUES (0, 0, 4), (1, 1, 5)),
e AS (SELECT *, CAST(floor(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) / 6) AS BIGINT) AS split, CAST(floor(epoch(ts)) AS BIGINT) AS t FROM events),
x AS (SELECT slide_id, user_id, event_id, event_type, t, lag(t) OVER (PARTITION BY slide_id, user_id ORDER BY t, event_id) AS before FROM s JOIN e ON split >= lo AND split < hi AND (split < 4 OR user_id % 20 < {pct // 5}))
SELECT slide_id, user_id, count(*) AS n, count(*) FILTER (t - before > {GAP_S}) AS gaps, md5(string_agg(md5(event_id || ':' || event_type)[1:4], '' ORDER BY t, event_id)) AS digest,
  CASE WHEN count(*) FILTER (t - before > {GAP_S}) > 0 THEN 'gaps' ELSE 'sound' END AS verdict
FROM x GROUP BY ALL"""
