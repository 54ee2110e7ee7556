"""Queries of the shapes and of the aggregates over events, and their SQL."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treewindow.functions import agg
from treewindow.functions.algebra import ROWS, BlackBox, Mergeable, together
from treewindow.operators import baselines
from treewindow.operators.cutoff import TouchedKeysJob
from treewindow.operators.job import WindowJob
from treewindow.operators.memo import BucketedMemo, MemoStore
from treewindow.operators.split import SplitProcessor, late_rows
from treewindow.plans.model import Shape, Slide, WindowSpec
from treewindow.plans.shapes import SHAPES, CoalescingShape, FoldingShape, RandomizedShape, RotatingShape, StrawmanShape, TaskMemoShape
from treewindow.sources import storage, tables

from .scenario import values_sql

#: Slides of a window that starts with three days: it shrinks, grows, stands still, and asks for a day without data.
IRREGULAR = [(1, 2), (3, 0), (0, 9), (0, 0), (8, 1), (1, 14), (13, 0), (1, 2)]
EVENTS = "e AS (SELECT *, CAST(round(value * 100) AS BIGINT) AS cents, datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS split, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events)"


def spans(start: int, moves: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out = [(0, start)]
    for drop, add in moves:
        out.append((out[-1][0] + drop, out[-1][1] + add))
    return out


def summary() -> Mergeable:
    return together(total=agg.sum_of(F.col("cents")), n=agg.count(), lo=agg.min_of(F.col("cents")), hi=agg.max_of(F.col("cents")))


def summary_sql(windows: list[tuple[int, int]]) -> str:
    return f"WITH {values_sql(windows)}, {EVENTS} SELECT slide_id, event_type, sum(cents)::BIGINT AS total, count(*) AS n, min(cents) AS lo, max(cents) AS hi FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL".replace("split >= lo AND split < hi", "split >= s.lo AND split < s.hi")


def run(spark: SparkSession, sf_dir: str, shape: Shape, start: int, moves: list[tuple[int, int]], algebra: Mergeable | None = None, keys=("event_type",), source: DataFrame | None = None, **options) -> WindowJob:
    job = WindowJob(tables.events(spark, sf_dir) if source is None else source, keys, algebra or summary(), shape, **options)
    job.initial(start)
    for drop, add in moves:
        job.slide(drop, add)
    return job


def answers(spark: SparkSession, sf_dir: str, job: WindowJob, moves: list[tuple[int, int]]) -> DataFrame:
    """The foreground's answer to each slide, with the background in between; every third background is skipped."""
    split, out = SplitProcessor(job), job.result().withColumn("slide_id", F.lit(0))
    for i, (drop, add) in enumerate(moves):
        if i % 3 == 2:
            split.skip()
        else:
            split.background()
        # kept as a table of the memo's: the tree moves on behind the answer
        path = f"{job.memo.path}/answer{i}"
        split.foreground(drop, add).write.mode("overwrite").parquet(path)
        split.settle()
        out = out.unionByName(spark.read.parquet(path).withColumn("slide_id", F.lit(i + 1)))
    return out


def middle_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of day 4 whose id is odd come late, after two slides, and mend the second one's answer; then the window slides on."""
    rows = tables.events(spark, sf_dir)
    job = WindowJob(rows.filter("split <> 4 OR event_id % 2 = 0"), ["event_type"], summary(), FoldingShape())
    job.initial(6)
    job.slide(1, 2)
    job.source = rows
    late_rows(job, 4)
    job.slide(1, 1)
    return job.results()


def subtract_add(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, m = tables.events(spark, sf_dir), together(total=agg.sum_of(F.col("cents")), n=agg.count())
    part = lambda lo, hi: m.lifted(rows.filter((F.col("split") >= lo) & (F.col("split") < hi)), ["event_type"])
    state, out, (lo, hi) = part(0, 8), None, (0, 8)
    for i in range(4):
        if i:
            state = baselines.subtract_add(state, part(lo, lo + 1), part(hi, hi + 1), ["event_type"], m.states)
            lo, hi = lo + 1, hi + 1
        one = m.finished(state, ["event_type"]).withColumn("slide_id", F.lit(i))
        out = one if out is None else out.unionByName(one)
    return out


def touched(spark: SparkSession, sf_dir: str, shape: Shape, start: int, moves: list[tuple[int, int]]) -> TouchedKeysJob:
    """By user and type, so that a day touches few of the keys."""
    job = TouchedKeysJob(tables.events(spark, sf_dir), ["user_id", "event_type"], summary(), shape)
    job.initial(start)
    for drop, add in moves:
        job.slide(drop, add)
    return job


def bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes in one table bucketed by key: merges read it without an exchange."""
    memo = BucketedMemo(spark, f"memo_{uuid.uuid4().hex[:12]}", ["event_type"], 4)
    rows = run(spark, sf_dir, RotatingShape(n_buckets=8), 8, [(1, 1)] * 3, memo=memo).results()
    out = storage.written(rows, "bucketed")
    memo.close()
    return out


def by_user_sql(windows: list[tuple[int, int]]) -> str:
    return summary_sql(windows).replace("SELECT slide_id, event_type", "SELECT slide_id, user_id, event_type")


def black_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A merge that is a Python function."""
    box = BlackBox(
        {},
        {},
        {"spread": F.col("hi") - F.col("lo"), "n": F.col(ROWS)},
        lift_fn=lambda g: {"lo": int(g["cents"].min()), "hi": int(g["cents"].max())},
        merge_fn=lambda g: {"lo": int(g["lo"].min()), "hi": int(g["hi"].max())},
        schema="lo long, hi long",
    )
    return run(spark, sf_dir, FoldingShape(), 6, [(2, 1), (0, 2)], box).results()


#: Lengths of the windows whose plans are costed, and splits that each of three slides drops and adds.
LENGTHS, STEPS = (8, 64, 256), (1, 2, 4)


def plan_cost(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Merges, lifted splits and lifted rows of a first window of m splits and of three slides by d, over the events cut
    by their id into as many splits as the window and its slides take."""
    plans, lifts = [], []
    for m in LENGTHS:
        for d in STEPS:
            shape = RotatingShape(n_buckets=m) if kind == "rotating" else SHAPES[kind]()
            first = shape.plan_initial(m)
            drop = 0 if kind == "coalescing" else d
            slides = [shape.plan_slide(Slide(drop, d)) for _ in range(3)]
            plans.append((m, d, first.merges, sum(s.merges for s in slides), sum(len(s.lift) for s in slides)))
            lifts += [(m, d, x, 0) for x in first.lift] + [(m, d, x, 1) for s in slides for x in s.lift]

    def values(rows: list[tuple], columns: str) -> DataFrame:
        return spark.sql(f"SELECT * FROM VALUES {', '.join(map(str, rows))} AS t({columns})")

    ids = tables.banded(spark, sf_dir, "events", "event_id").select("event_id")
    cuts = values([(m, d) for m in LENGTHS for d in STEPS], "m, d")
    top = ids.agg((F.max("event_id") + 1).alias("top"))
    split = F.expr("event_id * (m + 3 * d) div top")
    found = ids.crossJoin(F.broadcast(cuts)).crossJoin(F.broadcast(top)).groupBy("m", "d", split.alias("split")).agg(F.count(F.lit(1)).alias("rows"))
    read = values(lifts, "m, d, split, slid").join(found, ["m", "d", "split"], "left").groupBy("m", "d")
    rows = lambda slid: F.coalesce(F.sum(F.when(F.col("slid") == slid, F.col("rows"))), F.lit(0))
    read = read.agg(rows(0).alias("initial_rows"), rows(1).alias("slide_rows"))
    return values(plans, "m, d, initial_merges, slide_merges, slide_lifts").join(read, ["m", "d"])


def plan_cost_sql(kind: str) -> str:
    """Closed forms where there are: all leaves anew, a leaf and the root, and the pairs that a shift leaves whole."""
    merges = {
        "taskmemo": "3 * (m - 1)",
        "coalescing": "3 * d",
        # the window's pairs move by d splits: those of up to d splits stand if d is a power of two
        "strawman": "3 * (m // d - 1 + d - 1)",
        # the new block's own merges, and one on each level above it
        "rotating": "3 * (d - 1 + log2(m / d)::BIGINT)",
        # the same on the right; on the left, the spine of what is left of the first tree, which shrinks
        "folding": "3 * log2(m / d)::BIGINT + 3 * d - 3",
    }[kind]
    return f"""
WITH c AS (SELECT m, d FROM (VALUES (8), (64), (256)) a(m), (VALUES (1), (2), (4)) b(d)),
e AS (SELECT m, d, event_id * (m + 3 * d) // (SELECT max(event_id) + 1 FROM events) AS split FROM events, c)
SELECT m, d, m - 1 AS initial_merges, {merges} AS slide_merges, 3 * d AS slide_lifts, count(*) FILTER (split < m) AS initial_rows, count(*) FILTER (split >= m) AS slide_rows FROM e GROUP BY m, d"""


QUERIES: dict = {}
ORACLES: dict[str, str] = {}
_EIGHT = [(1, 1)] * 5


def _add(name, query, sql=None):
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


_add("recompute_events_by_type", lambda s, d: baselines.recompute(tables.events(s, d), ["event_type"], summary(), spans(8, [(1, 1)] * 21)), summary_sql(spans(8, [(1, 1)] * 21)))
_add("rotating_full", lambda s, d: run(s, d, RotatingShape(n_buckets=8), 8, [(1, 1)] * 21).results(), summary_sql(spans(8, [(1, 1)] * 21)))
_add("rotating_nonpow2", lambda s, d: run(s, d, RotatingShape(n_buckets=7), 7, _EIGHT).results(), summary_sql(spans(7, _EIGHT)))
_add("rotating_multi_bucket", lambda s, d: run(s, d, RotatingShape(n_buckets=4, w=3), 12, [(3, 3)] * 4 + [(6, 6)]).results(), summary_sql(spans(12, [(3, 3)] * 4 + [(6, 6)])))
_add("rotating_foreground", lambda s, d: answers(s, d, run(s, d, RotatingShape(n_buckets=8), 8, []), _EIGHT), summary_sql(spans(8, _EIGHT)))
_add("rotating_memory_tier", lambda s, d: run(s, d, RotatingShape(n_buckets=8), 8, _EIGHT, lowering="explode", memo=MemoStore(s, memory=True)).results(), summary_sql(spans(8, _EIGHT)))
_add("coalescing_append", lambda s, d: run(s, d, CoalescingShape(), 3, [(0, 1)] * 9).results(), summary_sql(spans(3, [(0, 1)] * 9)))
_add("coalescing_foreground", lambda s, d: answers(s, d, run(s, d, CoalescingShape(), 10, []), [(0, 2)] * 4), summary_sql(spans(10, [(0, 2)] * 4)))
_add("folding_grow_shrink", lambda s, d: run(s, d, FoldingShape(), 3, IRREGULAR).results(), summary_sql(spans(3, IRREGULAR)))
_add("folding_rebuild", lambda s, d: run(s, d, FoldingShape(rebalance_factor=2), 24, [(20, 1), (1, 2), (0, 2)]).results(), summary_sql(spans(24, [(20, 1), (1, 2), (0, 2)])))
_add("folding_middle_insert", middle_insert, f"WITH s(slide_id, lo, hi, late) AS (VALUES (0, 0, 6, false), (1, 1, 8, true), (2, 1, 8, true), (3, 2, 9, true)), {EVENTS} SELECT slide_id, event_type, sum(cents)::BIGINT AS total, count(*) AS n, min(cents) AS lo, max(cents) AS hi FROM s JOIN e ON split >= s.lo AND split < s.hi AND (late OR split <> 4 OR event_id % 2 = 0) GROUP BY ALL")
_add("folding_levels_lowering", lambda s, d: run(s, d, FoldingShape(), 8, [(3, 2)], lowering="levels").results(), summary_sql(spans(8, [(3, 2)])))
_add("rotating_spine_lowering", lambda s, d: run(s, d, RotatingShape(n_buckets=8), 8, _EIGHT, lowering="spine").results(), summary_sql(spans(8, _EIGHT)))
_add("rotating_touched_keys", lambda s, d: touched(s, d, RotatingShape(n_buckets=8), 8, [(1, 1)] * 3).results(), by_user_sql(spans(8, [(1, 1)] * 3)))
_add("coalescing_touched_keys", lambda s, d: touched(s, d, CoalescingShape(), 8, [(0, 1)] * 3).results(), by_user_sql(spans(8, [(0, 1)] * 3)))
_add("folding_touched_keys", lambda s, d: touched(s, d, FoldingShape(), 3, IRREGULAR).results(), by_user_sql(spans(3, IRREGULAR)))
_add("strawman_touched_keys", lambda s, d: touched(s, d, StrawmanShape(), 8, [(4, 4), (1, 1)]).results(), by_user_sql(spans(8, [(4, 4), (1, 1)])))
for _spec, _moves in ((WindowSpec("append"), [(0, 2)] * 2), (WindowSpec("fixed", 8, 1), [(1, 1)] * 2), (WindowSpec("variable"), [(3, 1), (0, 4)])):
    _add(f"auto_shape_{_spec.kind}", lambda s, d, w=_spec, m=_moves: run(s, d, w, 8, m).results(), summary_sql(spans(8, _moves)))
_add("rotating_bucketed_memo", bucketed, summary_sql(spans(8, [(1, 1)] * 3)))
_add("black_box_spread", black_box, f"WITH {values_sql(spans(6, [(2, 1), (0, 2)]))}, {EVENTS} SELECT slide_id, event_type, max(cents) - min(cents) AS spread, count(*) AS n FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL")
_add("randomized_variable", lambda s, d: run(s, d, RandomizedShape(), 3, IRREGULAR).results(), summary_sql(spans(3, IRREGULAR)))
_add("taskmemo_events", lambda s, d: run(s, d, TaskMemoShape(), 8, _EIGHT).results(), summary_sql(spans(8, _EIGHT)))
_add("strawman_events", lambda s, d: run(s, d, StrawmanShape(), 8, _EIGHT).results(), summary_sql(spans(8, _EIGHT)))
_add("subtract_add_events", subtract_add, f"WITH {values_sql(spans(8, [(1, 1)] * 3))}, {EVENTS} SELECT slide_id, event_type, sum(cents)::BIGINT AS total, count(*) AS n FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL")
_add(
    "native_window_events",
    lambda s, d: baselines.native_window(tables.events(s, d), "ts", ["event_type"], "8 days", "1 day", {"total": F.sum("cents"), "n": F.count(F.lit(1))}).select(F.datediff(F.col("w.start").cast("date"), F.lit("2024-01-01").cast("date")).alias("day"), "event_type", "total", "n").filter("day >= 0 AND day <= 22"),
    f"WITH {EVENTS}, s AS (SELECT unnest(range(0, 23))::INT AS day) SELECT day, event_type, sum(cents)::BIGINT AS total, count(*) AS n FROM s JOIN e ON split >= day AND split < day + 8 GROUP BY ALL",
)
for _kind in SHAPES:
    _add(f"plan_cost_{_kind}", lambda s, d, k=_kind: plan_cost(s, d, k), plan_cost_sql(_kind) if _kind != "randomized" else None)

#: Aggregates: the builder over events, and SQL for its result columns.
AGGREGATES: dict[str, tuple] = {
    "sum": (lambda: agg.sum_of(F.col("cents")), "sum(cents)::BIGINT AS x"),
    "count": (lambda: agg.count(), "count(*) AS x"),
    "count_if": (lambda: agg.count_if(F.col("cents") > 5000), "count(*) FILTER (cents > 5000) AS x"),
    "min": (lambda: agg.min_of(F.col("cents")), "min(cents) AS x"),
    "max": (lambda: agg.max_of(F.col("cents")), "max(cents) AS x"),
    "avg": (lambda: agg.avg(F.col("cents")), "round(sum(cents)::DOUBLE / count(cents), 6) AS x"),
    "variance": (lambda: agg.variance(F.col("cents")), "round((sum(cents * cents)::DOUBLE - sum(cents)::DOUBLE * sum(cents)::DOUBLE / count(*)) / (count(*) - 1), 4) AS x"),
    "covariance": (lambda: agg.covariance(F.col("cents"), F.col("user_id")), "round(sum(cents * user_id)::DOUBLE / count(*)::DOUBLE - sum(cents)::DOUBLE / count(*)::DOUBLE * (sum(user_id)::DOUBLE / count(*)::DOUBLE), 6) AS x_covar, round((sum(cents * user_id)::DOUBLE / count(*)::DOUBLE - sum(cents)::DOUBLE / count(*)::DOUBLE * (sum(user_id)::DOUBLE / count(*)::DOUBLE)) / sqrt((sum(cents * cents)::DOUBLE / count(*)::DOUBLE - sum(cents)::DOUBLE / count(*)::DOUBLE * (sum(cents)::DOUBLE / count(*)::DOUBLE)) * (sum(user_id * user_id)::DOUBLE / count(*)::DOUBLE - sum(user_id)::DOUBLE / count(*)::DOUBLE * (sum(user_id)::DOUBLE / count(*)::DOUBLE))), 6) AS x_corr"),
    "bool_and": (lambda: agg.bool_and(F.col("cents") > 100), "bool_and(cents > 100) AS x"),
    "bool_or": (lambda: agg.bool_or(F.col("cents") > 49000), "bool_or(cents > 49000) AS x"),
    "bit_and": (lambda: agg.bit_and(F.col("cents")), "bit_and(cents) AS x"),
    "bit_or": (lambda: agg.bit_or(F.col("cents")), "bit_or(cents) AS x"),
    "bit_xor": (lambda: agg.bit_xor(F.col("cents")), "bit_xor(cents) AS x"),
    "min_by": (lambda: agg.min_by(F.col("user_id"), F.col("cents"), F.col("event_id")), "arg_min(user_id, (cents, event_id)) AS x"),
    "max_by": (lambda: agg.max_by(F.col("user_id"), F.col("cents"), F.col("event_id")), "arg_max(user_id, (cents, event_id)) AS x"),
    "bitmap": (lambda: agg.bitmap(agg.bitmap_place(F.col("user_id"))), "count(DISTINCT user_id) AS x"),
}


def aggregate(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    shape, moves, algebra = RotatingShape(n_buckets=8), [(1, 1), (1, 1)], together(x=AGGREGATES[name][0]())
    if name != "bitmap":
        return run(spark, sf_dir, shape, 8, moves, algebra).results()
    rows = tables.events(spark, sf_dir).withColumn("part", agg.bitmap_part(F.col("user_id")))
    return run(spark, sf_dir, shape, 8, moves, algebra, ["event_type", "part"], rows).results().groupBy("slide_id", "event_type").agg(F.sum("x").alias("x"))


def listed(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Aggregates whose result is a list, as one string."""
    m = {"top_k": agg.top_k(F.struct((-F.col("cents")).alias("m"), "event_id"), 5), "set": agg.distinct_set(F.col("user_id")), "multiset": agg.multiset(F.col("k"))}[name]
    item = (lambda x: x["event_id"].cast("string")) if name == "top_k" else (lambda x: x.cast("string"))
    m = Mergeable(m.lift, m.merge, {"x": F.array_join(F.transform("s", item), ",")})
    rows = tables.events(spark, sf_dir).withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))
    return run(spark, sf_dir, FoldingShape(), 8, [(1, 1), (2, 3)], m, source=rows).results()


def ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event ids in order: a merge that doesn't commute, over a folding tree."""
    m = agg.ordered_concat(F.col("event_id"), F.concat(F.col("event_id").cast("string"), F.lit(",")))
    return run(spark, sf_dir, FoldingShape(), 5, [(2, 3), (1, 1)], Mergeable(m.lift, m.merge, {"digest": F.md5("s")}, False, True, m.fold)).results()


def grouping_sets(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Rows are copied for each grouping at lift; the grouping is part of the key."""
    sets = {"rollup": [(1, 1), (1, 0), (0, 0)], "cube": [(1, 1), (1, 0), (0, 1), (0, 0)]}[kind]
    rows = tables.events(spark, sf_dir).withColumn("residue", F.col("user_id") % 4)
    copies = F.array(*[F.struct(F.lit(3 - 2 * a - b).alias("grouping"), F.when(F.lit(bool(a)), F.col("event_type")).alias("kind"), F.when(F.lit(bool(b)), F.col("residue")).otherwise(F.lit(-1)).alias("rest")) for a, b in sets])
    rows = rows.select("split", "cents", F.inline(copies))
    return run(spark, sf_dir, RotatingShape(n_buckets=8), 8, [(1, 1)], together(total=agg.sum_of(F.col("cents"))), ["grouping", "kind", "rest"], rows).results()


def grouping_sql(kind: str) -> str:
    return f"WITH {values_sql(spans(8, [(1, 1)]))}, {EVENTS} SELECT slide_id, (2 * grouping(event_type) + grouping(user_id % 4))::INT AS grouping, event_type AS kind, coalesce(user_id % 4, -1) AS rest, sum(cents)::BIGINT AS total FROM s JOIN e ON split >= lo AND split < hi GROUP BY GROUPING SETS ({'(slide_id, event_type, user_id % 4), (slide_id, event_type), ' + ('(slide_id, user_id % 4), ' if kind == 'cube' else '') + '(slide_id)'})"


def sketch(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    m = {"hll": lambda: agg.hll(F.col("user_id")), "theta": lambda: agg.theta(F.col("user_id")), "kll": lambda: agg.kll(F.col("cents"))}[name]()
    return run(spark, sf_dir, RotatingShape(n_buckets=8), 8, [(1, 1), (1, 1)], together(estimate=m)).results()


def bounded(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Whether every estimate of a merged sketch lies within its stated error of the exact answer: three standard errors
    of a count of distinct users, 2.5 per cent of the ranks for a median."""
    windows = spans(8, [(1, 1), (1, 1)])
    found = sketch(spark, sf_dir, name)
    rows = tables.events(spark, sf_dir)
    parts = [rows.filter((F.col("split") >= lo) & (F.col("split") < hi)).withColumn("slide_id", F.lit(i)) for i, (lo, hi) in enumerate(windows)]
    live = reduce(DataFrame.unionByName, parts)
    if name == "kll":
        below = live.join(found, ["slide_id", "event_type"]).groupBy("slide_id", "event_type").agg(F.avg((F.col("cents") < F.col("estimate")).cast("int")).alias("under"), F.avg((F.col("cents") <= F.col("estimate")).cast("int")).alias("upto"))
        return below.select("slide_id", "event_type", ((F.col("under") <= 0.525) & (F.col("upto") >= 0.475)).alias("within"))
    exact = live.groupBy("slide_id", "event_type").agg(F.countDistinct("user_id").alias("n"))
    return found.join(exact, ["slide_id", "event_type"]).select("slide_id", "event_type", (F.abs(F.col("estimate") - F.col("n")) <= F.greatest(F.col("n") * 3 * 1.04 / 64, F.lit(1))).alias("within"))


for _name, (_, _sql) in AGGREGATES.items():
    _add(f"agg_{_name}", lambda s, d, n=_name: aggregate(s, d, n), f"WITH {values_sql(spans(8, [(1, 1)] * 2))}, {EVENTS} SELECT slide_id, event_type, {_sql} FROM s JOIN e ON split >= lo AND split < hi GROUP BY slide_id, event_type")
_LISTS = f"WITH {values_sql(spans(8, [(1, 1), (2, 3)]))}, {EVENTS} SELECT slide_id, event_type, %s AS x FROM s JOIN e ON split >= lo AND split < hi GROUP BY slide_id, event_type"
_add("agg_top_k", lambda s, d: listed(s, d, "top_k"), _LISTS % "array_to_string(list(event_id ORDER BY cents DESC, event_id)[1:5], ',')")
_add("agg_set", lambda s, d: listed(s, d, "set"), _LISTS % "array_to_string(list_sort(list(DISTINCT user_id)), ',')")
_add("agg_multiset", lambda s, d: listed(s, d, "multiset"), _LISTS % "array_to_string(list_sort(list(k)), ',')")
_add("agg_ordered_concat", ordered, f"WITH {values_sql(spans(5, [(2, 3), (1, 1)]))}, {EVENTS} SELECT slide_id, event_type, md5(string_agg(event_id || ',', '' ORDER BY event_id)) AS digest FROM s JOIN e ON split >= lo AND split < hi GROUP BY slide_id, event_type")
for _kind in ("rollup", "cube"):
    _add(f"{_kind}_window", lambda s, d, k=_kind: grouping_sets(s, d, k), grouping_sql(_kind))
_add("hll_users", lambda s, d: sketch(s, d, "hll"))
_add("theta_users", lambda s, d: sketch(s, d, "theta"))
_add("kll_value", lambda s, d: sketch(s, d, "kll"))
for _name in ("hll", "theta", "kll"):
    _add(f"{_name}_within_bound", lambda s, d, n=_name: bounded(s, d, n), f"WITH {values_sql(spans(8, [(1, 1)] * 2))}, {EVENTS} SELECT DISTINCT slide_id, event_type, true AS within FROM s JOIN e ON split >= lo AND split < hi")
