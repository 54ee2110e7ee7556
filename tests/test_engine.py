"""The engine over small tables: every shape and mode against plain recomputation, faults, laws, plans, streams."""

import re

import pytest
from pyspark.sql import functions as F

from treewindow.functions import agg
from treewindow.functions.algebra import check_laws, together
from treewindow.operators.baselines import recompute
from treewindow.operators.job import WindowJob
from treewindow.operators.memo import MemoStore
from treewindow.operators.metrics import measured
from treewindow.operators.pipeline import LaterStage, Pipeline
from treewindow.operators.split import SplitProcessor
from treewindow.plans.shapes import CoalescingShape, FoldingShape, RandomizedShape, RotatingShape, StrawmanShape, TaskMemoShape
from treewindow.sources import storage, tables
from treewindow.workloads.windows import IRREGULAR, spans, summary


def same(a, b):
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


@pytest.fixture(scope="module")
def events(spark, sf):
    return tables.events(spark, sf).cache()


CASES = [
    (lambda: RotatingShape(n_buckets=8), 8, [(1, 1)] * 3),
    (lambda: RotatingShape(n_buckets=7), 7, [(2, 2), (1, 1)]),
    (lambda: RotatingShape(n_buckets=4, w=2), 8, [(2, 2)] * 2),
    (lambda: CoalescingShape(), 4, [(0, 1), (0, 3), (0, 0)]),
    (lambda: FoldingShape(), 3, IRREGULAR),
    (lambda: RandomizedShape(), 3, IRREGULAR),
    (lambda: StrawmanShape(), 8, [(1, 1), (2, 3)]),
    (lambda: TaskMemoShape(), 8, [(1, 1)]),
]


@pytest.mark.parametrize("make, first, moves", CASES)
@pytest.mark.parametrize("lowering", ["explode", "levels", "auto"])
def test_every_shape_equals_recompute(events, make, first, moves, lowering):
    job = WindowJob(events, ["event_type"], summary(), make(), lowering=lowering)
    job.initial(first)
    for drop, add in moves:
        job.slide(drop, add)
    assert same(job.results(), recompute(events, ["event_type"], summary(), spans(first, moves)))


def test_a_slide_reads_new_splits_only(events):
    job = WindowJob(events, ["event_type"], summary(), FoldingShape())
    job.initial(8)
    record = job.slide(1, 1)
    assert record.lifts == 1 and record.merges < 8
    assert job.slide(0, 0).merges == 0


def test_ring_refuses_ordered_merges(events):
    with pytest.raises(ValueError):
        WindowJob(events, [], agg.ordered_concat(F.col("event_id"), F.col("event_id")), RotatingShape())


def test_laws(events):
    some = events.withColumn("_at", F.col("event_id"))
    assert check_laws(summary(), some, ["event_type"]).commutative
    report = check_laws(agg.ordered_concat(F.col("event_id"), F.col("event_id")), some.limit(60))
    assert report.associative and not report.commutative


@pytest.mark.parametrize("shape, moves", [(lambda: RotatingShape(n_buckets=6), [(1, 1)] * 4), (lambda: CoalescingShape(), [(0, 1)] * 3)])
def test_foreground_equals_inline(events, shape, moves):
    job = WindowJob(events, ["event_type"], summary(), shape())
    job.initial(6)
    split, (lo, hi) = SplitProcessor(job), (0, 6)
    for i, (drop, add) in enumerate(moves):
        if i != 1:
            split.background()
        lo, hi = lo + drop, hi + add
        assert same(split.foreground(drop, add), recompute(events, ["event_type"], summary(), [(lo, hi)]).drop("slide_id"))
        split.settle()


def test_lost_memory_and_recovery(spark, events):
    alg = summary()
    job = WindowJob(events, ["event_type"], alg, FoldingShape(), memo=MemoStore(spark, memory=True, digest=alg.digest()))
    job.initial(6)
    before = job.result().collect()
    job.memo.drop_memory()
    assert sorted(job.result().collect()) == sorted(before)
    again = MemoStore.recover(spark, job.memo.path, digest=alg.digest())
    assert again.index == job.memo.index
    assert MemoStore.recover(spark, job.memo.path, digest="another") is None
    # data without an index entry is as good as absent: the commit of that number replaces it
    job.states(job.shape.plan_slide(__import__("treewindow.plans.model", fromlist=["Slide"]).Slide(0, 1))).write.parquet(f"{again.path}/v{again.now + 1}")
    back = WindowJob(events, ["event_type"], alg, FoldingShape(), memo=again)
    back.initial(6)
    back.slide(1, 1)
    assert same(back.result(), recompute(events, ["event_type"], alg, [(1, 7)]).drop("slide_id"))


def test_garbage(spark, events):
    job = WindowJob(events, ["event_type"], summary(), RotatingShape(n_buckets=4), keep_results=False)
    job.initial(4)
    for _ in range(6):
        job.slide(1, 1)
    assert set(job.memo.index) == job.shape.known
    gone = [v for v in range(1, job.memo.now) if storage.size_of(spark, f"{job.memo.path}/v{v}") == 0]
    assert gone
    job.memo.compact()
    assert same(job.result(), recompute(events, ["event_type"], summary(), [(6, 10)]).drop("slide_id"))


def test_later_stage_takes_changed_partitions(events):
    first = WindowJob(events, ["event_type", "user_id"], together(n=agg.count()), RotatingShape(n_buckets=6))
    stage = LaterStage(["event_type", "user_id"], ["event_type"], together(users=agg.count()), partitions=32, recompute_share=1.0)
    line = Pipeline(first, stage)
    line.initial(6)
    line.slide(1, 1)
    want = events.filter("split >= 1 AND split < 7").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))
    assert same(stage.results().filter("slide_id = 1").drop("slide_id"), want)
    stage.run(first.result())
    assert stage.changed == []


def test_new_splits_are_pruned_and_nothing_is_copied_row_by_row(spark, sf):
    job = WindowJob(tables.landed(tables.events(spark, sf), "of-test"), ["event_type"], summary(), RotatingShape(n_buckets=8))
    job.initial(8)
    plan = job.states(job.shape.plan_slide(__import__("treewindow.plans.model", fromlist=["Slide"]).Slide(1, 1)))._jdf.queryExecution().executedPlan().toString()
    assert "Generate explode" not in plan.replace("inline", "")
    assert "BatchEvalPython" not in plan and "MapInPandas" not in plan
    # the scan opens the new split's folder alone
    assert re.search(r"PartitionFilters: \[[^\]]*split[^\]]*>= 8[^\]]*< 9", plan), plan


def test_a_large_split_is_landed_by_several_tasks(spark):
    from treewindow.sources.tables import landed

    spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", "64k")
    try:
        rows = spark.range(200_000).select((F.col("id") % 10 > 8).cast("long").alias("split"), "id", F.md5(F.col("id").cast("string")).alias("text"))
        found = landed(rows, "skewed")
        files = [f for f in found.inputFiles() if "split=0/" in f]
        assert len(files) > 3 and found.count() == 200_000
    finally:
        spark.conf.unset("spark.sql.adaptive.advisoryPartitionSizeInBytes")


def test_split_processing_lifts_once(spark, events):
    job = WindowJob(events, ["event_type"], summary(), RotatingShape(n_buckets=8))
    job.initial(8)
    lifted, own = [], job.lift
    job.lift = lambda splits: (lifted.append(list(splits)), own(splits))[1]
    split = SplitProcessor(job)
    for k in range(3):
        split.background()
        want = recompute(events, ["event_type"], summary(), [(k + 1, k + 9)]).drop("slide_id")
        assert same(split.foreground(1, 1), want)
        split.settle()
        assert same(job.result(), want)
    assert sorted(s for part in lifted for s in part) == [8, 9, 10]


def test_background_keeps_to_its_pool_and_budget(spark, events, tmp_path):
    from treewindow.operators.settings import fair_pools, in_pool

    found = fair_pools(str(tmp_path / "pools.xml"))
    assert "<weight>1</weight>" in open(found["spark.scheduler.allocation.file"]).read()
    with in_pool(spark, "background"):
        assert spark.sparkContext.getLocalProperty("spark.scheduler.pool") == "background"
    assert spark.sparkContext.getLocalProperty("spark.scheduler.pool") is None
    job = WindowJob(events, ["event_type"], summary(), RotatingShape(n_buckets=4))
    job.initial(4)
    split = SplitProcessor(job, budget_s=0.0)
    assert split.background() and not split.background() and split.background()


def test_level_builds_equal_recomputation(events):
    job = WindowJob(events, ["user_id", "event_type"], summary(), FoldingShape())
    job.initial(20)
    assert job.memo.now == 6  # the leaves and five levels
    assert same(job.result(), recompute(events, ["user_id", "event_type"], summary(), [(0, 20)]).drop("slide_id"))


def test_measured(spark, events):
    cost = measured(spark, lambda: events.groupBy("event_type").count().collect())
    assert cost.time_s > 0 and cost.work_s >= 0 and len(cost.result) == 5


@pytest.mark.parametrize("name, exact", [("hll", "user_id"), ("theta", "user_id")])
def test_distinct_sketches_are_near(spark, sf, events, name, exact):
    from treewindow.workloads.windows import sketch

    got = {(r.slide_id, r.event_type): r.estimate for r in sketch(spark, sf, name).collect()}
    for i, (lo, hi) in enumerate(spans(8, [(1, 1), (1, 1)])):
        for r in events.filter((F.col("split") >= lo) & (F.col("split") < hi)).groupBy("event_type").agg(F.countDistinct(exact).alias("n")).collect():
            assert abs(got[i, r.event_type] - r.n) <= max(1, 0.1 * r.n)


def test_empty_table(spark, events):
    job = WindowJob(events.limit(0), ["event_type"], summary(), FoldingShape())
    job.initial(3)
    job.slide(1, 1)
    assert job.results().count() == 0


@pytest.mark.parametrize("make, first, moves", [(lambda: RotatingShape(n_buckets=8), 8, [(1, 1)] * 2), (lambda: FoldingShape(), 5, [(1, 2), (2, 0)])])
def test_spine_lowering(events, make, first, moves):
    job = WindowJob(events, ["user_id", "event_type"], summary(), make(), lowering="spine")
    job.initial(first)
    for drop, add in moves:
        job.slide(drop, add)
    assert same(job.results(), recompute(events, ["user_id", "event_type"], summary(), spans(first, moves)))


def test_bucketed_memo_needs_no_exchange(spark, events):
    from treewindow.operators.memo import BucketedMemo
    from treewindow.plans.model import Slide

    memo = BucketedMemo(spark, "memo_of_test", ["event_type"], 4)
    job = WindowJob(events, ["event_type"], summary(), RotatingShape(n_buckets=8), memo=memo)
    job.initial(8)
    job.slide(1, 1)
    assert same(job.results(), recompute(events, ["event_type"], summary(), spans(8, [(1, 1)])))
    plan = job.shape.plan_slide(Slide(1, 1))
    memo.commit(job.lift(plan.lift), [f"{s}-{s + 1}" for s in plan.lift])
    assert "Exchange" not in job.states(plan)._jdf.queryExecution().executedPlan().toString()
    memo.close()


def test_black_box_aggregate(events):
    from treewindow.functions.algebra import BlackBox

    box = BlackBox(
        {}, {}, {"spread": F.col("hi") - F.col("lo"), "n": F.col("_rows")},
        lift_fn=lambda g: {"lo": int(g["cents"].min()), "hi": int(g["cents"].max())},
        merge_fn=lambda g: {"lo": int(g["lo"].min()), "hi": int(g["hi"].max())},
        schema="lo long, hi long",
    )
    job = WindowJob(events, ["event_type"], box, FoldingShape())
    job.initial(5)
    job.slide(2, 1)
    want = events.filter("split >= 2 AND split < 6").groupBy("event_type").agg((F.max("cents") - F.min("cents")).alias("spread"), F.count(F.lit(1)).alias("n"))
    assert same(job.result(), want)


def test_settings():
    from treewindow.operators.settings import placement

    assert placement(False)["spark.locality.wait"] == "0s" and "spark.speculation" in placement(speculation=True)


@pytest.mark.parametrize("make, first, moves", [(lambda: RotatingShape(n_buckets=8), 8, [(1, 1)] * 4), (lambda: RotatingShape(n_buckets=5), 5, [(1, 1)] * 3), (lambda: CoalescingShape(), 6, [(0, 1)] * 4), (lambda: FoldingShape(), 7, [(1, 1), (2, 1), (0, 3), (3, 2), (1, 0)]), (lambda: RandomizedShape(), 8, [(1, 1), (1, 2)])])
@pytest.mark.parametrize("max_chain", [2, 8])
def test_touched_keys_only(spark, sf, events, make, first, moves, max_chain):
    from treewindow.operators.cutoff import TouchedKeysJob

    job = TouchedKeysJob(events, ["user_id", "event_type"], summary(), make(), max_chain=max_chain)
    job.initial(first)
    for drop, add in moves:
        job.slide(drop, add)
    assert same(job.results(), recompute(events, ["user_id", "event_type"], summary(), spans(first, moves)))
    if max_chain == 8 and not isinstance(job.shape, RandomizedShape) and moves[-1][1]:
        last = spark.read.parquet(f"{job.memo.path}/v{job.memo.now}")
        touched = last.filter(F.col("node") == job.log[-1].root).count()
        assert touched < job.root_states().count()


@pytest.mark.parametrize("mode", ["append", "fixed", "variable"])
def test_roots_merged_when_asked_for_equal_kept_ones(spark, sf, mode):
    from treewindow.workloads.scenario import job_for

    kept, asked = (job_for(tables.banded(spark, sf, "events", "event_id"), ["event_type"], together(n=agg.count()), mode, keep_roots=keep) for keep in (True, False))
    assert [r.merges for r in kept.log] == [r.merges for r in asked.log]
    assert not {r.root for r in asked.log} & set(asked.memo.index)
    for a, b in ((kept.results(), asked.results()), (kept.result(1), asked.result(1))):
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
