"""Prints one JSON line: seconds of the headline queries, and the speed-ups of slides over recomputation.

For each application, of a window of 20 bands: the first run, a slide of 5 and of 25 per cent, and recomputation of the
slid window, as time and as work (active time of all tasks); then the strawman, split processing, the phases, the memory
tier, the query mix and the cases. Sources are landed by split before anything counts; both sides read what was landed.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from treewindow.functions import agg
from treewindow.functions.algebra import together
from treewindow.operators.baselines import recompute
from treewindow.operators.cutoff import TouchedKeysJob
from treewindow.operators.job import WindowJob
from treewindow.operators.memo import MemoStore
from treewindow.operators.metrics import measured
from treewindow.operators.split import SplitProcessor
from treewindow.plans.model import Slide
from treewindow.plans.shapes import SHAPES, FoldingShape, RandomizedShape, RotatingShape, StrawmanShape, TaskMemoShape
from treewindow.sources import storage, tables
from treewindow.workloads import apps, cases, catalogue, query_mix
from treewindow.workloads.scenario import BASE, shape_for

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Seconds after which no further part is begun; what was left out is named in the output.
BUDGET_S = float(os.environ.get("BENCH_BUDGET_S", "420"))
HEADLINE = ["rotating_full", "coalescing_append", "folding_grow_shrink", "pipeline_pq3", "pipeline_pq6", "rtt_median", "propagation_edges_last", "log_audit_100"]


def applications(spark: SparkSession) -> dict:
    """Rows, keys, algebra of each application, and whether its slides go by touched keys (many keys, small states)."""
    words = tables.banded(spark, SF_DIR, "documents", "doc_id").select("split", F.explode(F.expr(apps.TOKENS)).alias("bin")).filter("bin <> ''")
    count = together(n=agg.count())
    return {
        "kmeans": (apps.kmeans_source(spark, SF_DIR), ["cluster", "dim"], apps.kmeans_algebra(), False),
        "knn": (apps.knn_source(spark, SF_DIR), ["query_id"], together(near=agg.top_k(F.col("item"), 5)), False),
        "hct": (words, ["bin"], count, True),
        "matrix": (apps.cooccur_source(spark, SF_DIR), ["a", "b"], count, True),
        "substr": (apps.substr_source(spark, SF_DIR), ["gram"], count, True),
    }


def thrown(rows) -> None:
    rows.write.format("noop").mode("overwrite").save()


class Figures:
    """Seconds, and ratios of time and work: base over own."""

    def __init__(self):
        self.took: dict[str, float] = {}
        self.gains: dict[str, float] = {}
        self.left_out: list[str] = []
        self.failed: dict[str, str] = {}
        self.began = time.perf_counter()

    def tried(self, part: str, run) -> None:
        """Runs a part; a failure is named in the output, and what was measured before it stays."""
        began = time.perf_counter()
        try:
            run()
        except Exception as e:
            self.failed[part] = f"{type(e).__name__}: {str(e)[:200]}"
        print(part, round(time.perf_counter() - began, 1), file=sys.stderr)

    def over(self, part: str) -> bool:
        late = time.perf_counter() - self.began > BUDGET_S
        if late:
            self.left_out.append(part)
        return late

    def ratio(self, tag: str, own, base, against: str = "") -> None:
        self.gains[f"{tag}_time{against}"] = round(base.time_s / max(own.time_s, 1e-3), 2)
        self.gains[f"{tag}_work{against}"] = round(base.work_s / max(own.work_s, 1e-3), 2)


def application(spark: SparkSession, out: Figures, name: str, rows, keys, algebra, touched: bool) -> None:
    """BASELINE rows 1 to 3 (against recomputation), 9 and 10 (against the strawman), 11 to 13 (split processing), 20, 21."""
    make = TouchedKeysJob if touched else WindowJob
    cases = [("append", 5), ("fixed", 5), ("fixed", 25), ("variable", 5)] if name != "substr" else [("append", 5), ("fixed", 5)]
    plain: dict[int, object] = {}
    for mode, p in cases:
        if out.over(f"{name}_{mode}_{p}"):
            continue
        k = p // 5
        job = make(rows, keys, algebra, shape_for(mode))
        if not plain:  # code is compiled, and the source landed, before anything counts
            thrown(recompute(rows, keys, algebra, [(0, BASE)]))
            plain[0] = measured(spark, lambda: thrown(recompute(rows, keys, algebra, [(0, BASE)])))
        first = measured(spark, lambda job=job: job.initial(BASE))
        drop, lo, hi = 0 if mode == "append" else k, 0, BASE
        if p == 5:
            job.slide(drop, k)
            lo, hi = drop, BASE + k
        slid = measured(spark, lambda job=job, drop=drop, k=k: (job.slide(drop, k), thrown(job.result())))
        base = measured(spark, lambda lo=lo + drop, hi=hi + k: thrown(recompute(rows, keys, algebra, [(lo, hi)])))
        tag = f"{name}_{mode}_{p}"
        out.took[f"{tag}_slide"], out.took[f"{tag}_recompute"] = round(slid.time_s, 3), round(base.time_s, 3)
        out.ratio(tag, slid, base)
        if p == 5:
            out.gains[f"{name}_{mode}_first_run_time_overhead"] = round(first.time_s / plain[0].time_s - 1, 2)
            out.gains[f"{name}_{mode}_first_run_work_overhead"] = round(first.work_s / max(plain[0].work_s, 1e-3) - 1, 2)
            out.gains[f"{name}_{mode}_space_over_input"] = round(job.memo.bytes() / input_bytes(spark, rows), 2)
        if mode == "fixed" and p == 5:
            split = SplitProcessor(job)
            back = measured(spark, split.background)
            front = measured(spark, lambda split=split, k=k: thrown(split.foreground(k, k)))
            settle = measured(spark, split.settle)
            out.gains[f"{name}_foreground_over_unsplit"] = round(front.time_s / slid.time_s, 2)
            whole = front.work_s + back.work_s + settle.work_s
            out.gains[f"{name}_background_share"] = round((back.work_s + settle.work_s) / max(whole, 1e-3), 2)
            out.gains[f"{name}_split_extra_work"] = round(whole / max(slid.work_s, 1e-3) - 1, 2)
            if name != "substr":
                straw = WindowJob(rows, keys, algebra, StrawmanShape())
                straw.initial(BASE)
                straw.slide(k, k)
                other = measured(spark, lambda straw=straw, k=k: (straw.slide(k, k), thrown(straw.result())))
                out.ratio(tag, slid, other, "_over_strawman")
                straw.memo.close()
            # phases: lift of the new split against that of the window; the rest against the rest
            lift = measured(spark, lambda job=job, at=hi: thrown(job.lift([at])))
            every = measured(spark, lambda job=job, lo=lo + drop, hi=hi + k: thrown(job.lift(range(lo, hi))))
            out.gains[f"{name}_map_over_baseline_map"] = round(lift.work_s / max(every.work_s, 1e-3), 2)
            out.gains[f"{name}_rest_over_baseline_work"] = round(max(slid.work_s - lift.work_s, 0) / max(base.work_s, 1e-3), 2)
        job.memo.close()


def input_bytes(spark: SparkSession, rows) -> int:
    """Bytes of the files that the window's rows are read from."""
    return max(1, sum(storage.size_of(spark, f) for f in rows.inputFiles()))


def memory_tier(spark: SparkSession, out: Figures) -> None:
    """BASELINE row 16: time of reading a window's memoised leaves with the memory tier, against the durable one alone."""
    for name, (rows, keys, algebra, _) in applications(spark).items():
        if name in ("kmeans", "hct", "matrix"):
            leaves, took = [f"{s}-{s + 1}" for s in range(BASE)], {}
            for memory in (False, True):
                memo = MemoStore(spark, memory=memory)
                job = WindowJob(rows, keys, algebra, TaskMemoShape(), memo=memo)
                job.initial(BASE)
                thrown(memo.read(leaves))
                took[memory] = min(measured(spark, lambda memo=memo: thrown(memo.read(leaves))).time_s for _ in range(3))
                memo.close()
            out.gains[f"{name}_memory_tier_read_cut"] = round(1 - took[True] / took[False], 2)


def mixes(spark: SparkSession, out: Figures) -> None:
    """BASELINE row 17: slides of the query mix against recomputation, of the stage's rows with the whole first stage."""
    for n in (2, 3, 6, 7, 17):
        if out.over(f"pq{n}"):
            continue
        q = query_mix.MIX[n]
        rows, keys, algebra = q.rows(spark, SF_DIR), q.keys, q.algebra()
        for mode in ("append", "fixed", "variable"):
            job = WindowJob(rows, keys, algebra, shape_for(mode))
            job.initial(BASE)
            drop = 0 if mode == "append" else 1
            job.slide(drop, 1)
            slid = measured(spark, lambda job=job, drop=drop: (job.slide(drop, 1), thrown(job.result())))
            base = measured(spark, lambda lo=2 * drop: thrown(recompute(rows, keys, algebra, [(lo, BASE + 2)])))
            out.ratio(f"pq{n}_{mode}", slid, base)
            job.memo.close()


def case_studies(spark: SparkSession, out: Figures) -> None:
    """BASELINE rows 24, 25 (propagation, a weekly append), 30, 31 (round trips), 33, 34 (audit)."""
    job = cases.propagation_firsts(spark, SF_DIR, 2)
    slid = measured(spark, lambda: (job.slide(0, 1), thrown(job.result())))
    out.ratio("case_propagation", slid, measured(spark, lambda: thrown(recompute(job.source, job.keys, job.algebra, [(0, job.shape.hi)]))))
    line = cases.rtt(spark, SF_DIR)
    first = line.first
    slid = measured(spark, lambda: (first.slide(1, 1), thrown(first.result())))
    out.ratio("case_rtt", slid, measured(spark, lambda: thrown(recompute(first.source, first.keys, first.algebra, [(first.shape.lo, first.shape.hi)]))))
    for pct in (100, 75):
        job = cases.audit_job(spark, SF_DIR, pct)
        job.initial(4)
        slid = measured(spark, lambda job=job: (job.slide(1, 1), thrown(job.result())))
        plain = WindowJob(job.source, job.keys, job.algebra, TaskMemoShape())
        out.ratio(f"case_audit_{pct}", slid, measured(spark, lambda plain=plain: (plain.initial(4, 1), thrown(plain.result()))))


def randomized(spark: SparkSession, out: Figures) -> None:
    """BASELINE rows 18, 19: work of a slide that drops a share of the window and adds a split: folding over randomized."""
    rows, keys, algebra, _ = applications(spark)["kmeans"]
    for drop in (5, 10):
        cost = {}
        for name, shape in (("folding", FoldingShape(rebalance_factor=None)), ("randomized", RandomizedShape())):
            job = WindowJob(rows, keys, algebra, shape)
            job.initial(BASE)
            cost[name] = measured(spark, lambda job=job, drop=drop: (job.slide(drop, 1), thrown(job.result())))
            job.memo.close()
        out.gains[f"kmeans_drop_{5 * drop}_folding_over_randomized_work"] = round(cost["folding"].work_s / max(cost["randomized"].work_s, 1e-3), 2)


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    out = Figures()
    for name in HEADLINE:
        if out.over(name):
            continue
        began = time.perf_counter()
        thrown(catalogue.QUERIES[name](spark, SF_DIR))
        out.took[name] = round(time.perf_counter() - began, 3)
        print(name, out.took[name], file=sys.stderr)
    every = applications(spark)
    parts = {name: lambda name=name: application(spark, out, name, *every[name]) for name in ("kmeans", "knn", "hct", "matrix")}
    parts |= {part.__name__: lambda part=part: part(spark, out) for part in (case_studies, randomized, memory_tier, mixes)}
    parts["substr"] = lambda: application(spark, out, "substr", *every["substr"])
    for name, run in parts.items():
        if not out.over(name):
            out.tried(name, run)
    took, gains = out.took, out.gains
    # merges that a slide takes, from the plans alone: exact, and the same at every size
    merges: dict[str, int] = {}
    for kind in SHAPES:
        shape = RotatingShape(n_buckets=100) if kind == "rotating" else SHAPES[kind]()
        shape.plan_initial(100)
        merges[f"{kind}_5_per_cent"] = shape.plan_slide(Slide(0 if kind == "coalescing" else 5, 5)).merges
    for drop in (25, 50):
        for kind, shape in (("folding", FoldingShape(rebalance_factor=None)), ("randomized", RandomizedShape()), ("strawman", StrawmanShape())):
            shape.plan_initial(1000)
            merges[f"{kind}_drop_{drop}_add_1"] = shape.plan_slide(Slide(10 * drop, 10)).merges
    slides = sum(v for n, v in took.items() if not n.endswith("_recompute"))
    print(json.dumps({"metric": "headline queries and slides", "value": round(slides, 3), "unit": "sec", "queries": took, "speedups": gains, "merges": merges, "left_out": out.left_out, "failed": out.failed, "sf": SF_DIR.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
