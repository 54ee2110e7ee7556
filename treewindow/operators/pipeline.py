"""Pipelines: later stages take the changed part of the stage before, wherever in it the changes are."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treewindow.functions.algebra import ROWS, Mergeable
from treewindow.plans.lower import lowered, spread
from treewindow.plans.model import TreePlan

from .job import WindowJob
from .memo import MemoStore


class PartitionTree:
    """A binary tree over fixed partitions, each with a version; a node is named by the versions under it."""

    def __init__(self, partitions: int):
        self.versions = [0] * partitions
        self.known: set[str] = set()

    def leaf(self, p: int) -> str:
        return f"p{p}@{self.versions[p]}"

    def plan(self, changed: Sequence[int], version: int) -> TreePlan:
        for p in changed:
            self.versions[p] = version
        level = [self.leaf(p) for p in range(len(self.versions))]
        inner: dict[str, list[str]] = {}
        leaves, height = set(level), 0
        while len(level) > 1:
            above = []
            for i in range(0, len(level), 2):
                pair = level[i : i + 2]
                if len(pair) == 2:
                    name = "n" + hashlib.md5("|".join(pair).encode()).hexdigest()[:16]
                    inner[name] = pair
                    above.append(name)
                else:
                    above.append(pair[0])
            level, height = above, height + 1
        now = set(inner) | leaves
        tasks = [(n, c) for n, c in inner.items() if n not in self.known]
        asked = {c for _, children in tasks for c in children}
        plan = TreePlan(level[0], list(changed), tasks, sorted(asked & self.known), sorted(self.known - now), height, len(inner))
        self.known = now
        return plan


class LaterStage:
    """Aggregates the result of the stage before (rows keyed by in_keys) with keys and algebra of its own.

    A partition of in_keys is a leaf. After a slide, partitions with a changed, new or gone row are lifted anew, and the
    nodes above them merged; if more than recompute_share of them changed, all are.
    """

    def __init__(self, in_keys: Sequence[str], keys: Sequence[str], algebra: Mergeable, prepare: Callable[[DataFrame], DataFrame] = lambda x: x, partitions: int = 16, recompute_share: float = 0.5, memo: MemoStore | None = None):
        self.in_keys, self.keys, self.algebra, self.prepare = list(in_keys), list(keys), algebra, prepare
        self.partitions, self.recompute_share = partitions, recompute_share
        self.tree, self.memo, self.before = PartitionTree(partitions), memo, None
        self.roots: list[str] = []
        self.changed: list[int] = []

    def part(self):
        return F.pmod(F.xxhash64(*self.in_keys), F.lit(self.partitions)).cast("int")

    def marked(self, rows: DataFrame, side: int) -> DataFrame:
        """Two hashes of what a row says, of different seeds, so that no change hides behind a collision."""
        said = [F.col(c) for c in rows.columns if c not in (*self.in_keys, "_part")]
        return rows.select(*self.in_keys, "_part", F.xxhash64(F.lit(1), *said).alias(f"_fp{side}"), F.xxhash64(F.lit(41), *said).alias(f"_fq{side}"))

    def run(self, result: DataFrame) -> DataFrame:
        """result: the stage before's rows now. Returns this stage's."""
        self.memo = self.memo or MemoStore(result.sparkSession, digest=self.algebra.digest())
        now = result.withColumn("_part", self.part())
        if self.before is None:
            self.changed = list(range(self.partitions))
        else:
            both = self.marked(self.before, 0).join(self.marked(now, 1), [*self.in_keys, "_part"], "full")
            differs = ~(F.col("_fp0").eqNullSafe(F.col("_fp1")) & F.col("_fq0").eqNullSafe(F.col("_fq1")))
            # at most one number for each partition
            self.changed = sorted(r[0] for r in both.filter(differs).select("_part").distinct().collect())
            if len(self.changed) > self.recompute_share * self.partitions:
                self.changed = list(range(self.partitions))
        plan = self.tree.plan(self.changed, len(self.roots) + 1)
        self.plan = plan
        fresh = {n for n, _ in plan.tasks}
        leaves = [self.tree.leaf(p) for p in self.changed]
        if fresh or leaves:
            lifted = self.algebra.lifted(self.prepare(now.filter(F.col("_part").isin(self.changed))), ["_part", *self.keys])
            name = F.concat(F.lit("p"), F.col("_part").cast("string"), F.lit(f"@{len(self.roots) + 1}"))
            rows = lifted.select(name.alias("node"), *self.keys, *self.algebra.states, ROWS)
            old = [n for n in {c for _, cs in plan.tasks for c in cs} if n not in fresh and n not in leaves]
            had = self.memo.read(old) if old else None
            rows = rows if had is None else rows.unionByName(had)
            self.memo.commit(lowered(rows, plan, self.keys, self.algebra, leaves, "explode"), [*fresh, *leaves])
        self.memo.pin(plan.root)
        self.memo.collect_garbage(plan.dropped)
        self.roots.append(plan.root)
        self.before = now
        return self.algebra.finished(self.memo.read([plan.root]), self.keys)

    def results(self) -> DataFrame:
        roots: dict[str, list[str]] = {}
        for i, r in enumerate(self.roots):
            roots.setdefault(r, []).append(str(i))
        rows = spread(self.memo.read(roots), roots).withColumn("slide_id", F.col("node").cast("int"))
        return self.algebra.finished(rows, ["slide_id", *self.keys])


class Pipeline:
    """A window job and later stages, run together for each slide."""

    def __init__(self, first: WindowJob, *later: LaterStage):
        self.first, self.later = first, later

    def _rest(self) -> DataFrame:
        rows = self.first.result()
        for stage in self.later:
            rows = stage.run(rows)
        return rows

    def initial(self, n: int) -> DataFrame:
        self.first.initial(n)
        return self._rest()

    def slide(self, n_drop: int, n_add: int) -> DataFrame:
        self.first.slide(n_drop, n_add)
        return self._rest()

    def results(self) -> DataFrame:
        return self.later[-1].results() if self.later else self.first.results()
