"""A window job: an aggregation kept up to date while its window slides."""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treewindow.functions.algebra import ROWS, Mergeable
from treewindow.plans.lower import first_split, lowered, spread
from treewindow.plans.model import Shape, Slide, TreePlan, WindowSpec, leaf
from treewindow.plans.shapes import choose_shape

from .memo import MemoStore


@dataclass
class SlideRecord:
    slide_id: int
    lo: int
    hi: int
    root: str | None
    lifts: int
    merges: int
    reused: int
    visited: int
    height: int
    wall_s: float


class WindowJob:
    """source: rows with a whole-number column "split". keys and algebra: the aggregation. shape: the tree, or a
    window specification for which one is chosen.

    Each slide is one Spark job: rows of the new splits are lifted (earlier ones aren't read), join the memoised states
    that the plan names, and make all new nodes in one aggregation, which is committed; a build goes level by level, and
    so do slides where lowering is "apart": no state is copied, and freed levels leave nothing behind. Results of all slides so far come
    from results(); a key without rows in the window has none, and an empty window has no rows.

    keep_roots=False: a root's state is not committed, but merged from its children whenever it is asked for; they stay
    instead, and answer for all windows that share them.
    """

    def __init__(self, source: DataFrame, keys: Sequence[str], algebra: Mergeable, shape: Shape | WindowSpec, memo: MemoStore | None = None, lowering: str = "auto", keep_results: bool = True, keep_roots: bool = True):
        if isinstance(shape, WindowSpec):
            shape = choose_shape(shape, commutative=algebra.commutative)
        if shape.reorders and not algebra.commutative:
            raise ValueError("a ring merges splits out of order; the aggregate doesn't commute")
        if not (keep_roots or keep_results):
            raise ValueError("without its own state a root needs its children, which stay with the results")
        if keep_roots and not algebra.whole_leaves:
            raise ValueError("a root may be a leaf, which has several rows for a key")
        self.spark, self.source, self.keys, self.algebra, self.shape = source.sparkSession, source, list(keys), algebra, shape
        self.memo = memo or MemoStore(self.spark, digest=algebra.digest())
        self.lowering, self.keep_results, self.keep_roots = lowering, keep_results, keep_roots
        #: children of the roots that aren't committed
        self.parts: dict[str, list[str]] = {}
        self.log: list[SlideRecord] = []
        #: whether new leaves are committed before the nodes above them are made
        self.lands = False

    def lift(self, splits: Sequence[int]) -> DataFrame:
        """Leaf states of the splits: a filter on split, which prunes partitions, then partial and final aggregation."""
        runs: list[list[int]] = []
        for s in splits:
            if runs and runs[-1][1] == s:
                runs[-1][1] = s + 1
            else:
                runs.append([s, s + 1])
        wanted = F.lit(False)
        for a, b in runs:
            wanted = wanted | ((F.col("split") >= a) & (F.col("split") < b))
        rows = self.algebra.lifted(self.source.filter(wanted), ["split", *self.keys])
        name = F.concat(F.col("split").cast("string"), F.lit("-"), (F.col("split") + 1).cast("string"))
        return rows.select(name.alias("node"), *self.keys, *self.algebra.states, ROWS)

    def states(self, plan: TreePlan) -> DataFrame:
        """Rows of all new nodes, the new leaves among them (unless those were landed)."""
        fresh = {n for n, _ in plan.tasks}
        if getattr(self.memo, "landing", False):
            return lowered(self.memo.read({c for _, children in plan.tasks for c in children if c not in fresh}), plan, self.keys, self.algebra, (), self.lowering)
        old = [n for n in {c for _, children in plan.tasks for c in children} if n not in fresh and n not in {leaf(s) for s in plan.lift}]
        rows = self.lift(plan.lift)
        had = self.memo.read(old) if old else None
        if had is not None:
            rows = rows.unionByName(had) if plan.lift else had
        return lowered(rows, plan, self.keys, self.algebra, [leaf(s) for s in plan.lift], self.lowering)

    def level_states(self, tasks: list[tuple[str, list[str]]]) -> DataFrame:
        """Nodes whose children are all in the memo."""
        rows = self.memo.read({c for _, children in tasks for c in children})
        return lowered(rows, TreePlan(None, [], tasks, [], []), self.keys, self.algebra, (), "explode")

    def node_rows(self, nodes: list[str]) -> DataFrame | None:
        """All rows of nodes of the memo."""
        return self.memo.read(nodes)

    def before_garbage(self) -> None:
        """What must stay besides the tree and the answers is pinned here."""

    def initial(self, n: int, start: int = 0) -> SlideRecord:
        began = time.perf_counter()
        return self._run(self.shape.plan_initial(n, start), began)

    def slide(self, n_drop: int, n_add: int) -> SlideRecord:
        began = time.perf_counter()
        return self._run(self.shape.plan_slide(Slide(n_drop, n_add)), began)

    def _without_root(self, plan: TreePlan) -> TreePlan:
        """The plan less the merge of its root; an earlier root that is a child now stands for its own children."""
        tasks = [(n, [x for c in children for x in self.parts.get(c, [c])]) for n, children in plan.tasks]
        self.parts |= {n: children for n, children in tasks if n == plan.root}
        return replace(plan, tasks=[t for t in tasks if t[0] != plan.root])

    def _run(self, plan: TreePlan, began: float) -> SlideRecord:
        merges = plan.merges
        if not self.keep_roots:
            plan = self._without_root(plan)
        new = [n for n, _ in plan.tasks] + [leaf(s) for s in plan.lift]
        if self.lands or getattr(self.memo, "landing", False):
            if plan.lift:
                self.memo.commit(self.lift(plan.lift), [leaf(s) for s in plan.lift])
            for level in plan.levels() if self.lowering == "apart" else [plan.tasks] if plan.tasks else []:
                rows = self.level_states(level) if self.lowering == "apart" else self.states(plan)
                self.memo.commit(rows, [n for n, _ in level])
        elif self.lowering == "apart" or self.lowering == "auto" and not plan.reused and len(plan.levels()) > 3:
            # a build: a leaf's rows go up one level at a time, and not to all its ancestors
            if plan.lift:
                self.memo.commit(self.lift(plan.lift), [leaf(s) for s in plan.lift])
            for level in plan.levels():
                self.memo.commit(self.level_states(level), [n for n, _ in level])
        elif new:
            self.memo.commit(self.states(plan), new)
        if plan.root and self.keep_results:
            for n in self.parts.get(plan.root, [plan.root]):
                self.memo.pin(n)
        self.before_garbage()
        if plan.dropped:
            self.memo.collect_garbage(plan.dropped)
        record = SlideRecord(len(self.log), self.shape.lo, self.shape.hi, plan.root, len(plan.lift), merges, len(plan.reused), plan.visited, plan.height, time.perf_counter() - began)
        self.log.append(record)
        return record

    def _roots(self, roots: dict[str, list[str]]) -> DataFrame | None:
        """States of roots, once under each name that is given for one."""
        if self.algebra.whole_leaves and not any(r in self.parts for r in roots):
            rows = self.memo.read(roots) if roots else None
            return None if rows is None else spread(rows, roots)
        targets: dict[str, list[str]] = {}
        for r, names in roots.items():
            for n in self.parts.get(r, [r]):
                targets.setdefault(n, []).extend(names)
        rows = self.memo.read(targets)
        if rows is None:
            return None
        order = None
        if self.algebra.ordered:
            rows, order = rows.withColumn("_from", first_split()), F.col("_from")
        return self.algebra.merged(spread(rows, targets), ["node", *self.keys], order)

    def answering(self) -> tuple[DataFrame | None, dict[str, list[int]]]:
        """Rows of the nodes that the answers of all slides are merged from, each once, and the slides of each node."""
        slides: dict[str, list[int]] = {}
        for r in self.log:
            for n in self.parts.get(r.root, [r.root]) if r.root else []:
                slides.setdefault(n, []).append(r.slide_id)
        return self.memo.read(slides) if slides else None, slides

    def root_states(self, slide_id: int = -1) -> DataFrame:
        root = self.log[slide_id].root
        rows = self._roots({root: [root]}) if root else None
        return rows if rows is not None else self.lift([]).limit(0)

    def result(self, slide_id: int = -1) -> DataFrame:
        """The answer after a slide: keys and finished values."""
        return self.algebra.finished(self.root_states(slide_id), self.keys)

    def results(self) -> DataFrame:
        """slide_id, keys and finished values of every slide, in one scan."""
        roots: dict[str, list[str]] = {}
        for r in self.log:
            if r.root:
                roots.setdefault(r.root, []).append(str(r.slide_id))
        rows = self._roots(roots)
        if rows is None:
            rows = self.lift([]).limit(0)
        rows = rows.withColumn("slide_id", F.col("node").cast("int"))
        return self.algebra.finished(rows, ["slide_id", *self.keys])
