"""Split processing: the foreground answers from what the background has prepared."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treewindow.functions.algebra import ROWS
from treewindow.plans.model import leaf
from treewindow.plans.shapes import CoalescingShape, RotatingShape

from .job import WindowJob
from .settings import in_pool


class SplitProcessor:
    """foreground(): the answer to the next slide; settle(): the tree update behind it; background(): readiness for the
    slide after. What is ready carries the slide it is for; a foreground that finds nothing ready updates the tree
    itself. Answers are the same either way, so the background may be skipped whenever the cluster is busy.

    New splits are lifted once: the foreground commits their leaves, answers from them, and the update finds them in the
    memo. pool: where background jobs run, if the session has a fair scheduler (settings.fair_pools). budget_s: a
    background that took longer is left out the next time."""

    def __init__(self, job: WindowJob, pool: str | None = None, budget_s: float | None = None):
        if not isinstance(job.shape, RotatingShape | CoalescingShape):
            raise TypeError("a ring or an append-only window")
        self.job, self.pool, self.budget_s = job, pool, budget_s
        self.ready: tuple[int, str] | None = None
        self.waiting: tuple[int, int] | None = None
        self.took_s = 0.0

    def background(self) -> bool:
        """Merges what the next slide will keep. Appending needs nothing: the old root is there already."""
        if self.budget_s is not None and self.took_s > self.budget_s:
            self.took_s = 0.0
            return False
        began = time.perf_counter()
        with in_pool(self.job.spark, self.pool):
            done = self._prepare()
        self.took_s = time.perf_counter() - began
        return done

    def _prepare(self) -> bool:
        job = self.job
        if isinstance(job.shape, CoalescingShape):
            self.ready = (len(job.log), job.log[-1].root)
            return True
        node, parts = job.shape.prepared()
        rows = job.node_rows(parts) if parts else None
        if rows is None:
            return False
        merged = job.algebra.merged(rows, job.keys).withColumn("node", F.lit(node)).select("node", *job.keys, *job.algebra.states, ROWS)
        job.memo.commit(merged, [node])
        self.ready = (len(job.log), node)
        return True

    def skip(self) -> None:
        self.ready = None

    def foreground(self, n_drop: int, n_add: int) -> DataFrame:
        """Keys and finished values after the slide, from the prepared node and the new splits alone."""
        job, shape = self.job, self.job.shape
        one_bucket = not isinstance(shape, RotatingShape) or (n_add == shape.w and n_drop == shape.w and not shape.waiting)
        if self.ready is None or self.ready[0] != len(job.log) or not one_bucket or self.ready[1] is None:
            job.slide(n_drop, n_add)
            return job.result()
        self.waiting = (n_drop, n_add)
        new = [leaf(s) for s in range(shape.hi, shape.hi + n_add)]
        job.memo.commit(job.lift(range(shape.hi, shape.hi + n_add)), new)
        shape.known |= set(new)
        rows = job.node_rows([*new, self.ready[1]])
        return job.algebra.finished(job.algebra.merged(rows, job.keys), job.keys)

    def settle(self) -> None:
        """The tree update of the slide that the foreground has answered; then what was ready is freed."""
        if self.waiting is not None:
            drop, add = self.waiting
            node = self.ready[1]
            with in_pool(self.job.spark, self.pool):
                self.job.slide(drop, add)
            if node.startswith("ready."):
                self.job.memo.collect_garbage([node])
        self.waiting = self.ready = None


def late_rows(job: WindowJob, split: int) -> None:
    """Rows have come late for a split in the window: its leaf and the nodes above it are made again."""
    root, inner, _ = job.shape.tree()
    dirty = {leaf(split)}
    for node, children in inner.items():
        if dirty & set(children):
            dirty.add(node)
    job.shape.known -= dirty
    job._run(job.shape.difference(), time.perf_counter())
