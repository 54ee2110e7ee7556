"""Slides whose work follows the keys that changed: a node on the path is written as what differs from its predecessor.

A key that is neither in a leaf that leaves nor in one that enters has the same state in a node as in the one it comes
from: the node at its place of a ring, else the one that held the same splits but for those that come and go. So only
touched keys are merged and written; a node names the node that it rests on (its base), and a read takes, of each key,
the newest row along that chain. Keys that vanish leave a row of no rows behind. Chains beyond max_chain are written
whole again, and so are nodes without a predecessor (a rebuild, a shift of ranks, other random groups).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treewindow.functions.algebra import ROWS, BlackBox
from treewindow.plans.lower import lowered, spread
from treewindow.plans.model import TreePlan, leaf, span
from treewindow.plans.shapes import RotatingShape

from .job import WindowJob

#: Stands for the keys of leaves that leave, which may vanish from the nodes above.
VOID = "void"


class TouchedKeysJob(WindowJob):
    """A window job that reads and writes touched keys only. New leaves are landed first, so they are lifted once."""

    def __init__(self, *args, max_chain: int = 8, **kwargs):
        super().__init__(*args, **kwargs)
        if self.algebra.ordered or isinstance(self.algebra, BlackBox):
            raise TypeError("a merge of expressions that commutes")
        self.max_chain = max_chain
        self.base: dict[str, str] = {}
        self.at_place: dict[str, str] = {}
        self.held: set[str] = set()
        self.was = (0, 0)

    def chain(self, node: str) -> list[str]:
        out = [node]
        while out[-1] in self.base:
            out.append(self.base[out[-1]])
        return out

    def whole(self, nodes: list[str], touched: DataFrame | None = None) -> DataFrame | None:
        """Rows of nodes, each key's newest; of touched keys only, if given."""
        deep = {n: self.chain(n) for n in nodes}
        rows = self.memo.read(dict.fromkeys(x for c in deep.values() for x in c)) if nodes else None
        if rows is None:
            return None
        if touched is not None:
            rows = rows.join(touched, self.keys, "left_semi")
        if all(len(c) == 1 for c in deep.values()):
            return rows
        targets: dict[str, list[str]] = {}
        for n, c in deep.items():
            for depth, x in enumerate(c):
                targets.setdefault(x, []).append(f"{depth}|{n}")
        rows = spread(rows, targets).withColumn("_depth", F.substring_index("node", "|", 1).cast("int")).withColumn("node", F.substring_index("node", "|", -1))
        newest = rows.groupBy("node", *self.keys).agg(F.min_by(F.struct(*self.algebra.states, ROWS), "_depth").alias("_x"))
        return newest.select("node", *self.keys, "_x.*").filter(F.col(ROWS) > 0)

    def node_rows(self, nodes: list[str]) -> DataFrame | None:
        return self.whole(nodes)

    def place_of(self, node: str) -> str | None:
        """Where a node of the ring stands, whatever it holds; None for others."""
        return ".".join(node.split(".")[1:3]) if node.startswith("ring.") else None

    def predecessor(self, node: str) -> str | None:
        """A node of the memo that holds the same splits but for those that have come or gone with this slide."""
        if isinstance(self.shape, RotatingShape):
            return self.at_place.get(self.place_of(node) or "")
        a, b = map(int, node.split("-"))
        for lo in dict.fromkeys([self.was[0] if a == self.shape.lo else a, a]):
            for hi in dict.fromkeys([self.was[1] if b == self.shape.hi else b, b]):
                if lo < hi and (lo, hi) != (a, b) and span(lo, hi) in self.memo.index:
                    return span(lo, hi)
        return None

    def slide(self, n_drop: int, n_add: int):
        self.was = (self.shape.lo, self.shape.hi)
        return super().slide(n_drop, n_add)

    def _run(self, plan: TreePlan, began: float):
        fresh = [n for n, _ in plan.tasks]
        left = [leaf(s) for s in range(self.was[0], min(self.shape.lo, self.was[1]))]
        prior = {n: p for n in fresh if (p := self.predecessor(n))}
        entering_only = {n for n in fresh if "-" in n and int(n.split("-")[0]) >= self.was[1]}
        short = all(len(self.chain(b)) < self.max_chain for b in prior.values())
        self.fits = bool(self.keys and prior and short and set(prior) | entering_only == set(fresh) and all(n in self.memo.index for n in left))
        self.prior, self.left = (prior, left) if self.fits else ({}, [])
        self.lands = self.fits
        self.base.update(self.prior)
        record = super()._run(plan, began)
        for node in fresh:
            if place := self.place_of(node):
                self.at_place[place] = node
        return record

    def before_garbage(self) -> None:
        """What a live node or a kept answer rests on stays; what nothing rests on any more may go."""
        live = self.shape.known | ({r.root for r in self.log if r.root} if self.keep_results else set()) | set(self.at_place.values())
        rests = {x for n in live if n in self.base for x in self.chain(n)[1:]}
        for n in rests - self.held:
            self.memo.pin(n)
        roots = {r.root for r in self.log if r.root} if self.keep_results else set()
        for n in self.held - rests - roots:
            self.memo.unpin(n)
        self.held = rests

    def states(self, plan: TreePlan) -> DataFrame:
        fresh = {n for n, _ in plan.tasks}
        new_leaves = [] if self.lands else [leaf(s) for s in plan.lift]
        below = [n for n in {c for _, cs in plan.tasks for c in cs} if n not in fresh and n not in new_leaves]
        if not self.fits:
            rows, had = self.lift(plan.lift), self.whole(below)
            rows = rows if had is None else rows.unionByName(had)
            return lowered(rows, plan, self.keys, self.algebra, new_leaves, self.lowering)
        came = [leaf(s) for s in range(self.was[1], self.shape.hi) if leaf(s) in self.memo.index]
        gone = self.memo.read(self.left) if self.left else None
        parts = [x.select(*self.keys) for x in (self.memo.read(came) if came else None, gone) if x is not None]
        had = self.whole(below, reduce(DataFrame.union, parts).distinct())
        targets = plan.covers()
        if gone is not None:
            kinds = {f.name: f.dataType for f in had.schema}
            void = gone.select(F.lit(VOID).alias("node"), *self.keys, *[F.lit(None).cast(kinds[c]).alias(c) for c in self.algebra.states], F.lit(0).cast("long").alias(ROWS))
            had = had.unionByName(void.dropDuplicates(self.keys))
            targets = targets | {VOID: list(self.prior)}
        return self.algebra.merged(spread(had, targets), ["node", *self.keys]).select("node", *self.keys, *self.algebra.states, ROWS)

    def root_states(self, slide_id: int = -1) -> DataFrame:
        root = self.log[slide_id].root
        rows = self.whole([root]) if root else None
        return rows if rows is not None else self.lift([]).limit(0)

    def results(self) -> DataFrame:
        out = [self.result(r.slide_id).withColumn("slide_id", F.lit(r.slide_id)) for r in self.log]
        return reduce(DataFrame.unionByName, out)
