"""The tree shapes: one for each kind of window, the two baselines, and the chooser."""

from __future__ import annotations

from dataclasses import dataclass, field

from .model import Shape, Slide, TreePlan, WindowSpec, halves, leaf, span


def depth_of(n: int) -> int:
    """Levels above n leaves of a complete binary tree."""
    return max(0, (n - 1).bit_length())


@dataclass
class TaskMemoShape(Shape):
    """Only leaves are kept: every slide merges all of them anew."""

    def tree(self):
        n = self.hi - self.lo
        if n <= 1:
            return (leaf(self.lo) if n else None), {}, 0
        return span(self.lo, self.hi), {span(self.lo, self.hi): [leaf(s) for s in range(self.lo, self.hi)]}, 1


@dataclass
class StrawmanShape(Shape):
    """Live splits are paired by rank, level by level; a shift of ranks by an odd number leaves no pair as it was."""

    def tree(self):
        inner: dict[str, list[str]] = {}
        level = [(s, s + 1) for s in range(self.lo, self.hi)]
        height = 0
        while len(level) > 1:
            above = []
            for i in range(0, len(level), 2):
                pair = level[i : i + 2]
                if len(pair) == 2:
                    inner[span(pair[0][0], pair[1][1])] = [span(*pair[0]), span(*pair[1])]
                above.append((pair[0][0], pair[-1][1]))
            level, height = above, height + 1
        return (span(*level[0]) if level else None), inner, height


def widened(root: str | None, inner: dict[str, list[str]], levels: int) -> tuple[dict[str, list[str]], int]:
    """A tree of which every so many levels of inner nodes stay, and the root: a node that goes leaves its children to
    the one above. Inner nodes (children first) and height."""
    height: dict[str, int] = {}
    tops: dict[str, int] = {}
    below: dict[str, list[str]] = {}
    out: dict[str, list[str]] = {}
    for node, children in inner.items():
        height[node] = 1 + max(height.get(c, 0) for c in children)
        below[node] = [x for c in children for x in below.get(c, [c])]
        if node == root or height[node] % levels == 0:
            out[node] = below[node]
            tops[node] = 1 + max(tops.get(c, 0) for c in out[node])
            below[node] = [node]
    return out, tops.get(root, 0)


@dataclass
class FoldingShape(Shape):
    """A complete binary tree that folds when its left half is void and grows when its right end is reached.

    rebalance_factor: if leaves outnumber the window by so much, the tree is built anew from memoised leaves (None: never).
    levels: only every so many levels of inner nodes, and the root, are kept.
    """

    rebalance_factor: int | None = 8
    levels: int = 1
    base: int = 0
    height: int = 0
    rebuilt: bool = False

    def plan_initial(self, n: int, start: int = 0) -> TreePlan:
        self.base, self.height = start, depth_of(n)
        return super().plan_initial(n, start)

    def fold(self) -> None:
        while self.height and self.lo >= self.base + (1 << (self.height - 1)):
            self.base += 1 << (self.height - 1)
            self.height -= 1

    def move(self, slide: Slide) -> None:
        super().move(Slide(slide.n_drop, 0))
        if self.lo == self.hi:  # nothing is left: the next split starts a tree
            self.base, self.height = self.lo, 0
        self.fold()
        self.hi += slide.n_add
        while self.hi > self.base + (1 << self.height):
            self.height += 1
        self.fold()
        n = self.hi - self.lo
        self.rebuilt = bool(self.rebalance_factor and n and (1 << self.height) > self.rebalance_factor * n)
        if self.rebuilt:
            self.base, self.height = self.lo, depth_of(n)

    def tree(self):
        inner: dict[str, list[str]] = {}
        root = halves(self.lo, self.hi, self.base, 1 << self.height, inner)
        return (root, inner, self.height) if self.levels == 1 else (root, *widened(root, inner, self.levels))

    def live(self):
        # leaves outlive their merges: a rebuild starts from them
        return {leaf(s) for s in range(self.lo, self.hi)}

    def difference(self) -> TreePlan:
        plan = super().difference()
        plan.rebuilt = self.rebuilt
        return plan


def coin(leaf_id: int, level: int, seed: int) -> float:
    """A number in [0, 1) that follows from leaf, level and seed alone."""
    x = (leaf_id * 0x9E3779B97F4A7C15 + level * 0xD1B54A32D192ED03 + seed * 0x8CB92BA72F3D8DD7 + 0x2545F4914F6CDD1D) & (2**64 - 1)
    for shift, mul in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = ((x ^ x >> shift) * mul) & (2**64 - 1)
    return (x ^ x >> 31) / 2**64


@dataclass
class RandomizedShape(Shape):
    """Groups of random length on each level: a node heads a group with probability p, else it joins the one on its left.

    Coins follow from leaf and level, so groups don't depend on when splits came. coins replaces them in tests.
    """

    p: float = 0.5
    seed: int = 42
    coins: dict[tuple[int, int], bool] | None = None

    def heads(self, first: int, level: int) -> bool:
        if self.coins is not None:
            return self.coins.get((first, level), False)
        return coin(first, level, self.seed) < self.p

    def levels(self) -> list[list[tuple[int, int]]]:
        """Of each level, the groups as ranges of splits."""
        level = [(s, s + 1) for s in range(self.lo, self.hi)]
        out, depth = [level], 0
        while len(level) > 1:
            groups: list[tuple[int, int]] = []
            for a, b in level:
                if not groups or self.heads(a, depth):
                    groups.append((a, b))
                else:
                    groups[-1] = (groups[-1][0], b)
            level, depth = groups, depth + 1
            out.append(level)
        return out

    def tree(self):
        levels = self.levels()
        inner: dict[str, list[str]] = {}
        for below, level in zip(levels, levels[1:]):
            i = 0
            for a, b in level:
                children = []
                while i < len(below) and below[i][1] <= b:
                    children.append(span(*below[i]))
                    i += 1
                if len(children) > 1:
                    inner[span(a, b)] = children
        return (span(*levels[-1][0]) if levels[-1] else None), inner, len(levels) - 1


@dataclass
class RotatingShape(Shape):
    """A ring of buckets of w splits under a fixed binary tree: the newest bucket takes the oldest one's slot.

    The order of splits is lost, so the merge must commute. Splits of a bucket that is not full yet wait outside.
    levels: only every so many levels of inner nodes, and the root, are kept.
    """

    n_buckets: int = 8
    w: int = 1
    levels: int = 1
    newest: int = -1
    waiting: int = 0
    reorders = True

    def plan_initial(self, n: int, start: int = 0) -> TreePlan:
        if start:
            raise ValueError("the ring counts buckets from split 0")
        self.newest, self.waiting = -1, 0
        return super().plan_initial(n)

    def move(self, slide: Slide) -> None:
        full, self.waiting = divmod(self.waiting + slide.n_add, self.w)
        if slide.n_drop % self.w or slide.n_drop > self.hi - self.lo:
            raise ValueError("a ring drops whole buckets")
        self.newest += full
        self.hi = (self.newest + 1) * self.w
        oldest = max(0, self.newest + 1 - self.n_buckets)
        if self.lo + slide.n_drop < oldest * self.w:
            raise ValueError(f"the ring has {self.n_buckets} buckets")
        self.lo += slide.n_drop

    def bucket_in(self, slot: int) -> int | None:
        b = self.newest - (self.newest - slot) % self.n_buckets
        return b if b >= 0 and b * self.w >= self.lo else None

    def bucket(self, b: int, inner: dict[str, list[str]]) -> str:
        if self.w == 1:
            return leaf(b)
        inner[span(b * self.w, (b + 1) * self.w)] = [leaf(s) for s in range(b * self.w, (b + 1) * self.w)]
        return span(b * self.w, (b + 1) * self.w)

    def under(self, start: int, size: int, inner: dict[str, list[str]]) -> tuple[str | None, list[int]]:
        """Node and buckets of the slots from start on."""
        if start >= self.n_buckets:
            return None, []
        if size == 1:
            b = self.bucket_in(start)
            return (None, []) if b is None else (self.bucket(b, inner), [b])
        left, a = self.under(start, size // 2, inner)
        right, b = self.under(start + size // 2, size // 2, inner)
        if left is None or right is None:
            return left or right, a or b
        both = a + b
        name = f"ring.{start}.{size}.{min(both)}.{max(both)}"
        inner[name] = [left, right]
        return name, both

    def tree(self):
        inner: dict[str, list[str]] = {}
        height = depth_of(self.n_buckets)
        root, _ = self.under(0, 1 << height, inner)
        return (root, inner, height) if self.levels == 1 else (root, *widened(root, inner, self.levels))

    def prepared(self, victim: int | None = None) -> tuple[str, list[str]]:
        """Background: the node that holds all but the next victim's slot, and what it merges: the nodes off that slot's path."""
        victim = (self.newest + 1) % self.n_buckets if victim is None else victim
        inner: dict[str, list[str]] = {}
        start, size, off = 0, 1 << depth_of(self.n_buckets), []
        while size > 1:
            half = size // 2
            other = start + half if victim < start + half else start
            node, _ = self.under(other, half, inner)
            if node:
                off.append(node)
            start, size = (start if victim < start + half else start + half), half
        return f"ready.{victim}.{self.newest}", off[::-1]


@dataclass
class CoalescingShape(Shape):
    """An append-only window: what is new is merged, and joins what there was."""

    roots: list[int] = field(default_factory=list)

    def plan_initial(self, n: int, start: int = 0) -> TreePlan:
        self.roots = []
        return super().plan_initial(n, start)

    def move(self, slide: Slide) -> None:
        if slide.n_drop:
            raise ValueError("an append-only window drops nothing")
        if slide.n_add:
            self.roots = [*self.roots[-1:], self.hi + slide.n_add]
        super().move(slide)

    def tree(self):
        if self.hi == self.lo:
            return None, {}, 0
        inner: dict[str, list[str]] = {}
        old = self.roots[0] if len(self.roots) > 1 else self.lo
        fresh = span(old, self.hi)
        if self.hi - old > 1:
            inner[fresh] = [leaf(s) for s in range(old, self.hi)]
        if old > self.lo:
            inner[span(self.lo, self.hi)] = [span(self.lo, old), fresh]
        return span(self.lo, self.hi), inner, 1 + (old > self.lo)

    def live(self):
        return {span(self.lo, self.roots[0])} if len(self.roots) > 1 and self.roots[0] > self.lo else set()


def choose_shape(spec: WindowSpec, stage: int = 1, commutative: bool = True, churn: float = 0.0) -> Shape:
    """The shape for a window: churn is the share of the window that a slide drops with little added."""
    if stage > 1:
        return StrawmanShape()
    if spec.kind == "append":
        return CoalescingShape()
    if spec.kind == "fixed" and commutative and spec.length and spec.slide and spec.length % spec.slide == 0:
        return RotatingShape(n_buckets=spec.length // spec.slide, w=spec.slide)
    return RandomizedShape() if churn >= 0.5 else FoldingShape()


SHAPES = {"taskmemo": TaskMemoShape, "strawman": StrawmanShape, "folding": FoldingShape, "randomized": RandomizedShape, "rotating": RotatingShape, "coalescing": CoalescingShape}
