"""The structure plane: splits, slides and trees of merges, as plain integers and names on the driver.

A node is named by what it holds, so two nodes with one name have one state: "lo-hi" for the splits lo up to hi, and a
name of its own for the ring's nodes. A tree maps each inner node to its children; a shape draws the tree of the window
as it stands, and a plan is the difference between that tree and the nodes that the memo has.
"""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Slide:
    """How a window moves: splits that leave at the old end, then splits that enter at the new end."""

    n_drop: int
    n_add: int


@dataclass(frozen=True)
class WindowSpec:
    """kind: append, fixed or variable; length and slide in splits (None: the slides say)."""

    kind: str
    length: int | None = None
    slide: int | None = None

    def __post_init__(self):
        if self.kind not in ("append", "fixed", "variable"):
            raise ValueError("a window is append, fixed or variable")


@dataclass
class TreePlan:
    """lift: splits to read; tasks: inner nodes to merge, children first; root: node of the answer (None: empty window)."""

    root: str | None
    lift: list[int]
    tasks: list[tuple[str, list[str]]]
    reused: list[str]
    dropped: list[str]
    height: int = 0
    visited: int = 0
    rebuilt: bool = False

    @property
    def merges(self) -> int:
        return sum(len(children) - 1 for _, children in self.tasks)

    def levels(self) -> list[list[tuple[str, list[str]]]]:
        """The tasks by how many new nodes stand below them at most."""
        depth: dict[str, int] = {}
        out: list[list[tuple[str, list[str]]]] = []
        for node, children in self.tasks:
            depth[node] = max((depth[c] + 1 for c in children if c in depth), default=0)
            out += [[] for _ in range(depth[node] + 1 - len(out))]
            out[depth[node]].append((node, children))
        return out

    def covers(self) -> dict[str, list[str]]:
        """Of each memoised node or new leaf that feeds a task: the new nodes that hold it."""
        fresh, out = dict(self.tasks), {}

        def ground(node: str) -> list[str]:
            if node not in fresh:
                return [node]
            if node not in memo:
                memo[node] = [g for c in fresh[node] for g in ground(c)]
            return memo[node]

        memo: dict[str, list[str]] = {}
        for node in fresh:
            for g in ground(node):
                out.setdefault(g, []).append(node)
        return out


def leaf(split: int) -> str:
    return f"{split}-{split + 1}"


def span(lo: int, hi: int) -> str:
    return f"{lo}-{hi}"


def is_leaf(node: str) -> bool:
    lo, _, hi = node.partition("-")
    return lo.isdigit() and hi.isdigit() and int(hi) == int(lo) + 1


@dataclass
class Shape:
    """The window [lo, hi) of split numbers, and the nodes that the memo has."""

    lo: int = 0
    hi: int = 0
    known: set[str] = field(default_factory=set)
    #: whether nodes merge their children in another order than that of the splits
    reorders = False

    def move(self, slide: Slide) -> None:
        """Bounds after the slide; shapes with more structure than bounds change it here."""
        if slide.n_drop < 0 or slide.n_add < 0 or slide.n_drop > self.hi - self.lo:
            raise ValueError(f"the window holds {self.hi - self.lo} splits; the slide drops {slide.n_drop}")
        self.lo += slide.n_drop
        self.hi += slide.n_add

    def tree(self) -> tuple[str | None, dict[str, list[str]], int]:
        """Root, inner nodes with their children (children first), height."""
        raise NotImplementedError

    def live(self) -> set[str]:
        """Nodes that a later slide may reuse, besides the tree's."""
        return set()

    def plan_initial(self, n: int, start: int = 0) -> TreePlan:
        self.lo = self.hi = start
        self.known = set()
        return self.plan_slide(Slide(0, n))

    def plan_slide(self, slide: Slide) -> TreePlan:
        self.move(slide)
        return self.difference()

    def difference(self) -> TreePlan:
        root, inner, height = self.tree()
        leaves = {c for children in inner.values() for c in children if is_leaf(c)}
        if root is not None and is_leaf(root):
            leaves.add(root)
        now = set(inner) | leaves | self.live()
        tasks = [(n, c) for n, c in inner.items() if n not in self.known]
        asked = {c for _, children in tasks for c in children} | ({root} if root else set())
        lift = sorted(int(n.partition("-")[0]) for n in leaves if n not in self.known)
        plan = TreePlan(root, lift, tasks, sorted(asked & self.known), sorted(self.known - now), height, len(inner))
        self.known = now
        return plan


def halves(lo: int, hi: int, start: int, size: int, inner: dict[str, list[str]]) -> str | None:
    """The complete binary tree over [start, start + size), of which only [lo, hi) is live; voids cost nothing."""
    lo, hi = max(lo, start), min(hi, start + size)
    if lo >= hi:
        return None
    if size == 1:
        return leaf(lo)
    half = size // 2
    children = [c for c in (halves(lo, hi, start, half, inner), halves(lo, hi, start + half, size - half, inner)) if c]
    if len(children) == 1:
        return children[0]
    inner[span(lo, hi)] = children
    return span(lo, hi)
