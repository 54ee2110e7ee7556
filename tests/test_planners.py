"""Planners on integers alone: the worked examples, and random histories held against the live range."""

import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from treewindow.plans.model import Slide, TreePlan, WindowSpec, leaf
from treewindow.plans.shapes import CoalescingShape, FoldingShape, RandomizedShape, RotatingShape, StrawmanShape, TaskMemoShape, choose_shape

histories = st.tuples(st.integers(0, 40), st.lists(st.tuples(st.floats(0, 1), st.sampled_from([0, 1, 2, 5, 20])), max_size=15))


def replay(shape, first, moves):
    """Runs the plans over a free monoid: each node's splits in order. Yields plan, live range and the root's splits."""
    store, lo, hi = {}, 0, first
    plans = [(shape.plan_initial(first), lo, hi)]
    store.update({leaf(s): [s] for s in plans[0][0].lift})
    for drop, add in [(None, None), *moves]:
        if drop is not None:
            lo, hi = lo + drop, hi + add
            plan = shape.plan_slide(Slide(drop, add))
            for s in plan.lift:
                store[leaf(s)] = [s]
        else:
            plan = plans[0][0]
        for node, children in plan.tasks:
            store[node] = [x for c in children for x in store[c]]
        root = store[plan.root] if plan.root else []
        for node in plan.dropped:
            store.pop(node, None)
        yield plan, lo, hi, root


@settings(max_examples=150, deadline=None)
@given(histories, st.integers(0, 99))
def test_roots_hold_the_live_splits_in_order(history, seed):
    first, raw = history
    moves, live = [], first
    for share, add in raw:
        drop = int(share * live)
        moves.append((drop, add))
        live += add - drop
    for shape in (FoldingShape(), FoldingShape(rebalance_factor=None), FoldingShape(rebalance_factor=2), RandomizedShape(seed=seed), StrawmanShape(), TaskMemoShape()):
        for plan, lo, hi, root in replay(shape, first, moves):
            assert root == list(range(lo, hi))


@settings(max_examples=80, deadline=None)
@given(st.integers(1, 60), st.lists(st.tuples(st.floats(0, 1), st.integers(0, 12)), max_size=25))
def test_folding_bounds(first, raw):
    shape, live, peak = FoldingShape(rebalance_factor=None), first, first
    shape.plan_initial(first)
    for share, add in raw:
        drop = int(share * live)
        live += add - drop
        peak = max(peak, live)
        plan = shape.plan_slide(Slide(drop, add))
        assert plan.height <= math.ceil(math.log2(max(peak, 1))) + 1
        assert plan.merges <= add + 2 * max(plan.height, 1) + 1


def test_folding_example():
    shape = FoldingShape()
    heights = [shape.plan_initial(3).height, shape.plan_slide(Slide(1, 2)).height, shape.plan_slide(Slide(3, 0)).height]
    assert heights == [2, 3, 2]


def test_folding_rebuild_reads_no_split_again():
    shape = FoldingShape(rebalance_factor=8)
    shape.plan_initial(33)
    plan = shape.plan_slide(Slide(31, 0))
    assert plan.rebuilt or plan.height <= 4
    assert plan.lift == []


def test_randomized_example():
    """Sixteen leaves whose levels have 6, 3, 2 and 1 groups; dropping two leaves dirties one group on each level."""
    heads = {0: [0, 3, 7, 9, 11, 13], 1: [0, 7, 11], 2: [0, 11]}
    coins = {(i, level): True for level, at in heads.items() for i in at}
    shape = RandomizedShape(coins=coins)
    shape.plan_initial(16)
    assert [len(level) for level in shape.levels()] == [16, 6, 3, 2, 1]
    plan = shape.plan_slide(Slide(2, 0))
    assert len(plan.tasks) <= 4
    assert plan.lift == []


def test_rotating_example():
    shape = RotatingShape(n_buckets=4, w=2)
    assert shape.plan_initial(8).merges == 7
    node, parts = shape.prepared()
    assert set(parts) == {"2-4", "ring.2.2.2.3"}
    plan = shape.plan_slide(Slide(2, 2))
    assert set(plan.reused) == {"2-4", "ring.2.2.2.3"}
    assert plan.merges == 3 and plan.lift == [8, 9]


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 12), st.integers(1, 3), st.lists(st.integers(1, 4), max_size=12))
def test_rotating_holds_the_window(n, w, slides):
    shape, store = RotatingShape(n_buckets=n, w=w), {}
    plan, lo, hi = shape.plan_initial(n * w), 0, n * w
    for buckets in [0, *slides]:
        if buckets:
            b = min(buckets, n)
            plan = shape.plan_slide(Slide(b * w, b * w))
            lo, hi = lo + b * w, hi + b * w
        store.update({leaf(s): [s] for s in plan.lift})
        for node, children in plan.tasks:
            store[node] = [x for c in children for x in store[c]]
        assert sorted(store[plan.root]) == list(range(lo, hi))
        for node in plan.dropped:
            del store[node]
    if slides and n > 1:
        one = shape.plan_slide(Slide(w, w))
        assert one.merges <= w - 1 + math.ceil(math.log2(n))


def test_coalescing_example():
    shape = CoalescingShape()
    assert shape.plan_initial(5).merges == 4
    plan = shape.plan_slide(Slide(0, 3))
    assert plan.reused == ["0-5"] and plan.merges == 3
    assert shape.plan_slide(Slide(0, 0)).tasks == []


def test_strawman_counts():
    found = []
    for d in (1, 2, 4, 8, 16):
        shape = StrawmanShape()
        shape.plan_initial(256)
        found.append(shape.plan_slide(Slide(d, d)).merges)
    assert found == [255, 128, 66, 38, 30]


def test_single_step_reduce_is_all_new():
    shape = TaskMemoShape()
    shape.plan_initial(10)
    plan = shape.plan_slide(Slide(1, 2))
    assert plan.merges == 10 and plan.lift == [10, 11]


def test_randomized_takes_more_merges_though_within_twice():
    """Not what is reported elsewhere: nodes are named by their live span, so a half-empty folding tree costs nothing
    extra, and random groups make a taller tree."""

    def merges(shape, drop):
        shape.plan_initial(1000)
        return sum(shape.plan_slide(Slide(drop(shape), 10)).merges for _ in range(3))

    half = lambda s: (s.hi - s.lo) // 2
    quarter = lambda s: (s.hi - s.lo) // 4
    random, fold = merges(RandomizedShape(), half), merges(FoldingShape(rebalance_factor=None), half)
    assert fold < random < 2 * fold
    assert merges(FoldingShape(), quarter) < merges(StrawmanShape(), quarter)


def test_folding_below_strawman_at_small_changes():
    for p in (5, 10, 15, 25):
        fold, straw = FoldingShape(), StrawmanShape()
        fold.plan_initial(100)
        straw.plan_initial(100)
        assert fold.plan_slide(Slide(p, p)).merges < straw.plan_slide(Slide(p, p)).merges


def test_chooser():
    assert isinstance(choose_shape(WindowSpec("append")), CoalescingShape)
    assert isinstance(choose_shape(WindowSpec("fixed", 8, 1)), RotatingShape)
    assert isinstance(choose_shape(WindowSpec("fixed", 8, 1), commutative=False), FoldingShape)
    assert isinstance(choose_shape(WindowSpec("variable"), churn=0.6), RandomizedShape)
    assert isinstance(choose_shape(WindowSpec("variable"), stage=2), StrawmanShape)


def test_covers_expands_new_nodes():
    plan = TreePlan("d", [2], [("c", ["a", "2-3"]), ("d", ["c", "b"])], [], [])
    assert plan.covers() == {"a": ["c", "d"], "2-3": ["c", "d"], "b": ["d"]}


@pytest.mark.parametrize("levels", [2, 3])
@pytest.mark.parametrize("make", [lambda n: FoldingShape(levels=n), lambda n: RotatingShape(n_buckets=20, levels=n)])
def test_levels_left_out_keep_what_nodes_hold(make, levels):
    def leaves(node, inner):
        return [x for c in inner[node] for x in leaves(c, inner)] if node in inner else [node]

    shape, whole = make(levels), make(1)
    for drop, add in [(0, 20), (1, 1), (1, 1), (5, 5), (3, 3)]:
        for s in (shape, whole):
            s.plan_initial(add) if not drop else s.plan_slide(Slide(drop, add))
        (root, inner, height), (same, every, _) = shape.tree(), whole.tree()
        assert root == same and set(inner) <= set(every) and len(inner) < len(every) / 2 and height <= 3
        assert all(leaves(n, inner) == leaves(n, every) for n in inner)
