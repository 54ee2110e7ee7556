"""Change scenarios: an append, fixed or variable window over bands, of which a share p changes with each slide."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame

from treewindow.functions.algebra import Mergeable
from treewindow.operators.cutoff import TouchedKeysJob
from treewindow.operators.job import WindowJob
from treewindow.plans.model import Shape
from treewindow.plans.shapes import CoalescingShape, FoldingShape, RotatingShape

#: Bands of the first window, and of the table, of which the last one is cut short.
BASE, BANDS = 20, 27


def moves(mode: str, p: int = 5) -> list[tuple[int, int]]:
    """Two slides of p per cent, if the table has bands for them, then one that takes in all bands that are left."""
    k, left, out = p // 5, BANDS - BASE, []
    while left:
        add = k if len(out) < 2 and k <= left else left
        out.append((0 if mode == "append" else add, add))
        left -= add
    return out


def windows(mode: str, p: int = 5) -> list[tuple[int, int]]:
    out = [(0, BASE)]
    for drop, add in moves(mode, p):
        out.append((out[-1][0] + drop, out[-1][1] + add))
    return out


def shape_for(mode: str, levels: int = 1) -> Shape:
    """levels: of a binary tree, only every so many levels are kept."""
    if mode == "append":
        return CoalescingShape()
    return FoldingShape(levels=levels) if mode == "variable" else RotatingShape(n_buckets=BASE, levels=levels)


def job_for(source: DataFrame, keys: Sequence[str], algebra: Mergeable, mode: str, p: int = 5, shape: Shape | None = None, touched: bool = False, **options) -> WindowJob:
    """The job after its first window and all slides. touched: slides merge and write the keys of the change only."""
    job = (TouchedKeysJob if touched else WindowJob)(source, keys, algebra, shape or shape_for(mode), **options)
    job.initial(BASE)
    for drop, add in moves(mode, p):
        job.slide(drop, add)
    return job


def values_sql(spans: Sequence[tuple[int, int]]) -> str:
    """The windows as a table s(slide_id, lo, hi)."""
    return "s(slide_id, lo, hi) AS (VALUES " + ", ".join(f"({i}, {lo}, {hi})" for i, (lo, hi) in enumerate(spans)) + ")"


def band_sql(key: str, name: str) -> str:
    return f"CAST(floor({key} * 80 / (3 * (SELECT count(*) FROM {name}))) AS BIGINT)"
