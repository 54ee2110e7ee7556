"""From a plan to one DataFrame of new node states: five ways, with the same result."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treewindow.functions.algebra import ROWS, Mergeable

from .model import TreePlan

#: A plan of more entries than this is a broadcast table instead of a literal; its size is the plan's.
LITERAL = 400


def _quoted(name: str) -> str:
    return "'" + name.replace("'", "''") + "'"


def spread(rows: DataFrame, targets: dict[str, list[str]]) -> DataFrame:
    """Each node's rows once for each target, under "node"; rows of other nodes go."""
    if sum(map(len, targets.values())) <= LITERAL:
        table = ", ".join(f"{_quoted(n)}, array({', '.join(map(_quoted, t))})" for n, t in targets.items())
        found = F.expr(f"try_element_at(map({table}), node)") if targets else F.expr("cast(null AS array<string>)")
        return rows.withColumn("node", F.explode(found))
    values = ", ".join(f"({_quoted(n)}, {_quoted(t)})" for n, ts in targets.items() for t in ts)
    table = rows.sparkSession.sql(f"SELECT * FROM VALUES {values} AS t(node, _target)")
    return rows.join(F.broadcast(table), "node").drop("node").withColumnRenamed("_target", "node")


def first_split() -> Column:
    """Where a contiguous node starts; what ordered merges go by."""
    return F.substring_index("node", "-", 1).cast("long")


def by_explode(rows: DataFrame, plan: TreePlan, keys: Sequence[str], algebra: Mergeable, keep: Sequence[str] = ()) -> DataFrame:
    """Every memoised node or new leaf goes to all new nodes above it; one aggregation makes them all.

    keep: nodes to pass on as they are, the new leaves.
    """
    targets = {n: list(t) for n, t in plan.covers().items()}
    for n in keep:
        targets.setdefault(n, []).append(n)
    if algebra.ordered:
        rows = rows.withColumn("_from", first_split())
    return algebra.merged(spread(rows, targets), ["node", *keys], F.col("_from") if algebra.ordered else None).select("node", *keys, *algebra.states, ROWS)


def by_levels(rows: DataFrame, plan: TreePlan, keys: Sequence[str], algebra: Mergeable, keep: Sequence[str] = ()) -> DataFrame:
    """Level by level: for builds of a whole tree, where a leaf would be sent to every level at once."""
    done, left, out = set(), list(plan.tasks), []
    fresh = {n for n, _ in plan.tasks}
    have = rows
    if keep:
        out.append(rows.filter(F.col("node").isin(list(keep))).select("node", *keys, *algebra.states, ROWS))
    while left:
        ready = [(n, c) for n, c in left if all(x not in fresh or x in done for x in c)]
        part = TreePlan(None, [], ready, [], [])
        level = by_explode(have, part, keys, algebra)
        out.append(level)
        have = have.select("node", *keys, *algebra.states, ROWS).unionByName(level)
        done |= {n for n, _ in ready}
        left = [t for t in left if t[0] not in done]
    whole = out[0] if out else rows.limit(0).select("node", *keys, *algebra.states, ROWS)
    for x in out[1:]:
        whole = whole.unionByName(x)
    return whole


def path_order(plan: TreePlan) -> dict[str, int] | None:
    """If the new nodes are one path, the step at which each memoised node or leaf joins it; else None."""
    place = {n: i for i, (n, _) in enumerate(plan.tasks)}
    out = {}
    for ground, targets in plan.covers().items():
        at = sorted(place[t] for t in targets)
        if at != list(range(at[0], len(plan.tasks))):
            return None
        out[ground] = at[0]
    return out


def by_prefix(rows: DataFrame, plan: TreePlan, keys: Sequence[str], algebra: Mergeable, keep: Sequence[str] = ()) -> DataFrame:
    """One path: node number k merges all that joined up to step k, so one aggregation by key has a filtered merge for
    each step; no row is copied and nothing is sorted. Keys absent below a step have no row there."""
    order = path_order(plan)
    if order is None or not algebra.merge or not plan.tasks:
        return by_explode(rows, plan, keys, algebra, keep)
    at = F.expr(f"try_element_at(map({', '.join(f'{_quoted(n)}, {i}' for n, i in order.items())}), node)")
    rows = rows.withColumn("_at", at)
    aggs = []
    for i in range(len(plan.tasks)):
        upto = F.col("_at") <= i
        aggs += [algebra.merge[c](F.when(upto, F.col(c))).alias(f"{c}_{i}") for c in algebra.states] + [F.sum(F.when(upto, F.col(ROWS))).alias(f"{ROWS}_{i}")]
    path = rows.filter("_at IS NOT NULL").groupBy(*keys).agg(*aggs)
    nodes = F.array(*[F.struct(F.lit(n).alias("node"), *[F.col(f"{c}_{i}").alias(c) for c in [*algebra.states, ROWS]]) for i, (n, _) in enumerate(plan.tasks)])
    out = path.select(*keys, F.inline(nodes)).filter(F.col(ROWS).isNotNull()).select("node", *keys, *algebra.states, ROWS)
    if keep:
        out = out.unionByName(rows.filter(F.col("node").isin(list(keep))).select("node", *keys, *algebra.states, ROWS))
    return out


def by_spine(rows: DataFrame, plan: TreePlan, keys: Sequence[str], algebra: Mergeable, keep: Sequence[str] = ()) -> DataFrame:
    """One path: a running merge of each key's rows in the order of their steps. A key without a row at a step keeps the
    node before it, so each value stands for all steps up to the next one. Sorts, but holds no column for each step."""
    order = path_order(plan)
    if order is None or not algebra.merge or not plan.tasks:
        return by_explode(rows, plan, keys, algebra, keep)
    at = F.expr(f"try_element_at(map({', '.join(f'{_quoted(n)}, {i}' for n, i in order.items())}), node)")
    # several nodes may join at one step
    steps = algebra.merged(rows.withColumn("_at", at).filter("_at IS NOT NULL"), ["_at", *keys])
    along = Window.partitionBy(*keys).orderBy("_at")
    upto = along.rowsBetween(Window.unboundedPreceding, 0)
    run = steps.select("_at", *keys, *[algebra.merge[c](F.col(c)).over(upto).alias(c) for c in algebra.states], F.sum(ROWS).over(upto).alias(ROWS), F.lead("_at", 1, len(plan.tasks)).over(along).alias("_next"))
    names = F.array(*[F.lit(n) for n, _ in plan.tasks])
    out = run.withColumn("node", F.explode(F.slice(names, F.col("_at") + 1, F.col("_next") - F.col("_at")))).select("node", *keys, *algebra.states, ROWS)
    if keep:
        out = out.unionByName(rows.filter(F.col("node").isin(list(keep))).select("node", *keys, *algebra.states, ROWS))
    return out


LOWERINGS = {"spine": by_spine, "explode": by_explode, "levels": by_levels, "prefix": by_prefix}


def lowered(rows: DataFrame, plan: TreePlan, keys: Sequence[str], algebra: Mergeable, keep: Sequence[str] = (), way: str = "auto") -> DataFrame:
    """auto: a single path of few steps by prefix merges, else the explode form."""
    if way == "auto":
        way = "prefix" if algebra.merge and 1 < len(plan.tasks) <= 20 and path_order(plan) is not None else "explode"
    return LOWERINGS[way](rows, plan, keys, algebra, keep)
