"""Mergeable aggregates: how rows become a state, states one state, and a state a result."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: State columns that every node has: how many rows it stands for (0 rows: the key is absent), and its first split.
ROWS = "_rows"


@dataclass
class Mergeable:
    """lift: of each state column, an aggregate over rows; merge: an aggregate over its states; finish: results from states.

    ordered: states must be merged in the order of splits; then fold merges two state structs, earlier one first, and
    merge isn't used. commutative: the order doesn't matter. exact: results equal one pass over all rows to the bit.
    """

    lift: dict[str, Column]
    merge: dict[str, Callable[[Column], Column]]
    finish: dict[str, Column]
    commutative: bool = True
    exact: bool = True
    fold: Callable[[Column, Column], Column] | None = None
    label: str = ""
    #: whether a leaf has one row for a key; else only a merge gives a root
    whole_leaves = True

    @property
    def ordered(self) -> bool:
        return self.fold is not None

    @property
    def states(self) -> list[str]:
        return list(self.lift)

    def digest(self) -> str:
        """Names the algebra: a memo made with another one isn't reused."""
        said = [f"{k}={v._jc.toString() if hasattr(v, '_jc') else v}" for d in (self.lift, self.finish) for k, v in d.items()]
        return hashlib.md5("\n".join([self.label, *said]).encode()).hexdigest()

    def lifted(self, rows: DataFrame, by: Sequence[str]) -> DataFrame:
        return rows.groupBy(*by).agg(*[e.alias(c) for c, e in self.lift.items()], F.count(F.lit(1)).alias(ROWS))

    def merged(self, states: DataFrame, by: Sequence[str], order: Column | None = None) -> DataFrame:
        if not self.ordered:
            return states.groupBy(*by).agg(*[self.merge[c](F.col(c)).alias(c) for c in self.lift], F.sum(ROWS).alias(ROWS))
        part = F.struct(order.alias("at"), F.struct(*self.states).alias("state"))
        parts = states.groupBy(*by).agg(F.array_sort(F.collect_list(part)).alias("_parts"), F.sum(ROWS).alias(ROWS))
        first = F.element_at("_parts", 1)["state"]
        whole = F.aggregate(F.slice("_parts", F.lit(2), F.size("_parts")), first, lambda a, b: self.fold(a, b["state"]))
        return parts.withColumn("_whole", whole).select(*by, *[F.col("_whole")[c].alias(c) for c in self.states], ROWS)

    def finished(self, states: DataFrame, by: Sequence[str]) -> DataFrame:
        return states.filter(F.col(ROWS) > 0).select(*by, *[e.alias(c) for c, e in self.finish.items()])


@dataclass
class BlackBox(Mergeable):
    """An aggregate of Python functions over pandas frames, for what expressions can't say.

    lift_fn: rows of a group to one row of states; merge_fn: states of a group to one; schema: the states' types as DDL.
    Groups go through Arrow. Declare commutative truly; check_laws() tells.
    """

    lift_fn: Callable[[pd.DataFrame], dict] | None = None
    merge_fn: Callable[[pd.DataFrame], dict] | None = None
    schema: str = ""

    @property
    def states(self) -> list[str]:
        return [part.split()[0] for part in self.schema.split(",")]

    def _grouped(self, rows: DataFrame, by: Sequence[str], make: Callable[[pd.DataFrame], dict]) -> DataFrame:
        kinds = "".join(f"`{c}` {rows.schema[c].dataType.simpleString()}, " for c in by)

        def run(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
            return pd.DataFrame([dict(zip(by, key, strict=True)) | make(group)])

        return rows.groupBy(*by).applyInPandas(run, f"{kinds}{self.schema}, {ROWS} long")

    def lifted(self, rows: DataFrame, by: Sequence[str]) -> DataFrame:
        lift = self.lift_fn  # the functions alone travel
        return self._grouped(rows, by, lambda g: lift(g) | {ROWS: len(g)})

    def merged(self, states: DataFrame, by: Sequence[str], order: Column | None = None) -> DataFrame:
        merge = self.merge_fn
        return self._grouped(states, by, lambda g: merge(g) | {ROWS: int(g[ROWS].sum())})


def together(**parts: Mergeable) -> Mergeable:
    """Several aggregates as one; each part's results have its name (with its own names after it, if it has several)."""
    lift, merge, finish = {}, {}, {}
    for name, m in parts.items():
        if m.ordered:
            raise ValueError("an ordered aggregate stands alone")
        own = {c: f"{name}__{c}" for c in m.lift}
        lift |= {own[c]: e for c, e in m.lift.items()}
        merge |= {own[c]: f for c, f in m.merge.items()}
        for out, make in m.finish.items():
            finish[name if len(m.finish) == 1 else f"{name}_{out}"] = make(own) if callable(make) and not isinstance(make, Column) else make
    return Mergeable(lift, merge, finish, all(m.commutative for m in parts.values()), all(m.exact for m in parts.values()))


@dataclass
class LawReport:
    associative: bool
    commutative: bool
    trials: int
    failures: list[str] = field(default_factory=list)


def check_laws(algebra: Mergeable, rows: DataFrame, keys: Sequence[str] = (), trials: int = 3, parts: int = 6) -> LawReport:
    """Brackets the states of a sample in other ways, and in other orders, and compares the results.

    rows: a sample, with columns that order it under "_at" (a number). A result that changes with brackets breaks
    associativity; one that changes with order only, commutativity.
    """
    base = rows.withColumn("_part", F.pmod(F.col("_at"), F.lit(parts)) if not algebra.ordered else F.floor(F.col("_at") / F.lit(4)))
    leaves = algebra.lifted(base, ["_part", *keys])
    whole = algebra.finished(algebra.merged(leaves, list(keys), F.col("_part")), list(keys))
    report = LawReport(True, True, trials)
    for t in range(trials):
        cut = F.floor((F.col("_part") + t) / (t + 2))
        inner = algebra.merged(leaves.withColumn("_group", cut), ["_group", *keys], F.col("_part"))
        other = algebra.finished(algebra.merged(inner, list(keys), F.col("_group")), list(keys))
        if not other.exceptAll(whole).isEmpty() or not whole.exceptAll(other).isEmpty():
            report.associative = False
            report.failures.append(f"brackets {t}")
        turned = F.xxhash64("_part", F.lit(t))
        other = algebra.finished(algebra.merged(leaves, list(keys), turned), list(keys))
        if not other.exceptAll(whole).isEmpty() or not whole.exceptAll(other).isEmpty():
            report.commutative = False
            report.failures.append(f"order {t}")
    return report
