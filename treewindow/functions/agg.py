"""Builders of mergeable aggregates. States are whole numbers, strings or sketches, so results are exact unless marked."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .algebra import Mergeable


def _one(lift: Column, merge, finish=None, **marks) -> Mergeable:
    return Mergeable({"s": lift}, {"s": merge}, {"value": finish or (lambda c: F.col(c["s"]))}, **marks)


def sum_of(x: Column) -> Mergeable:
    return _one(F.sum(x), F.sum)


def count(x: Column | None = None) -> Mergeable:
    return _one(F.count(F.lit(1) if x is None else x), F.sum)


def count_if(x: Column) -> Mergeable:
    return _one(F.count_if(x), F.sum)


def min_of(x: Column) -> Mergeable:
    return _one(F.min(x), F.min)


def max_of(x: Column) -> Mergeable:
    return _one(F.max(x), F.max)


def bool_and(x: Column) -> Mergeable:
    return _one(F.bool_and(x), F.bool_and)


def bool_or(x: Column) -> Mergeable:
    return _one(F.bool_or(x), F.bool_or)


def bit_and(x: Column) -> Mergeable:
    return _one(F.bit_and(x), F.bit_and)


def bit_or(x: Column) -> Mergeable:
    return _one(F.bit_or(x), F.bit_or)


def bit_xor(x: Column) -> Mergeable:
    return _one(F.bit_xor(x), F.bit_xor)


def _moments(**sums: Column) -> tuple[dict, dict]:
    lift = {k: F.sum(v) for k, v in sums.items()}
    return lift, dict.fromkeys(lift, F.sum)


def avg(x: Column) -> Mergeable:
    """Rounded to 6 places, from an exact sum and count; null without values."""
    lift, merge = _moments(t=x.cast("decimal(38,0)"), n=F.when(x.isNotNull(), F.lit(1).cast("long")))
    return Mergeable(lift, merge, {"value": lambda c: F.round(F.col(c["t"]).cast("double") / F.col(c["n"]), 6)})


def variance(x: Column) -> Mergeable:
    """Sample variance of whole numbers, rounded to 4 places; null for fewer than two."""
    d = x.cast("decimal(20,0)")
    lift, merge = _moments(n=F.when(x.isNotNull(), F.lit(1).cast("long")), t=d, q=(d * d).cast("decimal(38,0)"))

    def value(c):
        n, t, q = F.col(c["n"]), F.col(c["t"]).cast("double"), F.col(c["q"]).cast("double")
        return F.when(n > 1, F.round((q - t * t / n) / (n - 1), 4))

    return Mergeable(lift, merge, {"value": value})


def covariance(x: Column, y: Column) -> Mergeable:
    """Population covariance and correlation of whole numbers, rounded to 6 places."""
    a, b = x.cast("decimal(19,0)"), y.cast("decimal(19,0)")
    both = x.isNotNull() & y.isNotNull()
    lift, merge = _moments(n=F.when(both, F.lit(1).cast("long")), x=F.when(both, a).cast("decimal(38,0)"), y=F.when(both, b).cast("decimal(38,0)"), xx=F.when(both, a * a).cast("decimal(38,0)"), yy=F.when(both, b * b).cast("decimal(38,0)"), xy=F.when(both, a * b).cast("decimal(38,0)"))

    def part(c):
        n = F.col(c["n"]).cast("double")
        return [n] + [F.col(c[k]).cast("double") / n for k in ("x", "y", "xx", "yy", "xy")]

    def covar(c):
        _, x, y, _, _, xy = part(c)
        return F.round(xy - x * y, 6)

    def corr(c):
        _, x, y, xx, yy, xy = part(c)
        return F.round((xy - x * y) / F.sqrt((xx - x * x) * (yy - y * y)), 6)

    return Mergeable(lift, merge, {"covar": covar, "corr": corr})


def min_by(value: Column, order: Column, tie: Column) -> Mergeable:
    """The value of the row with the least (order, tie)."""
    return _one(F.min(F.struct(order.alias("o"), tie.alias("t"), value.alias("v"))), F.min, lambda c: F.col(c["s"])["v"])


def max_by(value: Column, order: Column, tie: Column) -> Mergeable:
    return _one(F.max(F.struct(order.alias("o"), tie.alias("t"), value.alias("v"))), F.max, lambda c: F.col(c["s"])["v"])


def top_k(item: Column, k: int) -> Mergeable:
    """The k least items (structs order by their fields), in order; a node keeps k of them."""

    def cut(x):
        return F.slice(F.array_sort(x), 1, k)

    return _one(cut(F.collect_list(item)), lambda c: cut(F.flatten(F.collect_list(c))))


def distinct_set(x: Column) -> Mergeable:
    """All distinct values, in order. States grow with them; for many values use a second stage."""
    return _one(F.array_sort(F.collect_set(x)), lambda c: F.array_sort(F.array_distinct(F.flatten(F.collect_list(c)))))


def multiset(x: Column) -> Mergeable:
    return _one(F.array_sort(F.collect_list(x)), lambda c: F.array_sort(F.flatten(F.collect_list(c))))


def hll(x: Column, lg: int = 12) -> Mergeable:
    """Approximate distinct count, by a HyperLogLog sketch of 2**lg registers."""
    return _one(F.hll_sketch_agg(x, F.lit(lg)), lambda c: F.hll_union_agg(c), lambda c: F.hll_sketch_estimate(c["s"]), exact=False)


def theta(x: Column, lg: int = 12) -> Mergeable:
    return _one(F.theta_sketch_agg(x, F.lit(lg)), lambda c: F.theta_union_agg(c, F.lit(lg)), lambda c: F.theta_sketch_estimate(c["s"]), exact=False)


def kll(x: Column, quantile: float = 0.5) -> Mergeable:
    """An approximate quantile, by a KLL sketch."""
    return _one(F.kll_sketch_agg_double(x.cast("double")), lambda c: F.kll_merge_agg_double(c), lambda c: F.kll_sketch_get_quantile_double(F.col(c["s"]), F.lit(quantile)), exact=False)


#: Bits of one bitmap, as Spark fixes them.
BITMAP_BITS = 1 << 15


def bitmap(x: Column) -> Mergeable:
    """Exact distinct count of whole numbers from 0 to 2**15 - 1, by a bitmap; others raise an error. For any whole
    numbers, bitmap_part(x) is one more key, bitmap(bitmap_place(x)) the aggregate, and the parts' counts add up."""
    return _one(F.bitmap_construct_agg(x), lambda c: F.bitmap_or_agg(c), lambda c: F.bitmap_count(c["s"]))


def bitmap_part(x: Column) -> Column:
    """Which bitmap a whole number is in; null for null."""
    return F.shiftright(x.cast("bigint"), 15)


def bitmap_place(x: Column) -> Column:
    """Its bit there."""
    return x.cast("bigint").bitwiseAND(BITMAP_BITS - 1)


def ordered_concat(order: Column, item: Column) -> Mergeable:
    """Items as one string in the order of splits, then of their own: the free monoid, which shows any loss or swap."""
    lift = {"s": F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(order.alias("o"), item.cast("string").alias("v")))), lambda x: x["v"]), "")}
    return Mergeable(lift, {}, {"value": F.col("s")}, commutative=False, fold=lambda a, b: F.struct(F.concat(a["s"], b["s"]).alias("s")))


def alone(m: Mergeable) -> Mergeable:
    """A builder's aggregate by itself, its results under their own names."""
    own = {c: c for c in m.lift}
    return Mergeable(m.lift, m.merge, {k: v if isinstance(v, Column) else v(own) for k, v in m.finish.items()}, m.commutative, m.exact, m.fold, m.label)
