"""From an ordinary aggregation to a mergeable one: its analysed plan says keys, aggregates, and what stands above and below."""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treewindow.functions import agg
from treewindow.functions.algebra import Mergeable, together


@dataclass
class Parts:
    """before: the rows below the aggregation, with the key columns; keys; algebra; after: what stands above it."""

    before: DataFrame
    keys: list[str]
    algebra: Mergeable
    after: Callable[[DataFrame], DataFrame]


def _name(expression) -> str:
    return expression.name()


def _sql(expression) -> str:
    """SQL of an expression, its columns without the tables they came from."""
    return re.sub(r"\b(?:spark_catalog\.)?(?:[A-Za-z_]\w*|`[^`]+`)\.(?=[A-Za-z_`])", "", expression.sql())


def _seq(items) -> list:
    return [items.apply(i) for i in range(items.size())]


def _builder(function) -> Mergeable:
    kind = function.getClass().getSimpleName()
    children = _seq(function.children())
    if kind == "Count":
        said = [_sql(c) for c in children]
        return agg.count() if said == ["1"] else agg.count(F.expr(said[0]))
    x = F.expr(_sql(children[0]))
    known = {"Sum": agg.sum_of, "Min": agg.min_of, "Max": agg.max_of, "BitAndAgg": agg.bit_and, "BitOrAgg": agg.bit_or, "BitXorAgg": agg.bit_xor, "CountIf": agg.count_if, "BoolAnd": agg.bool_and, "BoolOr": agg.bool_or, "CollectSet": agg.distinct_set}
    if kind in known:
        return known[kind](x)
    if kind in ("MinBy", "MaxBy"):
        # of equal orders, the least or greatest value
        best = F.min if kind == "MinBy" else F.max
        order = F.expr(_sql(children[1]))
        return Mergeable({"s": best(F.when(order.isNotNull(), F.struct(order.alias("o"), x.alias("v"))))}, {"s": best}, {"value": lambda c: F.col(c["s"])["v"]})
    if kind in ("VarianceSamp", "VariancePop", "StddevSamp", "StddevPop"):
        return _spread(x, kind.endswith("Samp"), kind.startswith("Stddev"))
    if kind == "Average":
        return Mergeable({"t": F.sum(x), "n": F.count(x)}, {"t": F.sum, "n": F.sum}, {"value": lambda c: F.col(c["t"]).cast("double") / F.col(c["n"])})
    raise NotImplementedError(f"{kind} has no mergeable form here; give a Mergeable of your own")


def _spread(x: Column, sample: bool, root: bool) -> Mergeable:
    """Variance or standard deviation, from the sums of values and squares."""
    d = x.cast("double")
    lift = {"n": F.count(x), "t": F.sum(d), "q": F.sum(d * d)}

    def value(c):
        n, t, q = (F.col(c[k]) for k in "ntq")
        v = F.greatest(q - t * t / n, F.lit(0.0)) / (n - (1 if sample else 0))
        return F.when(n > (1 if sample else 0), F.sqrt(v) if root else v)

    return Mergeable(lift, dict.fromkeys(lift, F.sum), {"value": value}, exact=False)


def decompose(query: DataFrame) -> Parts:
    """Takes a grouped aggregation apart: filters and joins below go to the lift, HAVING, projection and order above to
    the finish. A count of distinct values, if it stands alone, is cut in two: the job keeps rows of key and value, and a
    second stage counts them; other distinct aggregates are refused."""
    spark = query.sparkSession
    above, node = [], query._jdf.queryExecution().analyzed()
    while node.nodeName() != "Aggregate":
        if node.nodeName() not in ("Project", "Filter", "Sort", "SubqueryAlias", "GlobalLimit", "LocalLimit"):
            raise NotImplementedError(f"{node.nodeName()} above an aggregation")
        above.append(node)
        node = node.children().apply(0)
    rows = DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, node.child()), spark)
    groups = [_sql(g) for g in _seq(node.groupingExpressions())]
    keys, parts, names, distinct = [], {}, {}, []
    for i, e in enumerate(_seq(node.aggregateExpressions())):
        name, inner = _name(e), e.children().apply(0) if e.nodeName() == "Alias" else e
        if inner.nodeName() == "AggregateExpression":
            if inner.isDistinct():
                values = _seq(inner.aggregateFunction().children())
                if inner.aggregateFunction().getClass().getSimpleName() != "Count" or len(values) != 1 or distinct:
                    raise NotImplementedError("of distinct aggregates, only one count of one value")
                distinct.append(f"c{i}")
                rows = rows.withColumn(f"c{i}", F.expr(_sql(values[0])))
            else:
                parts[f"c{i}"] = _builder(inner.aggregateFunction())
            names[f"c{i}"] = name
        else:
            said = _sql(inner)
            if said not in groups:
                raise NotImplementedError(f"{said} is neither a key nor an aggregate")
            rows = rows.withColumn(f"k{i}", F.expr(said))
            keys.append(f"k{i}")
            names[f"k{i}"] = name

    if distinct and parts:
        raise NotImplementedError("a distinct count stands alone")

    def after(result: DataFrame) -> DataFrame:
        if distinct:
            result = result.groupBy(*[c for c in result.columns if c not in (*distinct, "n")]).agg(F.count(distinct[0]).alias(distinct[0]))
        extra = [c for c in result.columns if c not in names]
        out = result.select(*extra, *[F.col(c).alias(n) for c, n in names.items()])
        for top in reversed(above):
            kind = top.nodeName()
            if kind == "Filter":
                out = out.filter(_sql(top.condition()))
            elif kind == "Project":
                out = out.select(*extra, *[F.expr(_sql(e)) if e.nodeName() != "Alias" else F.expr(_sql(e.children().apply(0))).alias(_name(e)) for e in _seq(top.projectList())])
        return out

    return Parts(rows, [*keys, *distinct], together(**(parts or {"n": agg.count()})), after)


def slide_sql(source: DataFrame, sql: str, run: Callable[[DataFrame, Sequence[str], Mergeable], object]) -> DataFrame:
    """Results of a one-shot SQL aggregation over the view src (with its split column), for each slide that run makes."""
    source.createOrReplaceTempView("src")
    parts = decompose(source.sparkSession.sql(sql))
    return parts.after(run(parts.before, parts.keys, parts.algebra).results())
