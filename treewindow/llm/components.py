"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _star(edges: DataFrame, larger: bool) -> DataFrame:
    """larger: every node's larger neighbours are linked to its smallest one; else its smaller neighbours and itself."""
    if larger:
        sides = edges.union(edges.select("b", "a")).toDF("u", "v")
    else:
        sides = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    least = sides.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    moved = sides.join(least, "u")
    if larger:
        out = moved.filter("v > u").select(F.col("m").alias("a"), F.col("v").alias("b"))
    else:
        out = moved.select(F.col("m").alias("a"), F.col("v").alias("b")).union(least.select(F.col("m"), F.col("u")))
    return out.filter("a <> b").distinct()


def components(links: DataFrame) -> DataFrame:
    """id and label (the smallest id reachable) of every node of links a, b. Nodes without a link to another have no row.

    Rounds grow with the logarithm of the longest path; each one ends in a written table. Smallest neighbours are found
    by partial aggregation, so a node with very many links is not gathered anywhere.
    """
    edges, n = links.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), links.count()
    state = None
    while True:
        edges = written(_star(_star(edges, True), False), "edges", 2 * n)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(now) == state:
            break
        state = tuple(now)
    return edges.groupBy(F.col("b").alias("id")).agg(F.min("a").alias("label")).union(edges.select(F.col("a"), F.col("a")).distinct())
