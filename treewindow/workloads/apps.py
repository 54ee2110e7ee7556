"""The micro-benchmark applications: clustering, neighbours, histograms, co-occurrence, substrings."""

from __future__ import annotations

import uuid
from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treewindow.functions import agg, grams, pairs
from treewindow.functions.algebra import BlackBox, Mergeable, together
from treewindow.operators.job import WindowJob
from treewindow.operators.memo import BucketedMemo, MemoStore
from treewindow.plans.shapes import CoalescingShape
from treewindow.sources import storage, tables

from .scenario import BASE, band_sql, job_for, shape_for, values_sql, windows

VECTOR = "list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT))"


def _distance(a, b):
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("bigint"), lambda s, x: s + x)


def kmeans_source(spark: SparkSession, sf_dir: str, k: int = 10, centroids: DataFrame | None = None) -> DataFrame:
    """cluster, dim, x of every point: its nearest of k centroids (the first k points, or those given)."""
    points = tables.banded(spark, sf_dir, "embeddings", "vec_id").select("vec_id", "split", tables.fixed_point("embedding").alias("v"))
    if centroids is None:
        centroids = points.filter(F.col("vec_id") < k).select(F.col("vec_id").alias("cluster"), "v")
    # one row of k vectors
    heads = centroids.agg(F.array_sort(F.collect_list(F.struct("cluster", "v"))).alias("heads"))
    near = F.array_min(F.transform("heads", lambda h: F.struct(_distance(h["v"], F.col("v")).alias("d"), h["cluster"].alias("cluster"))))
    return points.crossJoin(F.broadcast(heads)).select("split", near["cluster"].alias("cluster"), F.posexplode("v").alias("dim", "x"))


def kmeans_algebra() -> Mergeable:
    return together(total=agg.sum_of(F.col("x")), n=agg.count())


def kmeans_step(spark: SparkSession, sf_dir: str, k: int = 10, mode: str = "fixed", p: int = 5, shape=None, **options):
    """One step of the clustering: of each cluster, the sum of its points by dimension, and their number."""
    return job_for(kmeans_source(spark, sf_dir, k), ["cluster", "dim"], kmeans_algebra(), mode, p, shape, **options)


def kmeans_steps(spark: SparkSession, sf_dir: str, steps: int = 2, k: int = 10) -> DataFrame:
    """Several steps over the first window. New centroids change every lift, so nothing of a step is reused by the next."""
    centroids = None
    for _ in range(steps):
        job = WindowJob(kmeans_source(spark, sf_dir, k, centroids), ["cluster", "dim"], kmeans_algebra(), CoalescingShape())
        job.initial(BASE)
        middle = F.floor(F.col("total") / F.col("n"))
        rows = job.result().select("cluster", "dim", "total", "n", middle.alias("x"))
        at = F.array_sort(F.collect_list(F.struct("dim", "x")))
        centroids = rows.groupBy("cluster").agg(F.transform(at, lambda p: p["x"]).alias("v"))
    return rows.select("cluster", "dim", "total", "n")


def kmeans_steps_sql(k: int = 10) -> str:
    near = "(SELECT a.vec_id, a.v, c.cluster, list_sum(list_transform(list_zip(a.v, c.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS d FROM v a, %s c QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY d, c.cluster) = 1)"
    sums = "(SELECT cluster, dim, sum(x)::BIGINT AS total, count(*) AS n FROM (SELECT cluster, unnest(range(0, len(v)))::INT AS dim, unnest(v) AS x FROM %s) GROUP BY ALL)"
    return f"""
WITH v AS (SELECT vec_id, {VECTOR} AS v FROM embeddings WHERE {band_sql('vec_id', 'embeddings')} < {BASE}),
c1 AS (SELECT vec_id AS cluster, v FROM v WHERE vec_id < {k}), n1 AS {near % 'c1'}, s1 AS {sums % 'n1'},
c2 AS (SELECT cluster, list(CAST(floor(total / n) AS BIGINT) ORDER BY dim) AS v FROM s1 GROUP BY cluster), n2 AS {near % 'c2'}
SELECT * FROM {sums % 'n2'}"""


def kmeans_sql(mode: str, p: int = 5, k: int = 10) -> str:
    return f"""
WITH {values_sql(windows(mode, p))}, v AS (SELECT vec_id, {band_sql('vec_id', 'embeddings')} AS split, {VECTOR} AS v FROM embeddings),
d AS (SELECT a.vec_id, a.split, a.v, c.vec_id AS cluster, list_sum(list_transform(list_zip(a.v, c.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS d FROM v a, v c WHERE c.vec_id < {k}),
n AS (SELECT vec_id, split, v, cluster FROM d QUALIFY row_number() OVER (PARTITION BY vec_id ORDER BY d, cluster) = 1),
x AS (SELECT split, cluster, unnest(range(0, len(v)))::INT AS dim, unnest(v) AS x FROM n)
SELECT slide_id, cluster, dim, sum(x)::BIGINT AS total, count(*) AS n FROM s JOIN x ON split >= lo AND split < hi GROUP BY ALL"""


def knn_source(spark: SparkSession, sf_dir: str, query_mod: int = 50) -> DataFrame:
    points = tables.banded(spark, sf_dir, "embeddings", "vec_id").select("vec_id", "label", "split", tables.fixed_point("embedding").alias("v"))
    asked = points.filter(F.col("vec_id") % query_mod == 0).select(F.struct(F.col("vec_id").alias("id"), "v").alias("q"))
    # a stated query set, in one row; larger ones go in blocks
    asked = asked.agg(F.collect_list("q").alias("asked"))
    return points.crossJoin(F.broadcast(asked)).select("split", "vec_id", "label", "v", F.explode("asked").alias("q")).select("split", F.col("q.id").alias("query_id"), F.struct(_distance(F.col("v"), F.col("q.v")).alias("d"), "vec_id", "label").alias("item"))


def knn_vote(spark: SparkSession, sf_dir: str, k: int = 5, mode: str = "fixed", p: int = 5, shape=None, **options):
    """Of each query point, its k nearest points of the window and their majority label (of equals the least)."""
    m = agg.top_k(F.col("item"), k)
    labels = F.transform("s", lambda x: x["label"])
    vote = F.array_min(F.transform(F.array_distinct(labels), lambda y: F.struct((-F.size(F.filter(labels, lambda z: z == y))).alias("n"), y.alias("label"))))
    out = {"neighbours": F.array_join(F.transform("s", lambda x: x["vec_id"].cast("string")), ","), "vote": vote["label"].cast("bigint")}
    return job_for(knn_source(spark, sf_dir), ["query_id"], Mergeable(m.lift, m.merge, out), mode, p, shape, **options)


def knn_sql(mode: str, p: int = 5, k: int = 5) -> str:
    return f"""
WITH {values_sql(windows(mode, p))}, v AS (SELECT vec_id, label, {band_sql('vec_id', 'embeddings')} AS split, {VECTOR} AS v FROM embeddings),
d AS (SELECT slide_id, q.vec_id AS query_id, a.vec_id, a.label, list_sum(list_transform(list_zip(a.v, q.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS d FROM s, v a, v q WHERE q.vec_id % 50 = 0 AND a.split >= lo AND a.split < hi),
n AS (SELECT *, row_number() OVER (PARTITION BY slide_id, query_id ORDER BY d, vec_id) AS r FROM d QUALIFY r <= {k}),
w AS (SELECT slide_id, query_id, label, count(*) AS c FROM n GROUP BY ALL),
b AS (SELECT slide_id, query_id, label AS vote FROM w QUALIFY row_number() OVER (PARTITION BY slide_id, query_id ORDER BY c DESC, label) = 1)
SELECT slide_id, query_id, string_agg(vec_id::VARCHAR, ',' ORDER BY r) AS neighbours, any_value(vote)::BIGINT AS vote FROM n JOIN b USING (slide_id, query_id) GROUP BY slide_id, query_id"""


TOKENS = r"split(text, '\\s+')"
HCT = {
    "lengths": ("documents", "doc_id", f"cast(floor(size({TOKENS}) / 50) as bigint)", r"CAST(floor(len(string_split_regex(text, '\s+')) / 50) AS BIGINT)"),
    "prices": ("orders", "o_orderkey", "cast(floor(cast(round(o_totalprice * 100) as bigint) / 2500000) as bigint)", "CAST(floor(CAST(round(o_totalprice * 100) AS BIGINT) / 2500000) AS BIGINT)"),
    "values": ("events", "event_id", "cast(floor(cast(round(value * 100) as bigint) / 1000) as bigint)", "CAST(floor(CAST(round(value * 100) AS BIGINT) / 1000) AS BIGINT)"),
}


def hct(spark: SparkSession, sf_dir: str, source: str, mode: str = "fixed", p: int = 5, shape=None, touched: bool = True, **options):
    """A histogram: of document lengths, order prices, event values, or words."""
    if source == "words":
        rows = tables.banded(spark, sf_dir, "documents", "doc_id").select("split", F.explode(F.expr(TOKENS)).alias("bin")).filter("bin <> ''")
    else:
        name, key, expr, _ = HCT[source]
        rows = tables.banded(spark, sf_dir, name, key).select("split", F.expr(expr).alias("bin"))
    return job_for(rows, ["bin"], together(n=agg.count()), mode, p, shape, touched, **options)


def hct_sql(source: str, mode: str, p: int = 5) -> str:
    if source == "words":
        rows = rf"SELECT * FROM (SELECT {band_sql('doc_id', 'documents')} AS split, unnest(string_split_regex(text, '\s+')) AS bin FROM documents) WHERE bin <> ''"
    else:
        name, key, _, expr = HCT[source]
        rows = f"SELECT {band_sql(key, name)} AS split, {expr} AS bin FROM {name}"
    return f"WITH {values_sql(windows(mode, p))}, x AS ({rows}) SELECT slide_id, bin, count(*) AS n FROM s JOIN x ON split >= lo AND split < hi GROUP BY ALL"


def cooccur_source(spark: SparkSession, sf_dir: str, distance: int = 2) -> DataFrame:
    rows = tables.banded(spark, sf_dir, "documents", "doc_id").select("split", F.expr(f"filter({TOKENS}, x -> x <> '')").alias("t"))
    after = F.expr(f"transform(t, (x, i) -> struct(x AS a, slice(t, i + 2, {distance}) AS bs))")
    return rows.select("split", F.explode(after).alias("p")).select("split", F.col("p.a").alias("a"), F.explode("p.bs").alias("b"))


def cooccur(spark: SparkSession, sf_dir: str, distance: int = 2, mode: str = "fixed", p: int = 5, shape=None, touched: bool = True, **options):
    """How often word b stands up to so many words after word a."""
    return job_for(cooccur_source(spark, sf_dir, distance), ["a", "b"], together(n=agg.count()), mode, p, shape, touched, **options)


def cooccur_matrix(spark: SparkSession, sf_dir: str, distance: int = 2, mode: str = "fixed", p: int = 5, buckets: int | None = None) -> DataFrame:
    """The whole matrix of each window. Keys are hash buckets and a state is a bucket's pairs, packed, so the tree has few
    rows; they become rows of pairs at the end.

    Trees of windows that drop splits hold a pair on each level, so they keep nodes of eight splits and leaves only, in a
    table bucketed by the keys; roots are merged when their rows are made, those of a bucket at once. An append-only
    window's root joins the next one.
    """
    rows = tables.banded(spark, sf_dir, "documents", "doc_id").select("split", "text")
    given = buckets is not None
    if not given:
        buckets = 16 + (rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // pairs.BUCKET_BYTES
    common = spark.sparkContext.broadcast(pairs.common_words(rows))
    if mode == "append":
        algebra = pairs.PairCounts(distance, buckets, common)
        job = job_for(rows, ["bucket"], algebra, mode, p, lowering="apart", memo=MemoStore(spark, digest=algebra.digest(), tidy=True))
    else:
        parts = 12 + buckets // 8
        buckets += 0 if given else -buckets % parts  # as many to each part
        algebra = pairs.PairCounts(distance, buckets, common, parts)
        memo = BucketedMemo(spark, f"pairs_{uuid.uuid4().hex[:12]}", ["bucket"], parts, algebra.digest(), tidy=True)
        job = job_for(rows, ["bucket"], algebra, mode, p, shape_for(mode, levels=3), lowering="apart", memo=memo, keep_roots=False)
        return pairs.as_rows_of_windows(*job.answering(), len(job.log), common)
    return pairs.as_rows(job.results(), common)


def cooccur_sql(mode: str, p: int = 5, distance: int = 2) -> str:
    return rf"""
WITH {values_sql(windows(mode, p))}, t AS (SELECT {band_sql('doc_id', 'documents')} AS split, list_filter(string_split_regex(text, '\s+'), lambda x: x <> '') AS t FROM documents),
i AS (SELECT split, t, unnest(range(1, len(t) + 1)) AS i FROM t), x AS (SELECT split, t[i] AS a, unnest(list_slice(t, i + 1, i + {distance})) AS b FROM i)
SELECT slide_id, a, b, count(*) AS n FROM s JOIN x ON split >= lo AND split < hi GROUP BY ALL"""


def substr_source(spark: SparkSession, sf_dir: str, n: int = 8) -> DataFrame:
    rows = tables.banded(spark, sf_dir, "documents", "doc_id").filter(F.length("text") >= n)
    return rows.select("split", "text", F.explode(F.sequence(F.lit(1), F.length("text") - n + 1)).alias("at")).select("split", F.substring("text", F.col("at"), F.lit(n)).alias("gram"))


def substr_topk(spark: SparkSession, sf_dir: str, n: int = 8, mode: str = "fixed", p: int = 5, shape=None, touched: bool = True, **options):
    """Counts of all strings of n characters."""
    return job_for(substr_source(spark, sf_dir, n), ["gram"], together(n=agg.count()), mode, p, shape, touched, **options)


def most_frequent(rows: DataFrame, key: str, top: int) -> DataFrame:
    """Of each slide, the most frequent keys (of equals the least). Each task keeps its own first ones (the plan's
    WindowGroupLimit), so what meets in a slide's task is a few of each."""
    order = Window.partitionBy("slide_id").orderBy(F.desc("n"), key)
    return rows.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= top).drop("rank")


def substr_sql(mode: str, p: int = 5, n: int = 8, top: int = 50) -> str:
    return f"""
WITH {values_sql(windows(mode, p))}, x AS (SELECT split, text[i:i + {n - 1}] AS gram FROM (SELECT {band_sql('doc_id', 'documents')} AS split, text, unnest(range(1, length(text) - {n} + 2)) AS i FROM documents WHERE length(text) >= {n})),
c AS (SELECT slide_id, gram, count(*) AS n FROM s JOIN x ON split >= lo AND split < hi GROUP BY ALL)
SELECT slide_id, gram, n FROM c QUALIFY row_number() OVER (PARTITION BY slide_id ORDER BY n DESC, gram) <= {top}"""


def frequent_substrings(spark: SparkSession, sf_dir: str, n: int = 8, mode: str = "fixed", p: int = 5, top: int = 50, buckets: int = grams.BUCKETS, tried: int = 2048) -> DataFrame:
    """The most frequent strings of n characters of each window, exactly. A job counts the strings of the largest hash
    buckets; no string of another bucket is as frequent as the last one found, or its bucket is taken too and the job
    runs again. Where few strings repeat, this is the job over all strings."""
    spans, rows = windows(mode, p), grams.with_texts(tables.banded(spark, sf_dir, "documents", "doc_id"), n)
    bound = grams.bucket_counts(rows, spans, n, buckets)
    tried = min(tried, buckets)
    wanted = grams.frequent_buckets(bound, np.sort(bound, axis=1)[:, -tried])
    while True:
        counts = tables.landed(grams.counted(rows, wanted, n), "grams")
        job = job_for(counts, ["gram"], together(n=agg.sum_of(F.col("times"))), mode, p, touched=True)
        found = storage.written(most_frequent(job.results(), "gram", top), "frequent")
        least = {r.slide_id: r.least for r in found.groupBy("slide_id").agg(F.min("n").alias("least"), F.count(F.lit(1)).alias("rows")).filter(F.col("rows") >= top).collect()}
        asked = grams.frequent_buckets(bound, [least.get(i, 1) for i in range(len(spans))])
        if not (asked & ~wanted).any():
            return found
        wanted |= asked


def approximate_topk(spark: SparkSession, sf_dir: str, n: int = 8, top: int = 20, mode: str = "fixed", p: int = 5, counters: int = 10_000):
    """Frequent substrings from mergeable sketches: one state for all keys. A sketch has so many counters; a count is the
    most that a string can have, and the state's "lost" says by how much it may be too high."""
    rows = grams.with_texts(tables.banded(spark, sf_dir, "documents", "doc_id"), n)
    source = tables.landed(grams.summaries(rows, n, counters), "summaries")
    first = F.slice(F.array_sort(F.zip_with("counts", "grams", lambda c, g: F.struct((-c).alias("m"), g.alias("g")))), 1, top)
    items = F.transform(first, lambda x: F.struct(x["g"].alias("item"), (F.col("lost") - x["m"]).alias("count")))
    merge = partial(grams.merged_summary, k=counters)
    m = BlackBox({}, {}, {"items": items}, exact=False, lift_fn=merge, merge_fn=merge, schema="grams array<string>, counts array<long>, lost long")
    return job_for(source, [], m, mode, p, lowering="explode")
