"""Exact dedup: a tree of multiway merges over sorted runs of text digests, DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import table, written

KEY = ["sha", "n_bytes", "check"]


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: its id and the digest of its text with white space runs made one space.

    The key is SHA-256 with two independent witnesses, the byte length and xxhash64 of the same bytes; texts count as
    equal only if all three agree at every level of the tree. A null text counts as empty.
    """
    plain = docs.select(F.col(id_col).alias("id"), F.regexp_replace(F.coalesce(F.col(text_col), F.lit("")), r"[\x20\x09-\x0D]+", " ").alias("norm"))
    return plain.select("id", F.unhex(F.sha2("norm", 256)).alias("sha"), F.octet_length("norm").alias("n_bytes"), F.xxhash64("norm").alias("check"))


def merged_runs(rows: DataFrame, runs: int = 512, fan_in: int = 8) -> DataFrame:
    """Key, keep and size of each group of equal texts.

    Each scan partition makes a run of its distinct digests with their smallest id (partial aggregation, before any
    shuffle). In every round, fan_in neighbouring runs are exchanged, spread over the cluster by digest; each task merges
    its part of them in digest order, and of equal digests, which then stand side by side by id, the first one stays and
    takes on the others' number. What is left is one sorted run for fan_in. No digest ever has more than fan_in rows in a
    merge, however hot it is.
    """
    level = rows.withColumn("run", F.pmod(F.spark_partition_id(), F.lit(runs))).groupBy(*KEY, "run").agg(F.min("id").alias("keep"), F.count(F.lit(1)).alias("size"))
    while runs > 1:
        runs = -(-runs // fan_in)
        level = level.withColumn("run", F.floor(F.col("run") / fan_in).cast("int"))
        equal = Window.partitionBy("run", *KEY).orderBy(F.asc_nulls_last("keep"))
        whole = equal.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        level = level.withColumns({"place": F.row_number().over(equal), "size": F.sum("size").over(whole)}).filter("place = 1").drop("place")
    return level.drop("run")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Of equal texts, the row with the smallest id stays.

    Returns doc_id, keep_id, group_size, kept, text_sha256, one row per input row. A null id counts as larger than all
    others, and a group of null ids keeps them all; repeated rows of the smallest id are all kept; an empty table gives
    no rows. Only groups of two or more are joined back, on a table of their own, so that Spark can split a hot group.
    """
    rows = digests(docs, id_col, text_col)
    groups = written(merged_runs(rows).filter("size > 1"), "digest-groups", docs.count())
    found = rows.join(groups, KEY, "left")
    size = F.coalesce(F.col("size"), F.lit(1)).cast("long")
    keep = F.when(F.col("size").isNull(), F.col("id")).otherwise(F.col("keep"))
    return found.select(F.col("id").alias("doc_id"), keep.alias("keep_id"), size.alias("group_size"), F.col("id").eqNullSafe(keep).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
), g AS (SELECT text_sha256, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY text_sha256)
SELECT doc_id, keep_id, group_size, doc_id IS NOT DISTINCT FROM keep_id AS kept, text_sha256 FROM d JOIN g USING (text_sha256)
"""
