"""Distinct counts by bitmaps, of numbers beyond one bitmap."""

from pyspark.sql import functions as F

from treewindow.functions import agg
from treewindow.functions.algebra import together
from treewindow.operators.job import WindowJob
from treewindow.plans.shapes import FoldingShape
from treewindow.workloads import windows


def test_bitmaps_of_any_whole_number(spark):
    users = [0, 1, -1, 32767, 32768, 32769, 65536, -32768, -32769, 900_000, 2**40, None, 1, 900_000]
    rows = spark.createDataFrame([(i % 4, u) for i, u in enumerate(users)], "split long, user_id long").withColumn("part", agg.bitmap_part(F.col("user_id")))
    job = WindowJob(rows, ["part"], together(x=agg.bitmap(agg.bitmap_place(F.col("user_id")))), FoldingShape())
    job.initial(4)
    job.slide(1, 0)
    got = {r.slide_id: r.x for r in job.results().groupBy("slide_id").agg(F.sum("x").alias("x")).collect()}
    want = lambda lo: len({u for i, u in enumerate(users) if i % 4 >= lo and u is not None})
    assert got == {0: want(0), 1: want(1)}


def test_query_counts_users_beyond_one_bitmap(spark, sf, tmp_path):
    source = spark.read.parquet(f"{sf}/events.parquet")
    source.withColumn("user_id", F.col("user_id") * 7919).write.parquet(str(tmp_path / "events.parquet"))
    got = {(r.slide_id, r.event_type): r.x for r in windows.QUERIES["agg_bitmap"](spark, str(tmp_path)).collect()}
    want = {(r.slide_id, r.event_type): r.x for r in windows.QUERIES["agg_bitmap"](spark, sf).collect()}
    assert got == want and len(want) == 15
