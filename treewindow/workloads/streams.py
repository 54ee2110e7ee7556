"""Streams over a replay of the events, and their SQL: the batch answer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treewindow.plans.shapes import FoldingShape, RotatingShape
from treewindow.sources import storage, tables
from treewindow.streaming.driver import StreamJob, replayed, run_stream
from treewindow.streaming import windows
from treewindow.streaming.processor import paned

from .scenario import values_sql
from .windows import EVENTS, summary, summary_sql

#: Days replayed, and the window.
DAYS, LENGTH = 30, 8


def rows(spark: SparkSession, d: str) -> DataFrame:
    return tables.events(spark, d).filter(F.col("split") < DAYS).select("event_id", "event_type", "user_id", "cents", "split")


def foreach_batch(spark: SparkSession, d: str) -> DataFrame:
    """A file a day, in order; a day is closed when the next one has come."""
    source = rows(spark, d)
    job = StreamJob(spark, ["event_type"], summary(), RotatingShape(n_buckets=LENGTH), LENGTH)
    run_stream(job, replayed(source, [[s] for s in range(DAYS)]), source.schema)
    return job.job.results()


def late(spark: SparkSession, d: str) -> DataFrame:
    """Odd events of day 6 arrive after day 9: the leaf in the middle is mended, and answers from then on have them."""
    source = rows(spark, d)
    path = replayed(source.filter("split <> 6 OR event_id % 2 = 0"), [[s] for s in range(10)])
    source.filter("split = 6 AND event_id % 2 = 1").coalesce(1).write.mode("append").parquet(path)
    for s in range(10, DAYS):
        source.filter(F.col("split") == s).coalesce(1).write.mode("append").parquet(path)
    job = StreamJob(spark, ["event_type"], summary(), FoldingShape(), LENGTH)
    run_stream(job, path, source.schema)
    return job.job.result()


def stateful(spark: SparkSession, d: str) -> DataFrame:
    """transformWithState: every key's window after each day."""
    source = rows(spark, d).select("event_type", "cents", "split")
    path, out = replayed(source, [[s] for s in range(DAYS)]), storage.fresh_path(spark, "panes")
    provider = "spark.sql.streaming.stateStore.providerClass"
    had = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        stream = spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 1).parquet(path)
        query = paned(stream, "event_type", LENGTH).writeStream.format("parquet").option("path", out).option("checkpointLocation", out + "-checkpoint").trigger(availableNow=True).start()
        query.awaitTermination()
    finally:
        spark.conf.set(provider, had)
    return spark.read.parquet(out).filter(F.col("split") >= LENGTH - 1).select(F.col("split").cast("int").alias("day"), F.col("key").alias("event_type"), "total", "n")


#: Days of one file of the event-time replays.
FILE_DAYS = 5


def run_to_table(spark: SparkSession, stream: DataFrame) -> DataFrame:
    """What a stream appends until its input ends."""
    out = storage.fresh_path(spark, "appended")
    stream.writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", out + "-checkpoint").trigger(availableNow=True).start().awaitTermination()
    storage.kept_until_exit(spark, out)
    return spark.read.schema(stream.schema).parquet(out)


def event_stream(spark: SparkSession, d: str, copies: int = 1) -> DataFrame:
    source = tables.events(spark, d).select("event_id", "ts", "user_id", "event_type", "cents", "split")
    if copies > 1:
        source = source.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(copies)))).drop("copy")
    path = replayed(source, [range(s, min(s + FILE_DAYS, DAYS)) for s in range(0, DAYS, FILE_DAYS)])
    return spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 1).parquet(path)


def sums() -> dict:
    return {"total": F.sum("cents"), "n": F.count(F.lit(1))}


def ended(rows: DataFrame) -> DataFrame:
    return rows.withColumn("start", F.unix_seconds("start")).drop("end")


def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    """Sums of each type and six hours, as far as the watermark, an hour behind, has closed them."""
    return ended(run_to_table(spark, windows.tumbling(event_stream(spark, d), "ts", ["event_type"], "6 hours", "1 hour", sums())))


def stream_sessions(spark: SparkSession, d: str) -> DataFrame:
    """Sessions of each user, parted by a day without events."""
    return ended(run_to_table(spark, windows.sessions(event_stream(spark, d), "ts", ["user_id"], "24 hours", "1 hour", sums())))


def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Every event comes three times and counts once."""
    rows = run_to_table(spark, windows.deduplicated(event_stream(spark, d, 3), "ts", ["event_id"], "6 days"))
    return rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("total"))


def stream_interval_join(spark: SparkSession, d: str) -> DataFrame:
    """Purchases with the clicks of the same user up to six hours before."""
    rows = event_stream(spark, d)
    bought = rows.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), "ts")
    clicked = rows.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts"))
    return run_to_table(spark, windows.interval_joined(bought, clicked, ["user_id"], "ts", "click_ts", "6 HOURS", "1 hour")).select("user_id", "purchase_id", "click_id")


def stream_restart(spark: SparkSession, d: str) -> DataFrame:
    """The stream stops after half of the days; another job takes its place from what was kept, and goes on."""
    source = rows(spark, d)
    days = [[s] for s in range(16)]
    path = replayed(source, days[:8])
    first = StreamJob(spark, ["event_type"], summary(), RotatingShape(n_buckets=4), 4)
    run_stream(first, path, source.schema)
    for part in days[8:]:
        source.filter(F.col("split").isin(part)).coalesce(1).write.mode("append").parquet(path)
    second = StreamJob.recovered(spark, first.path, ["event_type"], summary(), RotatingShape(n_buckets=4), 4)
    run_stream(second, path, source.schema)
    return second.job.results()


QUERIES = {"stream_foreachbatch": foreach_batch, "stream_late_rows": late, "stream_tws": stateful, "stream_tumbling": stream_tumbling, "stream_sessions": stream_sessions, "stream_dedup": stream_dedup, "stream_interval_join": stream_interval_join, "stream_restart": stream_restart}
_LAST = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
ORACLES = {
    "stream_tumbling": f"WITH {EVENTS}, x AS (SELECT *, time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01') AS start FROM e) SELECT epoch(start)::BIGINT AS start, event_type, sum(cents)::BIGINT AS total, count(*) AS n FROM x WHERE start + INTERVAL 6 HOURS <= {_LAST} GROUP BY ALL",
    "stream_sessions": f"WITH {EVENTS}, a AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 24 HOURS THEN 0 ELSE 1 END AS first FROM e), b AS (SELECT *, sum(first) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM a) SELECT floor(epoch(min(ts)))::BIGINT AS start, user_id, sum(cents)::BIGINT AS total, count(*) AS n FROM b GROUP BY user_id, run HAVING max(ts) + INTERVAL 24 HOURS <= {_LAST}",
    "stream_dedup": f"WITH {EVENTS} SELECT event_type, count(*) AS n, sum(cents)::BIGINT AS total FROM e GROUP BY ALL",
    "stream_interval_join": "SELECT a.user_id, a.event_id AS purchase_id, b.event_id AS click_id FROM events a JOIN events b USING (user_id) WHERE a.event_type = 'purchase' AND b.event_type = 'click' AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 6 HOURS",
    "stream_restart": summary_sql([(i, i + 4) for i in range(12)]),
    "stream_foreachbatch": summary_sql([(i, i + LENGTH) for i in range(DAYS - LENGTH)]),
    "stream_late_rows": summary_sql([(DAYS - 1 - LENGTH, DAYS - 1)]).replace("SELECT slide_id, event_type", "SELECT event_type").replace("GROUP BY ALL", "GROUP BY event_type"),
    "stream_tws": f"WITH {values_sql([(i, i + LENGTH) for i in range(DAYS - LENGTH + 1)])}, {EVENTS} SELECT (hi - 1)::INT AS day, event_type, sum(cents)::BIGINT AS total, count(*) AS n FROM s JOIN e ON split >= lo AND split < hi GROUP BY ALL",
}
