"""Where state lives: the folder that driver and executors share, and small files in it."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_kept: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a temporary folder where it is unset, on one machine. A cluster must name one."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="treewindow-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex[:12]}"


def _fs(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def written(df: DataFrame, tag: str) -> DataFrame:
    """df as a table in the shared folder: the lineage ends there. Deleted at exit."""
    path = fresh_path(df.sparkSession, tag)
    df.write.parquet(path)
    kept_until_exit(df.sparkSession, path)
    return df.sparkSession.read.parquet(path)


def kept_until_exit(spark: SparkSession, path: str) -> None:
    if not _kept:
        atexit.register(clear)
    _kept.append((spark, path))


def clear() -> None:
    while _kept:
        spark, path = _kept.pop()
        try:
            delete(spark, path)
        except Exception:  # the session has ended already
            return


def put_text(spark: SparkSession, path: str, text: str) -> None:
    fs, at = _fs(spark, path)
    out = fs.create(at, True)
    try:
        out.write(bytearray(text.encode()))
    finally:
        out.close()


def get_text(spark: SparkSession, path: str) -> str | None:
    fs, at = _fs(spark, path)
    if not fs.exists(at):
        return None
    stream = fs.open(at)
    try:
        return bytes(stream.readAllBytes()).decode()
    finally:
        stream.close()


def delete(spark: SparkSession, path: str) -> None:
    fs, at = _fs(spark, path)
    fs.delete(at, True)


def size_of(spark: SparkSession, path: str) -> int:
    fs, at = _fs(spark, path)
    return fs.getContentSummary(at).getLength() if fs.exists(at) else 0


def free_shuffles(spark: SparkSession) -> None:
    """Spark deletes a shuffle's files once the driver has collected what refers to it, which it may not do for long."""
    spark.sparkContext._jvm.System.gc()
