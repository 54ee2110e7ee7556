"""Helpers that the text operators share: reading tables, and cutting lineage in the shared folder."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_written: list[tuple[SparkSession, str]] = []


_resident: dict[str, object] = {}


def resident(name: str = "", make=None):
    """What a Python worker keeps from task to task under a name; all else that it has kept so is let go."""
    if name not in _resident:
        _resident.clear()
        if make is not None:
            _resident[name] = make()
    return _resident.get(name)


def ids_as_text(rows: DataFrame, col: str) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """Rows with their ids as strings, and what turns them back: pandas would make whole numbers with nulls floats."""
    kind = rows.schema[col].dataType
    return rows.withColumn(col, F.col(col).cast("string")), lambda out: out.withColumn(col, F.col(col).cast(kind))


def unused(name: str, columns: list[str]) -> str:
    """The name, with as many underscores before it as no column has."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


#: Rows of an Arrow batch at most: documents are long, and two tasks of an executor hold several batches each.
BATCH_ROWS = 1_000


def small_batches(spark: SparkSession) -> None:
    """Bounds Arrow batches; a setting that a running session takes."""
    rows = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(rows)) <= BATCH_ROWS:
        spark.conf.set(rows, str(BATCH_ROWS))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; where it is unset, one of our own on one machine."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="treewindow-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


#: Rows of a written table that one file holds, about.
FILE_ROWS = 1_000_000


def written(df: DataFrame, tag: str, rows: int | None = None) -> DataFrame:
    """df written as a Parquet table in the shared folder and read again: the lineage ends there, and lost executors cost nothing that came before.

    rows, if given, is about how many there are at most; the table then has a file for each FILE_ROWS of them instead of
    one from each task.
    """
    spark = df.sparkSession
    if rows is not None:
        df = df.repartition(rows // FILE_ROWS + 1)
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if not _written:
        atexit.register(clear)
    _written.append((spark, path))
    return spark.read.parquet(path)


def clear() -> None:
    """Deletes the tables that written() has made; called at exit."""
    while _written:
        spark, path = _written.pop()
        try:
            hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)
        except Exception:  # the session has ended already
            return
