"""Structured Streaming: micro-batches of new splits slide a window job; late rows mend a leaf or go to a side table."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treewindow.functions.algebra import Mergeable
from treewindow.operators.job import SlideRecord, WindowJob
from treewindow.operators.memo import MemoStore
from treewindow.operators.split import late_rows
from treewindow.plans.model import Shape
from treewindow.sources import storage


class StreamJob:
    """foreachBatch target. Rows have a split column. A split is closed when one beyond it by more than the allowed
    lateness has come; the window then slides. Rows of a split in the window that is closed already are late: its leaf is
    made again. Rows before the window are too late: they are counted and written aside.

    Rows are kept in a table of the stream's, by batch, so a batch that runs again replaces its own; batches whose splits
    have all left the window are deleted. After each batch the tree, the log and the places reached are saved beside the
    memo; recovered() goes on from there, and a batch that had been taken in already changes nothing.
    """

    def __init__(self, spark: SparkSession, keys: Sequence[str], algebra: Mergeable, shape: Shape, length: int, lateness: int = 0, path: str | None = None):
        self.spark, self.keys, self.algebra, self.shape, self.length, self.lateness = spark, keys, algebra, shape, length, lateness
        self.path = path or storage.fresh_path(spark, "stream")
        self.last_split: dict[str, int] = {}  # of each batch that is kept
        self.job: WindowJob | None = None
        self.closed = 0  # splits before this one are in the tree
        self.too_late = 0
        self.done = -1

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.done:
            return
        batch.write.mode("overwrite").parquet(f"{self.path}/rows/batch={batch_id}")
        came = self.spark.read.schema(batch.schema).parquet(f"{self.path}/rows/batch={batch_id}")
        # one row for each split of the batch
        splits = sorted(r[0] for r in came.select("split").distinct().collect())
        rows = self.spark.read.schema(batch.schema).option("basePath", f"{self.path}/rows").parquet(f"{self.path}/rows").drop("batch")
        self.last_split[str(batch_id)] = max(splits, default=-1)
        if self.job is None:
            memo = MemoStore(self.spark, path=f"{self.path}/memo", digest=self.algebra.digest())
            self.job = WindowJob(rows, self.keys, self.algebra, self.shape, memo)
        self.job.source = rows
        late = [s for s in splits if s < self.closed]
        if late:
            gone = [s for s in late if s < self.job.shape.lo]
            if gone:
                aside = came.filter(F.col("split") < self.job.shape.lo)
                aside.write.mode("overwrite").parquet(f"{self.path}/late/batch={batch_id}")
                self.too_late += aside.count()
            for s in late:
                if s >= self.job.shape.lo:
                    late_rows(self.job, s)
        if splits:
            self.close(max(splits) - self.lateness)
        self.done = batch_id
        for old in [b for b, s in self.last_split.items() if s < self.job.shape.lo]:
            storage.delete(self.spark, f"{self.path}/rows/batch={old}")
            del self.last_split[old]
        self.save()

    def save(self) -> None:
        shape = {k: sorted(v) if isinstance(v, set) else v for k, v in asdict(self.job.shape).items()}
        state = {"closed": self.closed, "too_late": self.too_late, "done": self.done, "last_split": self.last_split, "shape": shape, "log": [asdict(r) for r in self.job.log]}
        storage.put_text(self.spark, f"{self.path}/state.json", json.dumps(state))

    @classmethod
    def recovered(cls, spark: SparkSession, path: str, keys: Sequence[str], algebra: Mergeable, shape: Shape, length: int, lateness: int = 0) -> StreamJob:
        """The job as it was after its last whole batch; as new if there was none, or another aggregate made it."""
        out = cls(spark, keys, algebra, shape, length, lateness, path)
        text = storage.get_text(spark, f"{path}/state.json")
        memo = MemoStore.recover(spark, f"{path}/memo", digest=algebra.digest())
        if text is None or memo is None:
            return out
        state = json.loads(text)
        for name, value in state["shape"].items():
            setattr(shape, name, set(value) if name == "known" else value)
        shape.known &= set(memo.index)  # what a batch that didn't end has freed is made again
        out.closed, out.too_late, out.done, out.last_split = state["closed"], state["too_late"], state["done"], state["last_split"]
        out.job = WindowJob(spark.range(0).select(F.col("id").alias("split")), keys, algebra, shape, memo)
        out.job.log = [SlideRecord(**r) for r in state["log"]]
        return out

    def close(self, upto: int) -> None:
        """Closes all splits before upto; the first window waits until it is full."""
        while self.closed < upto:
            if self.closed == 0 and not self.job.log:
                if upto < self.length:
                    return
                self.job.initial(self.length)
                self.closed = self.length
            else:
                self.job.slide(0 if self.length is None or self.job.shape.hi - self.job.shape.lo < self.length else 1, 1)
                self.closed += 1


def replayed(rows: DataFrame, order: Sequence[Sequence[int]]) -> str:
    """A folder with one file for each group of splits, in the order they are to arrive."""
    path = storage.fresh_path(rows.sparkSession, "replay")
    for i, splits in enumerate(order):
        rows.filter(F.col("split").isin(list(splits))).coalesce(1).write.mode("append").parquet(path)
    return path


def run_stream(job: StreamJob, path: str, schema) -> StreamJob:
    """Replays a folder, a file for each micro-batch, to the end."""
    stream = job.spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    query = stream.writeStream.foreachBatch(job).option("checkpointLocation", f"{job.path}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return job
