"""Work and time of what runs, and the counters of plans."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

from pyspark.sql import SparkSession


@dataclass
class Cost:
    """work_s: active time of all tasks; time_s: end to end."""

    work_s: float
    time_s: float
    shuffle_bytes: int
    rows_read: int
    result: Any = None


def measured(spark: SparkSession, run: Callable[[], Any]) -> Cost:
    """Runs it under a job group of its own and adds up its stages; skipped ones have none."""
    sc = spark.sparkContext
    group = f"measured-{uuid.uuid4().hex[:8]}"
    sc.setJobGroup(group, "measured")
    began = time.perf_counter()
    try:
        result = run()
    finally:
        took = time.perf_counter() - began
        sc.setLocalProperty("spark.jobGroup.id", None)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    stages = {s for j in tracker.getJobIdsForGroup(group) if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    work = shuffle = rows = 0
    for s in stages:
        try:
            seen = store.lastStageAttempt(s)
        except Exception:  # a stage that never ran is not in the store
            continue
        work += seen.executorRunTime()
        shuffle += seen.shuffleWriteBytes()
        rows += seen.inputRecords()
    return Cost(work / 1000, took, shuffle, rows, result)
