"""Settings for a cluster that runs merges where their states lie; to be given when a session is built."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import SparkSession


def placement(memo_aware: bool = True, locality_wait: str = "3s", speculation: bool = False) -> dict[str, str]:
    """memo_aware: tasks wait for the executor that holds their cached states, then for its rack, then run anywhere and
    fetch; else they run anywhere at once. speculation: slow tasks are started again elsewhere, and the first one counts."""
    wait = locality_wait if memo_aware else "0s"
    out = {"spark.locality.wait": wait, "spark.locality.wait.process": wait, "spark.locality.wait.node": wait, "spark.locality.wait.rack": wait}
    if speculation:
        out |= {"spark.speculation": "true", "spark.speculation.multiplier": "2", "spark.speculation.quantile": "0.9"}
    return out


def fair_pools(path: str, foreground: int = 4, background: int = 1) -> dict[str, str]:
    """A fair scheduler with two pools, so that background merges give way to foreground answers. Writes the allocation
    file, which the driver alone reads, to path."""
    pools = "".join(f'<pool name="{name}"><schedulingMode>FAIR</schedulingMode><weight>{weight}</weight></pool>' for name, weight in (("default", foreground), ("background", background)))
    with open(path, "w") as out:
        out.write(f'<?xml version="1.0"?><allocations>{pools}</allocations>')
    return {"spark.scheduler.mode": "FAIR", "spark.scheduler.allocation.file": path}


@contextmanager
def in_pool(spark: SparkSession, pool: str | None) -> Iterator[None]:
    """Jobs of this thread run in the pool; None leaves them where they are."""
    sc, key = spark.sparkContext, "spark.scheduler.pool"
    had = sc.getLocalProperty(key)
    if pool is not None:
        sc.setLocalProperty(key, pool)
    try:
        yield
    finally:
        if pool is not None:
            sc.setLocalProperty(key, had)
