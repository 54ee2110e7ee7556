"""Plan costs over the events: every kind against its SQL, and the rows that its lifts read."""

import duckdb
import pytest
from pyspark.sql import functions as F

from treewindow.plans.shapes import SHAPES
from treewindow.workloads import windows


@pytest.mark.parametrize("kind", SHAPES)
def test_plan_costs_follow_the_events(spark, tmp_path, kind):
    spark.range(1000).select(F.col("id").alias("event_id")).filter("event_id % 7 <> 3 OR event_id > 800").write.parquet(str(tmp_path / "events.parquet"))
    query = windows.QUERIES[f"plan_cost_{kind}"](spark, str(tmp_path))
    assert query.inputFiles()
    got = {(r.m, r.d): r.asDict() for r in query.collect()}
    assert len(got) == 9 and all(r["initial_rows"] + r["slide_rows"] == 1000 - 114 for r in got.values())
    assert all(r["slide_rows"] > 0 and r["slide_lifts"] == 3 * r["d"] for r in got.values())
    if f"plan_cost_{kind}" in windows.ORACLES:
        db = duckdb.connect()
        db.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{tmp_path}/events.parquet/*.parquet')")
        want = db.execute(windows.ORACLES[f"plan_cost_{kind}"]).df().to_dict("records")
        assert {(r["m"], r["d"]): r for r in want} == got
