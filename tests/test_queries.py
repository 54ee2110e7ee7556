"""Queries of the catalogue against their SQL on the smallest tables."""

import os

import duckdb
import pytest

from treewindow.workloads import catalogue

SOME = ["rotating_full", "folding_grow_shrink", "rotating_foreground", "pipeline_pq3", "pipeline_pq15", "rtt_median", "log_audit_85", "propagation_edges_last", "kmeans_step_fixed", "knn_vote_variable", "cooccur_matrix_append", "transparent_sql", "setop_except_all", "asof_orders_before_events", "stream_late_rows", "stream_tws", "agg_covariance", "plan_cost_coalescing"]


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, name):
    got = catalogue.QUERIES[name](spark, sf).toPandas()
    db = duckdb.connect()
    for t in os.listdir(sf):
        db.execute(f"CREATE VIEW {t.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{sf}/{t}')")
    want = db.execute(catalogue.ORACLES[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    rows = lambda x: sorted(map(str, x[cols].astype(object).where(x[cols].notna(), None).itertuples(index=False, name=None)))
    assert rows(got) == rows(want)


def test_every_oracle_has_its_query():
    assert set(catalogue.ORACLES) <= set(catalogue.QUERIES)
