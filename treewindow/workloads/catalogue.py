"""Queries and SQL of the window engine, for __spark_entry__."""

from __future__ import annotations

from . import apps, cases, operators, query_mix, streams, windows

QUERIES: dict = {**windows.QUERIES, **operators.QUERIES, **streams.QUERIES}
ORACLES: dict[str, str] = {**windows.ORACLES, **operators.ORACLES, **streams.ORACLES}


def _add(name, query, sql=None):
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


for _mode in ("append", "fixed", "variable"):
    _add(f"kmeans_step_{_mode}", lambda spark, d, m=_mode: apps.kmeans_step(spark, d, mode=m).results(), apps.kmeans_sql(_mode))
    _add(f"knn_vote_{_mode}", lambda spark, d, m=_mode: apps.knn_vote(spark, d, mode=m).results(), apps.knn_sql(_mode))
    _add(f"hct_words_{_mode}", lambda spark, d, m=_mode: apps.hct(spark, d, "words", mode=m).results(), apps.hct_sql("words", _mode))
    _add(f"cooccur_matrix_{_mode}", lambda spark, d, m=_mode: apps.cooccur_matrix(spark, d, mode=m), apps.cooccur_sql(_mode))
    _add(f"substr_topk_{_mode}", lambda spark, d, m=_mode: apps.frequent_substrings(spark, d, mode=m), apps.substr_sql(_mode))
for _source in apps.HCT:
    _add(f"hct_{_source}", lambda spark, d, s=_source: apps.hct(spark, d, s, mode="variable", p=10).results(), apps.hct_sql(_source, "variable", 10))
_add("approx_topk", lambda spark, d: apps.approximate_topk(spark, d).results())
for _n in query_mix.MIX:
    _add(f"pipeline_pq{_n}", lambda spark, d, n=_n: query_mix.query_mix(spark, d, n), query_mix.query_sql(_n))
_add("multilevel_distinct", lambda spark, d: query_mix.query_mix(spark, d, 4, "variable"), query_mix.query_sql(4, "variable"))
_add("multilevel_topk", lambda spark, d: query_mix.query_mix(spark, d, 9, "append"), query_mix.query_sql(9, "append"))
for _rule in ("last", "first", "all"):
    _add(f"propagation_edges_{_rule}", lambda spark, d, r=_rule: cases.propagation(spark, d, r), cases.propagation_sql(_rule))
_add("rtt_median", lambda spark, d: cases.medians(cases.rtt(spark, d).results()), cases.RTT_SQL)
_add("rtt_median_kll", lambda spark, d: cases.rtt(spark, d, exact=False).results())
for _pct in (100, 95, 90, 85, 80, 75):
    _add(f"log_audit_{_pct}", lambda spark, d, p=_pct: cases.log_audit(spark, d, p), cases.log_audit_sql(_pct))
_add("propagation_depths", lambda spark, d: cases.propagation_depths(spark, d), cases.propagation_depths_sql())
_add("kmeans_two_steps", lambda spark, d: apps.kmeans_steps(spark, d), apps.kmeans_steps_sql())
