import duckdb
import pytest

import corpus_pipeline
from treewindow.llm.queries import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", list(ORACLES))
def test_queries_equal_sql(spark, name):
    got = QUERIES[name](spark, SF).toPandas()
    db = duckdb.connect()
    for t in ("documents", "benchmark", "conversations", "pages", "labels"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    want = db.execute(ORACLES[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    rows = lambda x: sorted(map(str, x[cols].itertuples(index=False, name=None)))
    assert rows(got) == rows(want)


def test_stages_by_brute_force(spark):
    """Each stage on what its predecessor kept, against plain Python; the last one keeps all."""
    import re

    import tiktoken

    from treewindow.llm.byte_bpe import default_vocabulary, load_ranks

    from .test_decontamination import brute as leaks
    from .test_near_duplicates import brute as near

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    rows = {r.doc_id: r.text for r in docs.collect()}
    rows = {i: t for i, t in rows.items() if t and any(map(str.isalpha, t))}
    first = {}
    for i in sorted(rows):
        first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", rows[i]), i)
    rows = {i: rows[i] for i in first.values()}
    rows = {i: rows[i] for i, _, c in near(sorted(rows.items())) if i == c}
    rows = {i: t for i, t in rows.items() if not leaks(t, bench)[1]}
    path, pattern = default_vocabulary()
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=load_ranks(path), special_tokens={})
    got = {r.doc_id: r.n_tokens for r in corpus_pipeline.run(spark, SF).collect()}
    assert got == {i: len(library.encode_ordinary(t)) for i, t in rows.items()}


@pytest.mark.parametrize("clashing", [False, True])
def test_stages_keep_columns_and_odd_rows(spark, odd_docs, clashing):
    docs = odd_docs if clashing else odd_docs.select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        if name != "tokens":
            assert out.columns == docs.columns
            docs = out.cache()
    assert corpus_pipeline.STAGES[0][1](spark, docs.limit(0), SF).count() == 0
