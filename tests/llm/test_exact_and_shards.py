import hashlib
import math
import re
import zlib
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from treewindow.llm.exact_dedup import digests, exact_dedup, merged_runs
from treewindow.llm.hilbert_shards import by_hash, by_magnitude, curve, document_dims, hilbert_shards, shards_to_read, zone_map


def normal(t):
    return re.sub(r"[\x20\x09-\x0D]+", " ", t or "")


def test_exact_dedup_odd_rows(odd_docs):
    got = exact_dedup(odd_docs).collect()
    source = [(r.doc_id, normal(r.text)) for r in odd_docs.collect()]
    groups = defaultdict(list)
    for i, t in source:
        groups[t].append(i)
    want = []
    for i, t in source:
        ids = [x for x in groups[t] if x is not None]
        keep = min(ids) if ids else None
        want.append((i, keep, len(groups[t]), i == keep, hashlib.sha256(t.encode()).hexdigest()))
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)


def test_exact_dedup_empty(odd_docs):
    assert exact_dedup(odd_docs.limit(0)).count() == 0


def test_exact_dedup_has_no_python(odd_docs):
    assert "Python" not in exact_dedup(odd_docs)._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("bits, dims", [(1, 2), (3, 2), (2, 3), (4, 3)])
def test_curve_steps_to_neighbours(bits, dims):
    at = curve(bits, dims)
    assert sorted(at) == list(range(1 << bits * dims))
    cells = sorted(range(len(at)), key=at.__getitem__)
    for a, b in zip(cells, cells[1:]):
        apart = [abs((a >> bits * d & (1 << bits) - 1) - (b >> bits * d & (1 << bits) - 1)) for d in range(dims)]
        assert sum(apart) == 1


@pytest.mark.parametrize("law", ["rows", "bytes"])
def test_shards(spark, sf, odd_docs, law):
    for docs in (spark.read.parquet(f"{sf}/documents.parquet"), odd_docs):
        got = hilbert_shards(docs, document_dims(), law=law, shards=7).collect()
        assert len(got) == docs.count()
        by = defaultdict(list)
        for r in got:
            by[r.shard].append(r)
        assert all(sorted(r.slot for r in rows) == list(range(len(rows))) for rows in by.values())
        counts = [len(by[s]) for s in range(7)]
        if law == "rows":
            assert max(counts) - min(counts) <= 1
        ordered = sorted(got, key=lambda r: (r.shard, r.slot))
        assert [r.curve for r in ordered] == sorted(r.curve for r in got)
        size = {(r.doc_id, zlib.crc32((r.text or "").encode())): len((r.text or "").encode()) + 16 for r in docs.collect()}
        assert all(size[r.doc_id, r.text_crc32] == r["size"] for r in got)
    assert hilbert_shards(odd_docs.limit(0), document_dims(), law=law).count() == 0


def test_bytes_law_is_even(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = hilbert_shards(docs, document_dims(), law="bytes", shards=5).groupBy("shard").agg(F.sum("size").alias("b")).collect()
    total, most = sum(r.b for r in got), max(r["size"] for r in hilbert_shards(docs, document_dims()).collect())
    assert all(abs(r.b - total / 5) <= 2 * most for r in got)


def test_shards_are_pruned(spark, sf):
    """Coordinates asked for, alone or together, are in few shards; every row that has them is in those."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    placed = hilbert_shards(docs, document_dims(), shards=40).cache()
    zones = zone_map(placed).cache()
    rows = placed.collect()
    shares = []
    for asked in ({"dim_0": 1}, {"dim_1": 1}, {"dim_2": 1}, {"dim_0": 1, "dim_1": 1}, {"dim_0": 1, "dim_1": 1, "dim_2": 1}):
        read = skipped = 0
        for one in sorted({tuple(r[c] for c in asked) for r in rows})[::7]:
            want = dict(zip(asked, one))
            kept = {r.shard for r in shards_to_read(zones, {c: (x, x) for c, x in want.items()}).collect()}
            assert {r.shard for r in rows if all(r[c] == x for c, x in want.items())} <= kept
            read, skipped = read + len(kept), skipped + 40 - len(kept)
        shares.append(skipped / (read + skipped))
    assert shares[0] > 0.25 and shares[1] > 0.4 and shares[2] > 0.25 and shares[3] > 0.6 and shares[4] > 0.75, shares


def test_placement_by_plain_python(spark, sf):
    """Shard and slot of every row, from the curve and the digests of ids alone."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    place = curve(4, 3)

    def dims(r):
        size = len((r.text or "").encode())
        hashed = [int(hashlib.md5((x or "").encode()).hexdigest()[:1], 16) for x in (r.lang, r.source)]
        return hashed[0] << 8 | hashed[1] << 4 | min(max(math.floor(2 * math.log2(max(size, 1))) - 12, 0), 15)

    rows = docs.collect()
    order = sorted(rows, key=lambda r: (place[dims(r)], hashlib.md5(str(r.doc_id).encode()).hexdigest()[:6], r.doc_id))
    want = {}
    for rank, r in enumerate(order):
        shard = rank * 40 // len(rows)
        want[r.doc_id] = (shard, rank - -(-shard * len(rows) // 40))
    assert {r.doc_id: (r.shard, r.slot) for r in hilbert_shards(docs, document_dims()).collect()} == want


def test_exact_dedup_merges_sorted_runs(odd_docs):
    plan = merged_runs(digests(odd_docs), 64, 4)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Window ") >= 3 and plan.count("Sort ") >= 3


def test_dims_stay_in_range(odd_docs):
    got = odd_docs.select(by_hash(F.col("lang"), 4).alias("a"), by_magnitude(F.length("text"), 4).alias("b")).collect()
    assert all(0 <= r.a < 16 and (r.b is None or 0 <= r.b < 16) for r in got)
