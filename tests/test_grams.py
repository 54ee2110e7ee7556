"""Frequent strings against plain counts."""

from collections import Counter

import pytest

from treewindow.functions import grams
from treewindow.workloads import apps, scenario

N = 3


def texts() -> list[str | None]:
    return [("ab" * (i % 9) + "né😀" + chr(97 + i % 26) * (i % 5)) if i % 11 else None for i in range(160)]


@pytest.fixture
def tree(spark, tmp_path):
    spark.createDataFrame(list(enumerate(texts())), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    return str(tmp_path)


def plain(lo: int, hi: int) -> Counter:
    own = [t or "" for i, t in enumerate(texts()) if lo <= i * 80 // (3 * 160) < hi]
    return Counter(t[i : i + N] for t in own for i in range(len(t) - N + 1))


def first(c: Counter, top: int) -> list[tuple[str, int]]:
    return sorted(c.items(), key=lambda x: (-x[1], x[0].encode()))[:top]


@pytest.mark.parametrize("mode, buckets, tried, top", [("append", 1 << 10, 8, 5), ("fixed", 16, 1, 12), ("variable", 1 << 12, 2, 5000)])
def test_frequent_substrings_are_exact(spark, tree, mode, buckets, tried, top):
    got = apps.frequent_substrings(spark, tree, N, mode, top=top, buckets=buckets, tried=tried).collect()
    for i, (lo, hi) in enumerate(scenario.windows(mode)):
        assert sorted([(r.gram, r.n) for r in got if r.slide_id == i], key=lambda x: (-x[1], x[0].encode())) == first(plain(lo, hi), top)


@pytest.mark.parametrize("counters", [10_000, 12])
def test_sketch_stays_within_what_it_lost(spark, tree, counters):
    got = apps.approximate_topk(spark, tree, N, counters=counters, top=6).results().collect()
    assert len(got) == 4
    for r in got:
        want = plain(*scenario.windows("fixed")[r.slide_id])
        assert r["items"] and all(x["count"] >= want[x["item"]] for x in r["items"])
        if counters == 10_000:
            assert [(x["item"], x["count"]) for x in r["items"]] == first(want, 6)


def test_pieces_hold_each_place_once():
    long = "".join(chr(97 + i % 26) for i in range(100))
    got = [p for x in grams.pieces([long, None, "ab", "abc"], 3, 7) for p in x]
    assert Counter(p[i : i + 3] for p in got for i in range(len(p) - 2)) == Counter([long[i : i + 3] for i in range(98)] + ["abc"])


def test_equal_hashes_are_told_apart():
    codes, at, h = grams.places(["abcab"], 2)
    assert grams.exact_counts(codes, at, h * 0, 2) == Counter({"ab": 2, "bc": 1, "ca": 1})
