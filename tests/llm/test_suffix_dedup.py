import hashlib
import random
import tracemalloc
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from treewindow.llm import induced_sort, suffix_dedup as module
from treewindow.llm.induced_sort import suffix_array
from treewindow.llm.suffix_dedup import WIDTH, suffix_dedup, twice


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 4), max_size=150), st.booleans())
def test_suffix_array(symbols, tiny):
    text = np.array([*symbols, 0], np.int32)
    had = induced_sort.SMALL, induced_sort.TOGETHER
    if tiny:
        induced_sort.SMALL, induced_sort.TOGETHER = 2, 7
    try:
        got = suffix_array(text, int(text.max()) + 1).tolist()
    finally:
        induced_sort.SMALL, induced_sort.TOGETHER = had
    assert got == sorted(range(len(text)), key=lambda i: text[i:].tolist())


def test_shard_beyond_memory(monkeypatch):
    """A shard of more than 20 times the memory limit: its arrays are files, and what stays in memory doesn't follow it."""
    for name, value in {"MEMORY": 30_000, "BLOCK": 4_096, "SMALL": 1_024, "TOGETHER": 4_096}.items():
        monkeypatch.setattr(induced_sort, name, value)
    r = random.Random(3)
    words = ["".join(r.choices("abcdefgh", k=r.randrange(2, 9))) for _ in range(300)]
    say = lambda n: " ".join(r.choices(words, k=n)).encode()
    passage = say(200)
    parts = [say(r.randrange(80, 120)) + (passage[r.randrange(9) :] if k % 50 == 0 else b"") for k in range(1_000)]
    data, bounds = np.frombuffer(b"".join(parts), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in parts])])
    assert len(data) > 20 * induced_sort.MEMORY
    tracemalloc.start()
    got = twice(data, bounds)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 4 * len(data)  # the arrays of one level alone take 20 bytes a place
    count = Counter(x[k : k + WIDTH] for x in parts for k in range(len(x) - WIDTH + 1))
    want = [len(x) - k >= WIDTH and count[x[k : k + WIDTH]] > 1 for x in parts for k in range(len(x))]
    assert np.flatnonzero(got).tolist() == np.flatnonzero(want).tolist()


@settings(max_examples=150, deadline=None)
@given(st.lists(st.binary(min_size=1, max_size=40).map(lambda b: bytes(97 + x % 3 for x in b)), min_size=1, max_size=8), st.sampled_from([2, 3, 5]), st.booleans())
def test_twice_equals_brute_force(parts, width, tiny):
    had = induced_sort.SMALL, induced_sort.TOGETHER, induced_sort.BLOCK, induced_sort.MEMORY, module.WIDTH
    module.WIDTH = width
    if tiny:
        induced_sort.SMALL, induced_sort.TOGETHER, induced_sort.BLOCK, induced_sort.MEMORY = 2, 7, 5, 100
    try:
        got = twice(np.frombuffer(b"".join(parts), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in parts])]))
    finally:
        induced_sort.SMALL, induced_sort.TOGETHER, induced_sort.BLOCK, induced_sort.MEMORY, module.WIDTH = had
    count = Counter(x[k : k + width] for x in parts for k in range(len(x) - width + 1))
    assert got.tolist() == [len(x) - k >= width and count[x[k : k + width]] > 1 for x in parts for k in range(len(x))]


def test_windows_choose_alike_in_any_step():
    """An equal window's anchor is the same whatever the step holds besides, and whatever its size."""
    r = random.Random(6)
    own = "".join(r.choices("abc ", k=WIDTH))
    alone = module.fragments([own])
    for size in (1, 5_000, 300_000):
        of, first, last, anchor, _ = module.fragments(["".join(r.choices("xyz", k=size)), own])
        assert list(zip(anchor, first, last))[-1] == (alone[3][0], 0, 0) and of[-1] == 1


def test_passage_after_neighbouring_bytes():
    p = bytes(random.Random(2).choices(range(99, 107), k=500))
    flags = twice(np.frombuffer(b"a" + p + b"b" + p + b"j", np.uint8), np.array([0, 501, 1003]))
    assert np.flatnonzero(flags).tolist() == [*range(1, 102), *range(502, 603)]


def test_twice_stays_in_fragments():
    a = bytes(random.Random(1).randrange(97, 110) for _ in range(WIDTH))
    data = np.frombuffer(a + a[: WIDTH - 1] + b"z" + a, np.uint8)
    flags = twice(data, np.array([0, WIDTH, 2 * WIDTH, 3 * WIDTH]))
    assert np.flatnonzero(flags).tolist() == [0, 2 * WIDTH]


def brute(texts):
    count, held = Counter(), []
    for t in texts:
        b = (t or "").encode()
        held.append(b)
        count.update(b[k : k + WIDTH] for k in range(len(b) - WIDTH + 1))
    for b in held:
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - WIDTH + 1):
            if count[b[k : k + WIDTH]] > 1:
                gone[k : k + WIDTH] = True
        kept = bytes(x for x, g in zip(b, gone) if not g)
        yield len(b), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), hashlib.sha256(kept).hexdigest()


@pytest.mark.parametrize("seed", [1, 2])
def test_suffix_dedup_equals_brute_force(spark, seed):
    r = random.Random(seed)
    say = lambda n: "".join(r.choice("abcdefgh ÄÖ") for _ in range(n))
    passage, other = say(700), say(450)
    texts = [say(300) + passage + say(200), passage, say(90) + passage + other, other, other + say(5), say(399), "x" * 1500, "ab" * 600, say(2000), None, "", say(50) + "x" * 420]
    texts += [texts[8]] + [say(200) + passage[:500] + say(100) for _ in range(5)] + [other[:399]]
    docs = spark.createDataFrame([(i, t, "own", 1) for i, t in enumerate(texts)], "doc_id long, text string, own string, first int")
    got = {r.doc_id: tuple(r)[1:] for r in suffix_dedup(docs).collect()}
    assert [got[i] for i in range(len(texts))] == list(brute(texts))


def test_common_passage_is_no_large_shard(spark, monkeypatch):
    def bounded(data, bounds):
        assert len(data) <= 8_000
        return twice(data, bounds)

    monkeypatch.setattr(module, "SHARD_BYTES", 4_000)
    monkeypatch.setattr(module, "twice", bounded)
    r = random.Random(4)
    say = lambda n: "".join(r.choices("abcdefgh ÄÖ", k=n))
    passage, other = say(900), say(500)
    texts = [say(r.randrange(400)) + passage + say(r.randrange(400)) for _ in range(60)]
    texts += [passage, passage[:450] + other, say(9) + other, say(700), texts[0], passage + say(30) + passage]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: tuple(r)[1:] for r in suffix_dedup(docs).collect()}
    assert [got[i] for i in range(len(texts))] == list(brute(texts))


def test_suffix_dedup_odd_rows(odd_docs):
    docs = odd_docs.filter("length(coalesce(text, '')) < 5000")
    want = list(brute([r.text for r in docs.collect()]))
    assert sorted(tuple(r)[1:] for r in suffix_dedup(docs).collect()) == sorted(want)
    assert suffix_dedup(odd_docs.limit(0)).count() == 0


def test_texts_no_one_asks_for_stay_out_of_the_shuffle(spark, rows_of):
    """The set of bits lets every wanted text pass, and few others."""
    rows = spark.range(20_000).selectExpr("id AS doc_id", "xxhash64(id) AS k1", "repeat('x', 10) AS text")
    wanted = rows.filter("doc_id % 100 = 0")
    got = module.likely(rows, wanted)
    assert got.columns == rows.columns
    ids = {r.doc_id for r in got.collect()}
    assert ids >= set(range(0, 20_000, 100)) and len(ids) < 200 + 2_500
    assert module.likely(rows, wanted.limit(0)).count() == 0
