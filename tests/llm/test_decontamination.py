import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from treewindow.llm import fm_index
from treewindow.llm.fm_index import FmIndex, Phrases, contamination, scanned, suffix_order, without_spans

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(t):
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def brute(text, items, width=10):
    w = words(text)
    hit, found = [False] * len(w), set()
    for name, said in items:
        q = words(said)
        for k in range(max(1, len(q) - width + 1) if q else 0):
            part = q[k : k + width]
            for at in range(len(w) - len(part) + 1):
                if w[at : at + len(part)] == part:
                    hit[at : at + len(part)] = [True] * len(part)
                    found.add(str(name))
    return len(w), sum(hit), sorted(found)


texts = st.lists(st.text(alphabet="abAB é!-1", max_size=60), max_size=6)


@settings(max_examples=150, deadline=None)
@given(texts, texts, st.integers(1, 4))
def test_scan_equals_brute_force(docs, bench, width):
    items = list(enumerate(bench))
    n, hit, found, spans = scanned(docs, [Phrases([str(i) for i, _ in items], [t for _, t in items], width)] if items else [])
    for i, d in enumerate(docs):
        assert (n[i], hit[i], found[i]) == brute(d, items, width)
        assert len(words(without_spans(d, spans[i]))) <= n[i] - hit[i] + len(spans[i])


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 3), max_size=80))
def test_index_finds_and_locates(symbols):
    text = np.array([*symbols, 0], np.int64)
    index = FmIndex(text, 4)
    for phrase in ([1], [1, 2], [3, 1, 1], [2, 2]):
        rows = np.array([[0] * (3 - len(phrase)) + phrase])
        low, high = index.search(rows, np.array([len(phrase)]))
        got = sorted(index.locate(np.arange(low[0], high[0])).tolist())
        assert got == [i for i in range(len(text)) if text[i : i + len(phrase)].tolist() == phrase]


def test_suffix_order_parts_zeros_by_place():
    text = np.array([1, 2, 0, 1, 2, 0])
    assert suffix_order(text).tolist() == [2, 5, 0, 3, 1, 4]


def test_odd_rows_and_blocks(spark, odd_docs, monkeypatch):
    bench = spark.createDataFrame([(1, "quick brown fox jumps over a lazy dog while seven bright"), (2, "one"), (3, None), (4, " !"), (None, "birds sing in the old green garden near our small white")], "item_id long, text string")
    items = [("" if r.item_id is None else r.item_id, r.text) for r in bench.collect()]
    want = sorted((r.doc_id, *brute(r.text, items)[:2], len(brute(r.text, items)[2])) for r in odd_docs.fillna(-1, ["doc_id"]).collect())
    for size in (1 << 20, 10):  # one block, or one for each item
        monkeypatch.setattr(fm_index, "BLOCK_BYTES", size)
        got = contamination(odd_docs.fillna(-1, ["doc_id"]), bench).collect()
        assert sorted((r.doc_id, r.n_words, r.n_hit, r.n_items) for r in got) == want
    assert contamination(odd_docs, bench.limit(0)).filter("contaminated").count() == 0
    assert contamination(odd_docs.limit(0), bench).count() == 0
    assert set(contamination(odd_docs, bench, through=True).columns) == {*odd_docs.columns, "contaminated"}
