import hashlib

import pandas as pd
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st

from treewindow.llm import byte_bpe, language_id, quality_knn
from treewindow.llm.language_id import Segmenter


@pytest.fixture(scope="module")
def bpe():
    path, pattern = byte_bpe.default_vocabulary()
    ranks = byte_bpe.load_ranks(path)
    return byte_bpe.ByteBpe(ranks, pattern), tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


@settings(max_examples=200, deadline=None)
@given(st.text(max_size=200))
def test_bpe_equals_the_library(bpe, text):
    own, library = bpe
    ids = own.encode(text)
    assert ids == library.encode_ordinary(text)
    assert own.decode(ids).decode() == text


def test_bpe_long_pieces_and_forgetting(bpe, monkeypatch):
    own, library = bpe
    for text in ("ab" * 20_000, "a" * 30_000, "".join(chr(97 + i * i % 23) for i in range(20_000)), "é漢" * 3_000):
        assert own.encode(text) == library.encode_ordinary(text)
    monkeypatch.setattr(byte_bpe, "REMEMBERED", 3)
    for text in ("one two three four five six", "six five four one two", "one"):
        assert own.encode(text) == library.encode_ordinary(text)
    assert not any(own.low)


def test_bpe_odd_rows(odd_docs, bpe):
    _, library = bpe
    got = sorted(map(tuple, byte_bpe.encoded(odd_docs, *byte_bpe.default_vocabulary()).collect()), key=str)
    want = []
    for r in odd_docs.collect():
        ids = library.encode_ordinary(r.text or "")
        want.append((r.doc_id, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()))
    assert got == sorted(want, key=str)
    assert byte_bpe.encoded(odd_docs.limit(0), *byte_bpe.default_vocabulary()).count() == 0


def every_segmentation(word, prob, k):
    if not word:
        return 1.0
    return sum(prob.get(word[:i], (0,) * 4)[k] * every_segmentation(word[i:], prob, k) for i in range(1, len(word) + 1))


def test_forward_sums_all_segmentations():
    prob = {p: tuple((len(p) + k + 1) / 50 for k in range(4)) for p in ("▁", "a", "b", "ab", "▁a", "ba", "aba", "▁ab")}
    own = Segmenter(prob, ["w", "x", "y", "z"])
    for word in ("a", "ab", "abab", "bbaab"):
        for k, got in enumerate(own.word_log(word)):
            assert abs(2.718281828459045**got - every_segmentation("▁" + word, prob, k)) < 1e-9
            assert abs(own._forward(word, k) - got) < 1e-9
    assert all(-1e7 < x < 0 for x in own.word_log("ab" * 5_000))


def test_language_of_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.fitted(language_id.training_words(docs), language_id.default_pieces())
    got = language_id.identified(docs, model).toPandas().merge(docs.toPandas(), on="doc_id")
    unseen = got[got.held_out]
    assert (unseen.lang_pred == unseen.lang).mean() > 0.97
    assert got.score.between(0, 1).all()


def test_language_odd_rows(odd_docs):
    model = language_id.fitted(language_id.training_words(odd_docs), language_id.default_pieces())
    got = {(r.doc_id, r.lang_pred) for r in language_id.identified(odd_docs, model).collect()}
    assert {(4, "und"), (5, "und"), (6, "und"), (10, "und")} <= got
    nothing = language_id.fitted({}, language_id.default_pieces())
    assert {r.lang_pred for r in language_id.identified(odd_docs, nothing).collect()} == {"und"}
    assert language_id.identified(odd_docs.limit(0), model).count() == 0
    assert set(language_id.identified(odd_docs, model, through=True).columns) == {*odd_docs.columns, "lang_pred"}


def test_quality_of_held_out_documents(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = quality_knn.scored(docs.join(labels.select("doc_id"), "doc_id", "left_semi"), quality_knn.fitted(quality_knn.training_rows(docs, labels))).toPandas()
    both = got.merge(pd.read_parquet(f"{sf}/labels.parquet"), on="doc_id")
    unseen = both[both.held_out]
    assert (unseen.predicted == unseen.quality).mean() > 0.97
    assert got.score.between(0, 1).all()


def test_bpe_ranks_of_any_size_and_missing_bytes(spark, tmp_path):
    import base64

    far = {bytes([b]): b for b in range(256)} | {b"ab": 3_000_000, b"abab": 2_500_000, b"ba": 9_000_000}
    own = byte_bpe.ByteBpe(far, r"\w+|\W+")
    library = tiktoken.Encoding("far", pat_str=r"\w+|\W+", mergeable_ranks=far, special_tokens={}, explicit_n_vocab=None)
    for text in ("abababbaab", "baba ab", "x" * 50):
        assert own.encode(text) == library.encode_ordinary(text)
    path = tmp_path / "some.tiktoken"
    path.write_bytes(b"".join(base64.b64encode(bytes([b])) + f" {b}\n".encode() for b in range(255)))
    with pytest.raises(ValueError, match="255"):
        byte_bpe.encoded(spark.createDataFrame([(1, "a")], "doc_id long, text string"), str(path), r"\w+|\W+")


def test_whole_vocabulary_is_summed_over():
    pieces = language_id.default_pieces()
    model = language_id.fitted({"a": [("abc", 3), ("\0defgh", 1)], "b": [("xyz", 2)]}, pieces)
    assert {p for p in pieces if p} <= set(model.prob)


def test_quality_is_plain_cosine_voting(spark):
    """The query's scores against a vote without blocks, partitions or matrix products."""
    import numpy as np

    sf = "/root/testdata/sf0.001"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality_knn.fitted(quality_knn.training_rows(docs, labels))
    got = {r.doc_id: r.score for r in quality_knn.op7_quality_knn(spark, sf).collect()}
    voters = [[float(x) for x in v] for v in model.vectors]
    for r in docs.collect():
        _, what, count = quality_knn.features([r.text])
        weights = {int(f): float(np.log1p(c)) for f, c in zip(what, count)}
        out = np.zeros(model.lift.shape[1])
        for part in (0, 1, 2):
            own = {f: w for f, w in weights.items() if int(quality_knn.fields(np.array([f]))[0]) == part}
            norm = sum(w * w for w in own.values()) ** 0.5
            for f, w in own.items():
                out += w / norm * model.lift[f]
        length = sum(x * x for x in out) ** 0.5
        near = sorted(((sum(a * b for a, b in zip(out / max(length, 1e-9), v)), y) for v, y in zip(voters, model.good)), reverse=True)[: quality_knn.VOTERS]
        total = sum(max(s, 0) ** 4 for s, _ in near)
        want = sum(max(s, 0) ** 4 * y for s, y in near) / total if total > 1e-9 else model.good.mean()
        assert abs(got[r.doc_id] - want) < 2e-3, r.doc_id


def test_quality_odd_rows(spark, odd_docs):
    labels = spark.createDataFrame([(1, 1, 0), (8, 0, 0), (4, 1, None), (7, None, 0), (None, 1, 1)], "doc_id long, quality int, toxic int")
    model = quality_knn.fitted(quality_knn.training_rows(odd_docs, labels))
    got = quality_knn.scored(odd_docs, model).collect()
    assert len(got) == odd_docs.count() and all(0 <= r.score <= 1 for r in got)
    empty = quality_knn.fitted(quality_knn.training_rows(odd_docs, labels.limit(0)))
    assert {r.score for r in quality_knn.scored(odd_docs, empty).collect()} == {0.5}
    assert quality_knn.scored(odd_docs.limit(0), model).count() == 0
