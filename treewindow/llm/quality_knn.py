"""Quality classifier: labelled documents as latent-semantic vectors, whose nearest ones vote on every document."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ids_as_text, table
from .language_id import held_out
from .text import WORD_BYTES, joined, lowered, prefix_sums, range_hashes, runs

#: Labelled rows that the model is fitted on, at most about; hashed word and mark features; latent dimensions; voters.
SAMPLE_ROWS, WORDS, MARKS, LATENT, VOTERS = 2_500, 3_072, 1_024, 48, 15
#: All features: besides words and marks, two times eight classes of the share of repeats.
SIZE, SHARES = WORDS + MARKS + 16, np.array([1e-9, 0.01, 0.03, 0.1, 0.25, 0.5, 0.75])
#: Documents whose cosine products are computed at once.
BLOCK = 512
STEP_BYTES = 2 << 20


def features(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashed counts of each text, as rows, features and counts in row order: its words, and in a field of their own its
    marks: runs of other bytes without spaces, the shape (case, digits, length class) of its words; and in a third one how much it repeats itself."""
    data, starts = joined(texts)
    low = lowered(data)
    sums = prefix_sums(low)
    n = len(texts)
    begin, end = runs(WORD_BYTES[low])
    word = (range_hashes(sums, begin, end) >> np.uint64(33)) % np.uint64(WORDS)
    other = ~WORD_BYTES[low] & (low != 0) & (low != 32)
    mark_at, mark_end = runs(other)
    mark = range_hashes(sums, mark_at, np.minimum(mark_end, mark_at + 3)) >> np.uint64(33)
    capital = np.concatenate([[0], np.cumsum((data >= 65) & (data <= 90))])
    digit = np.concatenate([[0], np.cumsum((data >= 48) & (data <= 57))])
    caps, digits, size = capital[end] - capital[begin], digit[end] - digit[begin], end - begin
    shape = np.minimum(caps, 1) + (caps == size) * 2 + (digits > 0) * 4 + np.minimum(size // 4, 7) * 8 + 1
    at = np.concatenate([begin, mark_at, begin])
    what = np.concatenate([word.astype(np.int64), WORDS + (mark % np.uint64(MARKS - 128)).astype(np.int64), WORDS + MARKS - 128 + shape])
    row = np.searchsorted(starts, at, "right") - 1
    both, count = np.unique(row * SIZE + what, return_counts=True)
    # the shares of words and of lines that repeat the one before
    line_at, line_end = runs((low != 0) & (low != 10))
    shares = [repeated(sums, begin, end, starts), repeated(sums, line_at, line_end, starts)]
    own = np.concatenate([np.arange(n) * SIZE + WORDS + MARKS + 8 * i + np.searchsorted(SHARES, s, "right") for i, s in enumerate(shares)])
    both, count = np.concatenate([both, own]), np.concatenate([count, np.ones(len(own), count.dtype)])
    order = np.argsort(both)
    both, count = both[order], count[order]
    return both // SIZE, both % SIZE, count


def repeated(sums: np.ndarray, begin: np.ndarray, end: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Of each text, the share of ranges that equal the one before."""
    value, row = range_hashes(sums, begin, end), np.searchsorted(starts, begin, "right") - 1
    same = (value[1:] == value[:-1]) & (row[1:] == row[:-1])
    n = len(starts) - 1
    return np.bincount(row[1:][same], minlength=n) / np.maximum(np.bincount(row, minlength=n), 1)


def fields(what: np.ndarray) -> np.ndarray:
    return (what >= WORDS).astype(np.int64) + (what >= WORDS + MARKS)


class Voters:
    """vectors: unit latent vectors of labelled documents; good: their labels; lift: from features to latent space."""

    def __init__(self, vectors: np.ndarray, good: np.ndarray, lift: np.ndarray):
        self.vectors, self.good, self.lift = vectors, good, lift

    def embed(self, rows: np.ndarray, what: np.ndarray, count: np.ndarray, n: int) -> np.ndarray:
        """Unit latent vectors of n texts: each field's logarithmic counts are scaled to unit length, then projected."""
        weight = np.log1p(count).astype(np.float32)
        field = rows * 3 + fields(what)
        norm = np.sqrt(np.bincount(field, weight**2, 3 * n))
        weight = weight / np.maximum(norm[field], 1e-9).astype(np.float32)
        out = np.zeros((n, self.lift.shape[1]), np.float32)
        cut = np.searchsorted(rows, np.arange(n + 1))
        for i in range(n):
            a, b = cut[i], cut[i + 1]
            if b > a:
                out[i] = weight[a:b] @ self.lift[what[a:b]]
        return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)

    def score(self, vectors: np.ndarray) -> np.ndarray:
        """The share of good labels among the most similar voters, weighted by similarity; exact, block by block.

        A text without features is unlike every voter and gets the plain share of good labels.
        """
        out = np.full(len(vectors), self.good.mean() if len(self.good) else 0.5)
        if not len(self.vectors):
            return out
        k = min(VOTERS, len(self.vectors))
        for at in range(0, len(vectors), BLOCK):
            near = vectors[at : at + BLOCK] @ self.vectors.T
            best = np.argpartition(-near, k - 1, axis=1)[:, :k]
            weight = np.maximum(np.take_along_axis(near, best, 1), 0) ** 4
            total = weight.sum(1)
            votes = (weight * self.good[best]).sum(1) / np.maximum(total, 1e-12)
            out[at : at + BLOCK] = np.where(total > 1e-9, votes, out[at : at + BLOCK])
        return np.clip(out, 0, 1)


def fitted(rows: list[tuple[list[int], list[int], int]]) -> Voters:
    """Latent-semantic analysis of the sample: features, counts and label of each row."""
    n = len(rows)
    size = SIZE
    if not n:
        return Voters(np.zeros((0, 1), np.float32), np.zeros(0), np.zeros((size, 1), np.float32))
    matrix = np.zeros((n, size), np.float32)
    for i, (what, count, _) in enumerate(rows):
        matrix[i, what] = np.log1p(count)
    for a, b in ((0, WORDS), (WORDS, WORDS + MARKS), (WORDS + MARKS, size)):
        matrix[:, a:b] /= np.maximum(np.linalg.norm(matrix[:, a:b], axis=1, keepdims=True), 1e-9)
    rarity = np.log((n + 1) / ((matrix > 0).sum(0) + 1)).astype(np.float32) + 0.1
    matrix *= rarity
    # range finder: a few products with a fixed random start
    start = np.random.default_rng(7).standard_normal((size, min(LATENT + 16, n))).astype(np.float32)
    basis = np.linalg.qr(matrix @ start)[0]
    for _ in range(3):
        basis = np.linalg.qr(matrix @ (matrix.T @ basis))[0]
    _, value, right = np.linalg.svd(basis.T @ matrix, full_matrices=False)
    lift = (right[:LATENT].T * rarity[:, None] / np.sqrt(np.maximum(value[:LATENT], 1e-6))).astype(np.float32)
    out = Voters(np.zeros((0, 1)), np.array([r[2] for r in rows], float), lift)
    row = np.repeat(np.arange(n), [len(r[0]) for r in rows])
    what = np.concatenate([np.array(r[0], np.int64) for r in rows])
    count = np.concatenate([np.array(r[1], np.int64) for r in rows])
    out.vectors = out.embed(row, what, count, n)
    return out


def training_rows(docs: DataFrame, labels: DataFrame) -> list[tuple[list[int], list[int], int]]:
    """Features and labels of about SAMPLE_ROWS labelled documents at most, taken by a hash of the id."""
    some = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"), 4, 2)).select("doc_id", "quality")
    total = some.count()
    share = min(1.0, SAMPLE_ROWS / max(total, 1))
    # bounded by the share: SAMPLE_ROWS rows or so
    some = some.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(share * (1 << 30)))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 64):
                part = batch.iloc[at : at + 64]
                row, what, count = features(part["text"].tolist())
                cut = np.searchsorted(row, np.arange(len(part) + 1))
                pieces = list(zip(cut[:-1], cut[1:], strict=True))
                yield pd.DataFrame({"doc_id": part["doc_id"].to_numpy(), "what": [what[a:b] for a, b in pieces], "count": [count[a:b] for a, b in pieces], "quality": part["quality"].to_numpy()})

    rows = docs.select("doc_id", "text").join(F.broadcast(some), "doc_id").mapInPandas(run, "doc_id long, what array<long>, count array<long>, quality int")
    return [(list(r.what), list(r["count"]), int(r.quality)) for r in sorted(rows.collect(), key=lambda r: (r.doc_id, len(r.what)))]


def scored(docs: DataFrame, model: Voters, threshold: float = 0.7) -> DataFrame:
    """Scores every whole text: doc_id, held_out, score, predicted.

    The labelled vectors are broadcast (SAMPLE_ROWS bounds them); each document's cosine with all of them is computed.
    One row per input row, no shuffle. Empty and null texts get the plain share of good labels (0.5 without any labels);
    a null id counts as the empty string; repeated rows give repeated rows; an empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = shared.value
        for batch in batches:
            size = batch["text"].map(lambda t: len(t) if isinstance(t, str) else 0).to_numpy()
            cut = np.cumsum(size) // STEP_BYTES
            for c in np.unique(cut):
                part = batch[cut == c]
                score = own.score(own.embed(*features(part["text"].tolist()), len(part)))
                yield pd.DataFrame({"doc_id": part["doc_id"].to_numpy(), "held_out": part["held_out"].to_numpy(), "score": score, "predicted": (score >= threshold).astype(np.int32)})

    rows, back = ids_as_text(docs.select("doc_id", "text", held_out(F.col("doc_id"), 4, 2).alias("held_out")), "doc_id")
    return back(rows.mapInPandas(run, "doc_id string, held_out boolean, score double, predicted int"))


def op7_quality_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return scored(docs, fitted(training_rows(docs, table(spark, sf_dir, "labels"))))
