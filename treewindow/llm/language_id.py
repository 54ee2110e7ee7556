"""Language ID: unigram models over the pieces of a fixed public vocabulary, summed over all segmentations of a text."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ids_as_text, resident, table

UNDETERMINED = "und"
#: The bounded training sample: documents of each language, about; longer training words are cut into parts.
SAMPLE_DOCS, PART_CHARS = 200, 24
ROUNDS = 3
#: Probability of a character that no piece covers, and what each piece gets besides its count.
UNKNOWN, PRIOR = 1e-8, 0.05
#: Distinct words that a task remembers in each of two generations.
REMEMBERED = 160_000
#: The start of a word in the vocabulary, and the mark of a training word's later parts, which don't have it.
START, LATER = "▁", "\0"


class Segmenter:
    """prob: of each piece, its probability in each language."""

    def __init__(self, prob: dict[str, tuple[float, ...]], languages: list[str]):
        self.prob, self.languages = prob, languages
        self.longest = max(map(len, prob), default=1)
        #: pieces by character: probabilities if it is a piece so far (else nothing), and what may follow
        self.tree: dict[str, tuple] = {}
        for piece in sorted(prob):  # beginnings come first
            level = self.tree
            for at, char in enumerate(piece, 1):
                if char not in level:
                    level[char] = (prob[piece] if at == len(piece) else (), {})
                level = level[char][1]
        self.unknown = (UNKNOWN,) * len(languages)
        self.known: dict[str, int] = {}
        self.older: tuple[dict[str, int], np.ndarray] = {}, np.zeros((0, len(languages)))
        self.scores = np.zeros((1024, len(languages)))

    def word_log(self, word: str) -> list[float]:
        """Log probability of a word in each language: the forward algorithm, over all segmentations at once."""
        return [self._forward(word, k) for k in range(len(self.languages))] if len(self.languages) != 4 else self._forward4(word)

    def _edges(self, word: str, j: int) -> list[tuple[int, tuple[float, ...]]]:
        prob, out = self.prob, []
        for i in range(max(0, j - self.longest), j):
            p = prob.get(word[i:j])
            if p is not None:
                out.append((i, p))
        if not out or out[-1][0] != j - 1:
            out.append((j - 1, self.unknown))
        return out

    def _forward(self, word: str, k: int) -> float:
        word, scale = START + word, 0.0
        alpha = [1.0]
        for j in range(1, len(word) + 1):
            total = 0.0
            for i, p in self._edges(word, j):
                total += alpha[i] * p[k]
            if total < 1e-120:
                up = 1e120 if total > 1e-240 else 1e200
                scale -= math.log(up)
                total *= up
                for i in range(max(0, j - self.longest), j):
                    alpha[i] = min(alpha[i] * up, 1e300)
            alpha.append(total)
        return math.log(max(alpha[-1], 1e-300)) + scale

    def _forward4(self, word: str) -> list[float]:
        if len(word) > 20:
            return [self._forward(word, k) for k in range(4)]
        word, root, unknown = START + word, self.tree.get, self.unknown
        n = len(word)
        a, b, c, d = [0.0] * (n + 1), [0.0] * (n + 1), [0.0] * (n + 1), [0.0] * (n + 1)
        a[0] = b[0] = c[0] = d[0] = 1.0
        for i in range(n):
            w, x, y, z = a[i], b[i], c[i], d[i]
            node = root(word[i])
            pw, px, py, pz = node and node[0] or unknown  # unknown: the single character is no piece
            j = i + 1
            a[j] += w * pw
            b[j] += x * px
            c[j] += y * py
            d[j] += z * pz
            while node and j < n:
                node = node[1].get(word[j])
                if not node:  # no piece begins so
                    break
                j += 1
                if p := node[0]:
                    pw, px, py, pz = p
                    a[j] += w * pw
                    b[j] += x * px
                    c[j] += y * py
                    d[j] += z * pz
        return [math.log(a[-1]), math.log(b[-1]), math.log(c[-1]), math.log(d[-1])]

    def text_log(self, text: str) -> np.ndarray:
        """Log probability of a text in each language: words are independent."""
        known, words = self.known, text.lower().split()
        if len(known) >= REMEMBERED:
            self.older = known, self.scores
            self.scores = np.zeros((1024, len(self.languages)))
            known = self.known = {}
        rows = list(map(known.get, words))
        if None in rows:
            for i, at in enumerate(rows):
                if at is None:
                    word = words[i]
                    at = known.get(word)
                    if at is None:
                        at = known[word] = len(known)
                        if at >= len(self.scores):
                            self.scores = np.concatenate([self.scores, np.zeros_like(self.scores)])
                        had = self.older[0].get(word)
                        self.scores[at] = self.word_log(word) if had is None else self.older[1][had]
                    rows[i] = at
        return self.scores[rows].sum(0) if rows else np.zeros(len(self.languages))

    def predict(self, text: str | None) -> tuple[str, float]:
        """The likeliest language and its posterior probability; und if the text is null or has no letter."""
        if not text or not self.languages or not any(map(str.isalpha, text)):
            return UNDETERMINED, 0.0
        logs = self.text_log(text)
        best = int(np.argmax(logs))
        return self.languages[best], float(1 / np.exp(np.maximum(logs - logs[best], -700)).sum())


def fitted(words: dict[str, list[tuple[str, int]]], pieces: list[str], rounds: int = ROUNDS) -> Segmenter:
    """Expectation maximisation of each language's piece probabilities on its word counts."""
    vocabulary = {p for p in pieces if p}
    longest = max(map(len, vocabulary), default=1)
    languages = sorted(words)
    tables = []
    for lang in languages:
        lattices = []
        for word, n in words[lang]:
            w = word[1:] if word.startswith(LATER) else START + word
            edges = [(i, j, w[i:j]) for j in range(1, len(w) + 1) for i in range(max(0, j - longest), j) if w[i:j] in vocabulary or j - i == 1]
            lattices.append((len(w), n, edges))
        prob = dict.fromkeys({p for _, _, e in lattices for *_, p in e}, 1.0)
        prob = {p: 0.05 ** len(p) for p in prob}  # before the first round, long pieces are no likelier than their parts
        for _ in range(rounds):
            count = dict.fromkeys(prob, 0.0)
            for size, n, edges in lattices:
                alpha, beta = [0.0] * (size + 1), [0.0] * (size + 1)
                alpha[0] = beta[size] = 1.0
                for i, j, p in edges:
                    alpha[j] += alpha[i] * prob[p]
                for i, j, p in reversed(edges):
                    beta[i] += prob[p] * beta[j]
                if alpha[size] > 0:
                    share = n / alpha[size]
                    for i, j, p in edges:
                        count[p] += share * alpha[i] * prob[p] * beta[j]
            total = sum(count.values()) + PRIOR * len(vocabulary)
            prob = {p: (c + PRIOR * (p in vocabulary)) / total + 1e-12 for p, c in count.items()}
        tables.append((prob, PRIOR / total if words[lang] else UNKNOWN))
    # pieces of the vocabulary that no training word has weigh what the prior gives them
    model = {p: tuple(t.get(p, rest) for t, rest in tables) for p in vocabulary.union(*[t for t, _ in tables])}
    return Segmenter(model, languages)


def held_out(id_col: Column, parts: int, part: int) -> Column:
    return F.crc32(F.coalesce(id_col.cast("string"), F.lit(""))) % parts == part


def training_words(docs: DataFrame) -> dict[str, list[tuple[str, int]]]:
    """Word counts of each language: all words of SAMPLE_DOCS documents about, taken by a hash of the id. Only those come
    to the driver."""
    rows = docs.filter(F.col("lang").isNotNull() & ~held_out(F.col("doc_id"), 3, 1))
    counts = {r.lang: r["count"] for r in rows.groupBy("lang").count().collect()}
    if not counts:
        return {}
    share = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, min(1.0, SAMPLE_DOCS / n))])
    some = rows.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < share[F.col("lang")] * (1 << 30))
    words = some.select("lang", F.explode(F.split(F.lower("text"), r"\s+")).alias("word")).filter("word <> ''")
    parts = words.select("lang", F.posexplode(F.regexp_extract_all("word", F.lit(f"(?s).{{1,{PART_CHARS}}}"), F.lit(0))).alias("at", "part"))
    parts = parts.groupBy("lang", F.concat(F.when(F.col("at") > 0, LATER).otherwise(""), "part").alias("word")).count()
    out: dict[str, list[tuple[str, int]]] = {lang: [] for lang in counts}
    for r in parts.orderBy("lang", "word").collect():
        out[r.lang].append((r.word, r["count"]))
    return out


def vocabulary_pieces(path: str) -> list[str]:
    """The pieces of a SentencePiece model, without control and byte pieces."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    return [model.id_to_piece(i).lower() for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]


def identified(docs: DataFrame, model: Segmenter, through: bool | str = False) -> DataFrame:
    """Predicts every whole text's language: doc_id, held_out, lang_pred, score; with through, all columns and lang_pred (under that name, if it is one).

    One row per input row, no shuffle; the model's size is the vocabulary's. A null text, or one without a letter, is
    und with score 0, as is every text when there was nothing to learn from; a null id counts as the empty string;
    repeated rows give repeated rows; an empty table gives no rows. Ties go to the first language by name.
    """
    shared = docs.sparkSession.sparkContext.broadcast((model.prob, model.languages))
    name = through if isinstance(through, str) else "lang_pred"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        resident()
        own = Segmenter(*shared.value)
        for batch in batches:
            for at in range(0, len(batch), 500):
                part = batch.iloc[at : at + 500]
                found = [own.predict(t) for t in part["text"]]
                part = part.assign(**{name: [x[0] for x in found]})
                yield part if through else part.assign(score=[x[1] for x in found])[["doc_id", "held_out", "lang_pred", "score"]]

    if through:
        rows, back = ids_as_text(docs, "doc_id")
        kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
        return back(rows.mapInPandas(run, kinds + f", `{name}` string"))
    rows, back = ids_as_text(docs.select("doc_id", "text", held_out(F.col("doc_id"), 3, 1).alias("held_out")), "doc_id")
    return back(rows.mapInPandas(run, "doc_id string, held_out boolean, lang_pred string, score double"))


def default_pieces() -> list[str]:
    from treewindow import _tokenizer_assets

    return vocabulary_pieces(_tokenizer_assets.path("piece_bpe_32k.model"))


def op8_langid_unigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return identified(docs, fitted(training_words(docs), default_pieces()))
