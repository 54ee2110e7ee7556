"""HTML extraction: a linear-chain conditional random field labels a page's leaf blocks; Viterbi keeps the main ones."""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from .common import ids_as_text, table
from .html_blocks import Block, leaf_blocks
from .html_pages import labelled_pages

#: Labelled pages that the default model is trained on, and passes over them.
TRAINING_PAGES, PASSES = 600, 6


def block_features(blocks: list[Block]) -> list[list[str]]:
    """Features of each block: tags and names above it, its text's length, links, signs, and its place."""
    return [b.features() + own for b, own in zip(blocks, own_features(blocks), strict=True)]


def own_features(blocks: list[Block]) -> list[list[str]]:
    """Those that don't follow from what stands above."""
    out = []
    for i, b in enumerate(blocks):
        n = len(b.text)
        last = b.path.tag if b.path else ""
        own = [f"own:{last}", f"len:{min(int(math.log2(n + 1)), 10)}", f"link:{min(4 * b.linked // max(n, 1), 4)}", f"depth:{min(b.path.depth if b.path else 0, 8)}"]
        own.append("stop" if b.text[-1:] in ".!?…" else "open")
        if "©" in b.text:
            own.append("copy")
        if i == 0:
            own.append("first")
        if i == len(blocks) - 1:
            own.append("last")
        if b.path and b.path.within:
            own.append(f"in:{last}")
        out.append(own)
    return out


class Crf:
    """Two labels. weight: of each feature, for the label main; move: of label pairs; start: of the first label."""

    def __init__(self, weight: dict[str, float], move: list[list[float]], start: list[float]):
        self.weight, self.move, self.start = weight, move, start

    def emissions(self, features: list[list[str]]) -> list[float]:
        get = self.weight.get
        return [sum(get(f, 0.0) for f in own) for own in features]

    def block_emissions(self, blocks: list[Block]) -> list[float]:
        """The same as of block_features(), but what stands above blocks is added up once for each element."""
        get, above, out = self.weight.get, {None: 0.0}, []
        for b, own in zip(blocks, own_features(blocks), strict=True):
            way, at = [], b.path
            while at not in above:
                way.append(at)
                at = at.above
            for p in reversed(way):
                above[p] = above[p.above] + sum(get(f, 0.0) for f in p.new)
            out.append(above[b.path] + sum(get(f, 0.0) for f in own))
        return out

    def decode(self, features: list[list[str]]) -> list[bool]:
        return self.best(self.emissions(features))

    def best(self, score: list[float]) -> list[bool]:
        """The most probable labelling by Viterbi; a tie goes to the label that is not main."""
        if not score:
            return []
        move, back = self.move, []
        a, b = self.start[0], self.start[1] + score[0]
        for s in score[1:]:
            a0, a1, b0, b1 = a + move[0][0], b + move[1][0], a + move[0][1], b + move[1][1]
            back.append((a1 > a0, b1 > b0))
            a, b = max(a0, a1), max(b0, b1) + s
        label, out = b > a, []
        out.append(label)
        for from_other, from_main in reversed(back):
            label = from_main if label else from_other
            out.append(label)
        return out[::-1]

    def marginals(self, score: list[float]) -> tuple[np.ndarray, np.ndarray]:
        """Of each block, the probability of main; of each pair of labels, how often it is expected."""
        n = len(score)
        emit = np.stack([np.zeros(n), np.array(score)], 1)
        move = np.array(self.move)
        forward, backward = np.zeros((n, 2)), np.zeros((n, 2))
        forward[0] = np.array(self.start) + emit[0]
        for i in range(1, n):
            forward[i] = np.logaddexp(forward[i - 1, 0] + move[0], forward[i - 1, 1] + move[1]) + emit[i]
        for i in range(n - 2, -1, -1):
            to = move + emit[i + 1] + backward[i + 1]
            backward[i] = np.logaddexp(to[:, 0], to[:, 1])
        total = np.logaddexp(*(forward[-1]))
        pairs = np.zeros((2, 2))
        for i in range(1, n):
            pairs += np.exp(forward[i - 1][:, None] + move + emit[i] + backward[i] - total)
        return np.exp(forward[:, 1] + backward[:, 1] - total), pairs


def trained(pages: Iterable[tuple[list[list[str]], list[bool]]], passes: int = PASSES, decay: float = 1e-3) -> Crf:
    """Conditional likelihood by adaptive gradient steps over pages of features and labels."""
    pages = [p for p in pages if p[0]]
    model = Crf({}, [[0.0, 0.0], [0.0, 0.0]], [0.0, 0.0])
    weight, square = model.weight, {}
    move_square, start_square = np.full((2, 2), 1e-2), np.full(2, 1e-2)
    for _ in range(passes):
        for features, labels in pages:
            main, pairs = model.marginals(model.emissions(features))
            truth = np.array(labels, float)
            grad: dict[str, float] = {}
            for own, g in zip(features, truth - main, strict=True):
                for f in own:
                    grad[f] = grad.get(f, 0.0) + g
            for f, g in grad.items():
                g -= decay * weight.get(f, 0.0)
                square[f] = square.get(f, 1e-2) + g * g
                weight[f] = weight.get(f, 0.0) + 0.5 * g / math.sqrt(square[f])
            seen = np.zeros((2, 2))
            for x, y in zip(labels, labels[1:]):
                seen[int(x), int(y)] += 1
            g = seen - pairs
            move_square += g * g
            model.move = (np.array(model.move) + 0.5 * g / np.sqrt(move_square)).tolist()
            g = np.array([1 - truth[0], truth[0]]) - np.array([1 - main[0], main[0]])
            start_square += g * g
            model.start = (np.array(model.start) + 0.5 * g / np.sqrt(start_square)).tolist()
    return Crf({f: float(w) for f, w in weight.items()}, model.move, model.start)


def labelled(pieces: list[tuple[str, bool]]) -> tuple[str, list[list[str]], list[bool]]:
    """A page of labelled pieces: its HTML, and features and labels of its blocks. A mark at each main word carries the label through the parser."""
    mark = ""
    whole = "".join(p for p, _ in pieces)
    marked = "".join(p.replace(">", ">" + mark) if main else p for p, main in pieces)
    labels = [mark in b.text for b in leaf_blocks(marked) if b.text.replace(mark, "").strip()]
    blocks = leaf_blocks(whole)
    if len(labels) != len(blocks):
        raise ValueError("the marks changed the blocks")
    return whole, block_features(blocks), labels


_default: list[Crf] = []


def default_model() -> Crf:
    """The model of the generated pages; trained once in a process, on the driver, in a few seconds."""
    if not _default:
        _default.append(trained((f, y) for _, f, y in map(labelled, labelled_pages(TRAINING_PAGES))))
    return _default[0]


def main_text(model: Crf, page: str | None) -> str:
    blocks = leaf_blocks(page)
    return "\n".join(b.text for b, main in zip(blocks, model.best(model.block_emissions(blocks)), strict=True) if main)


def extracted(pages: DataFrame, model: Crf | None = None) -> DataFrame:
    """The main text of every page: page_id, url, text, n_chars; one row per input row, no shuffle.

    A null or empty page, and one without main blocks, gives the empty string; null ids and urls pass; repeated rows give
    repeated rows; an empty table gives no rows. The model's size is that of its feature names, whatever the corpus.
    """
    shared = pages.sparkSession.sparkContext.broadcast(model or default_model())

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = shared.value
        for batch in batches:
            text = [main_text(own, h if isinstance(h, str) else "") for h in batch["html"]]
            yield pd.DataFrame({"page_id": batch["page_id"], "url": batch["url"], "text": text, "n_chars": [len(t) for t in text]})

    rows, back = ids_as_text(pages.select("page_id", "url", "html"), "page_id")
    return back(rows.mapInPandas(run, "page_id string, url string, text string, n_chars long"))


def op10_html_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extracted(table(spark, sf_dir, "pages"))
