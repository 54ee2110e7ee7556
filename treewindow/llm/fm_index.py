"""Benchmark decontamination: an FM-index over each shard's words, searched backwards for the benchmark's windows."""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ids_as_text, resident, table
from .text import WORD_BYTES, joined, lowered, prefix_sums, range_hashes, runs

#: UTF-8 bytes of text that one index covers, about; documents are never cut.
SHARD_BYTES = 2 << 20
#: Text bytes of a benchmark block that is broadcast and searched at once.
BLOCK_BYTES = 8 << 20
#: Every so many places of a run of words, the index keeps a suffix's position.
SAMPLE = 8


class RankBits:
    """A bit vector with rank in constant time."""

    def __init__(self, bits: np.ndarray):
        packed = np.packbits(bits, bitorder="little")
        self.words = np.zeros(len(bits) // 64 + 1, np.uint64)
        self.words.view(np.uint8)[: len(packed)] = packed
        self.before = np.zeros(len(self.words) + 1, np.int64)
        np.cumsum(np.bitwise_count(self.words), out=self.before[1:])

    def rank1(self, at: np.ndarray) -> np.ndarray:
        word = at >> 6
        mask = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[word] + np.bitwise_count(self.words[word] & mask)

    def get(self, at: np.ndarray) -> np.ndarray:
        return (self.words[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) != 0


class Wavelet:
    """A wavelet matrix: rank of any symbol, and the symbol at any place, in as many steps as a symbol has bits."""

    def __init__(self, symbols: np.ndarray, sigma: int):
        self.bits = max(1, int(sigma - 1).bit_length())
        self.levels: list[tuple[RankBits, int]] = []
        for b in range(self.bits - 1, -1, -1):
            one = (symbols >> b & 1).astype(bool)
            self.levels.append((RankBits(one), int(len(one) - one.sum())))
            symbols = np.concatenate([symbols[~one], symbols[one]])

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often the symbol occurs before the place."""
        low = np.zeros_like(at)
        for i, (level, zeros) in enumerate(self.levels):
            one = (symbol >> (self.bits - 1 - i) & 1).astype(bool)
            a, b = level.rank1(low), level.rank1(at)
            low, at = np.where(one, zeros + a, low - a), np.where(one, zeros + b, at - b)
        return at - low

    def access(self, at: np.ndarray) -> np.ndarray:
        out = np.zeros_like(at)
        for level, zeros in self.levels:
            one, ones = level.get(at), level.rank1(at)
            out = out << 1 | one
            at = np.where(one, zeros + ones, at - ones)
        return out


def suffix_order(text: np.ndarray) -> np.ndarray:
    """Suffix array of symbols >= 0, of which each 0 is a symbol of its own, ordered by place; the text ends with 0.

    Ranks double their depth each round, and only suffixes that still tie are sorted again, so the work follows the
    length of repeated runs without a 0.
    """
    n = len(text)
    stops = text == 0
    key = np.where(stops, np.cumsum(stops) - 1, text.astype(np.int64) + n)
    order = np.argsort(key, kind="stable")
    rank = np.empty(n, np.int64)
    depth, tied = 1, None
    ordered = key[order]
    head = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
    size = np.diff(np.append(head, n))
    rank[order] = np.repeat(head, size)
    tied = order[np.repeat(size > 1, size)]
    while len(tied):
        base = rank[tied]
        nxt = rank[np.minimum(tied + depth, n - 1)]
        by = np.lexsort((nxt, base)) if n >= 2**31 else np.argsort(base << 32 | nxt)
        tied, base, nxt = tied[by], base[by], nxt[by]
        group = np.concatenate([[True], base[1:] != base[:-1]])
        new = group | np.concatenate([[True], nxt[1:] != nxt[:-1]])
        at = np.arange(len(tied))
        order[base + at - np.repeat(at[group], np.diff(np.append(np.flatnonzero(group), len(tied))))] = tied
        lead = at[group][np.cumsum(group) - 1]
        first = np.flatnonzero(new)
        size = np.diff(np.append(first, len(tied)))
        rank[tied] = base + np.repeat(first, size) - lead
        tied = tied[np.repeat(size > 1, size)]
        depth *= 2
    return order


class FmIndex:
    """text: symbols, 0 for whatever no phrase can hold (other words, ends of documents); it ends with 0."""

    def __init__(self, text: np.ndarray, sigma: int):
        order = suffix_order(text)
        last = np.where(order > 0, text[order - 1], 0)
        self.wavelet = Wavelet(last, sigma)
        self.first = np.zeros(sigma + 1, np.int64)
        np.cumsum(np.bincount(text, minlength=sigma), out=self.first[1:])
        stops = np.flatnonzero(text == 0)
        into = np.arange(len(text)) - (stops[np.searchsorted(stops, np.arange(len(text)), "left") - 1] if len(stops) else 0)
        kept = (last == 0) | (into[order] % SAMPLE == 0)
        self.kept, self.places = RankBits(kept), order[kept]

    def search(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The row range of each phrase; phrases are right-aligned rows of symbols."""
        width = phrases.shape[1]
        symbol = phrases[:, width - 1]
        low, high = self.first[symbol], self.first[symbol + 1]
        for step in range(2, width + 1):
            live = np.flatnonzero((lengths >= step) & (high > low))
            if not len(live):
                break
            symbol = phrases[live, width - step]
            low[live] = self.first[symbol] + self.wavelet.rank(symbol, low[live])
            high[live] = self.first[symbol] + self.wavelet.rank(symbol, high[live])
        return low, np.maximum(high, low)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text places of rows: back through the text until a sampled one; a walk never passes a 0."""
        out, steps = np.empty(len(rows), np.int64), 0
        left = np.arange(len(rows))
        while len(left):
            kept = self.kept.get(rows)
            out[left[kept]] = self.places[self.kept.rank1(rows[kept])] + steps
            left, rows = left[~kept], rows[~kept]
            if len(rows):
                symbol = self.wavelet.access(rows)
                rows = self.first[symbol] + self.wavelet.rank(symbol, rows)
            steps += 1
        return out


class Phrases:
    """A block of the benchmark: its vocabulary's hashes, distinct windows, and the items of each window."""

    def __init__(self, ids: list[str], texts: list[str | None], width: int):
        words, bounds, _ = hashed_words(texts)[:3]
        self.ids, self.width = ids, width
        self.vocabulary = np.unique(words)
        symbols = np.searchsorted(self.vocabulary, words) + 1
        size = np.diff(bounds)
        count = np.where(size > 0, np.maximum(size - width + 1, 1), 0)
        items, first = np.repeat(np.arange(len(ids)), count), repeated_ranges(bounds[:-1], count)
        # a row for each window, right-aligned; zeros before what is shorter
        place = np.arange(width) - (width - np.minimum(size, width))[items, None]
        every = np.where(place >= 0, symbols[np.maximum(first[:, None] + place, 0)], 0) if len(first) else np.zeros((0, width), np.int64)
        self.windows, which = np.unique(every, axis=0, return_inverse=True)
        pairs = np.unique(np.stack([which.ravel(), items], 1).reshape(-1, 2), axis=0)
        self.items = pairs[:, 1]
        self.items_from = np.searchsorted(pairs[:, 0], np.arange(len(self.windows) + 1))
        self.lengths = (self.windows > 0).sum(1)


def hashed_words(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of texts in lower case: hashes of all words, where each text's words start, and byte ranges of the words in the text."""
    data, starts = joined(texts)
    data = lowered(data)
    begin, end = runs(WORD_BYTES[data])
    bounds = np.searchsorted(begin, starts)
    base = np.repeat(starts[:-1], np.diff(bounds))
    return range_hashes(prefix_sums(data), begin, end), bounds, begin - base, end - base


def repeated_ranges(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start[i], start[i] + 1, ... for count[i] values each."""
    total = np.cumsum(count)
    return np.arange(total[-1] if len(total) else 0) + np.repeat(start - (total - count), count)


def scanned(texts: list[str | None], blocks: Iterable[Phrases]) -> tuple[np.ndarray, np.ndarray, list[list[str]], list[list[tuple[int, int]]]]:
    """Of each text: words, words hit, items found and byte spans to remove."""
    words, bounds, begin, end = hashed_words(texts)
    n = len(texts)
    doc_of = np.repeat(np.arange(n), np.diff(bounds))
    cover = np.zeros(len(words) + 1, np.int64)
    items: list[set[str]] = [set() for _ in range(n)]
    for block in blocks:
        if not len(block.windows) or not len(words):
            continue
        at = np.searchsorted(block.vocabulary, words)
        at[at == len(block.vocabulary)] = 0
        symbols = np.where(block.vocabulary[at] == words, at + 1, 0)
        # a 0 before each text, so nothing matches across two of them, and one at the end
        place = np.arange(len(words)) + doc_of + 1
        text = np.zeros(len(words) + n + 1, np.int64)
        text[place] = symbols
        index = FmIndex(text, len(block.vocabulary) + 1)
        low, high = index.search(block.windows, block.lengths)
        found = np.repeat(np.arange(len(low)), high - low)
        word_of = np.full(len(text), -1)
        word_of[place] = np.arange(len(words))
        first = word_of[index.locate(repeated_ranges(low, high - low))]
        np.add.at(cover, first, 1)
        np.add.at(cover, first + block.lengths[found], -1)
        seen = np.unique(doc_of[first] * len(low) + found)
        window, doc = seen % len(low), seen // len(low)
        per = block.items_from[window + 1] - block.items_from[window]
        pairs = np.unique(np.repeat(doc, per) * len(block.ids) + block.items[repeated_ranges(block.items_from[window], per)])
        for d, i in zip((pairs // len(block.ids)).tolist(), (pairs % len(block.ids)).tolist(), strict=True):
            items[d].add(block.ids[i])
    hit = np.cumsum(cover[:-1]) > 0
    total = np.concatenate([[0], np.cumsum(hit)])
    spans: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    # a removal span is a run of hit words of one text
    edge = np.concatenate([[True], doc_of[1:] != doc_of[:-1]]) if len(words) else np.zeros(0, bool)
    opens = np.flatnonzero(hit & (edge | ~np.concatenate([[False], hit[:-1]]))) if len(words) else []
    closes = np.flatnonzero(hit & np.concatenate([edge[1:] | ~hit[1:], [True]])) if len(words) else []
    for a, b in zip(opens, closes, strict=True):
        spans[doc_of[a]].append((int(begin[a]), int(end[b])))
    return np.diff(bounds), total[bounds[1:]] - total[bounds[:-1]], [sorted(x) for x in items], spans


def one_by_one(blocks: list) -> Iterator[Phrases]:
    """The values of broadcasts; of several, a worker holds one at a time, and reads the next from its executor's disk."""
    for block in blocks:
        yield block.value
        if len(blocks) > 1:
            vars(block).pop("_value", None)


def phrase_blocks(benchmark: DataFrame, width: int) -> list:
    """Broadcasts of the benchmark in blocks of bounded size, read through the driver one block at a time."""
    spark, out, ids, texts, held = benchmark.sparkSession, [], [], [], 0
    for row in benchmark.select(F.col("item_id").cast("string"), "text").toLocalIterator():
        ids.append(row[0] if row[0] is not None else "")
        texts.append(row[1])
        held += len(row[1] or "")
        if held >= BLOCK_BYTES:
            out.append(spark.sparkContext.broadcast(Phrases(ids, texts, width)))
            ids, texts, held = [], [], 0
    if ids:
        out.append(spark.sparkContext.broadcast(Phrases(ids, texts, width)))
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 10, through: bool | str = False) -> DataFrame:
    """Finds every occurrence of the benchmark's windows of width words in the documents.

    Words are runs of digits, ASCII letters in lower case and code points from 0x80 on; an item of fewer words, but not
    none, is one window. Returns doc_id, n_words, n_hit, n_items, items_sha256, contaminated and the removal spans (byte
    ranges of the UTF-8 text, merged); with through, all columns of docs and contaminated only (under that name, if it is one). One row per input row. A
    null text or one without words has no hits, a null item text no window, a null item id counts as the empty string;
    repeated rows give repeated rows; empty tables give no rows, or no hits.

    Each task gathers whole documents up to SHARD_BYTES (one longer document is a shard of its own), builds the index
    and drops it again. Nothing is shuffled. The benchmark is broadcast in blocks of BLOCK_BYTES, searched one by one.
    """
    blocks = phrase_blocks(benchmark, width)
    found = through if isinstance(through, str) else "contaminated"

    def shards(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        size = 0
        for batch in batches:
            lengths = batch["text"].map(lambda t: len(t) if isinstance(t, str) else 0).cumsum().to_numpy()
            at = 0
            while at < len(batch):
                # up to the document that fills the shard
                stop = int(np.searchsorted(lengths, (lengths[at - 1] if at else 0) + SHARD_BYTES - size)) + 1
                part = batch.iloc[at:stop]
                size += int(lengths[min(stop, len(batch)) - 1] - (lengths[at - 1] if at else 0))
                held.append(part)
                at = stop
                if size >= SHARD_BYTES:
                    yield pd.concat(held, ignore_index=True)
                    held, size = [], 0
        if held:
            yield pd.concat(held, ignore_index=True)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        resident()
        for shard in shards(batches):
            n_words, n_hit, items, spans = scanned(shard["text"].tolist(), one_by_one(blocks))
            if through:
                yield shard.assign(**{found: n_hit > 0})
                continue
            digest = [hashlib.sha256(",".join(x).encode()).hexdigest() for x in items]
            yield pd.DataFrame({"doc_id": shard["doc_id"], "n_words": n_words, "n_hit": n_hit, "n_items": [len(x) for x in items], "items_sha256": digest, "contaminated": n_hit > 0, "spans": [[{"start": a, "end": b} for a, b in x] for x in spans]})

    if through:
        rows, back = ids_as_text(docs, "doc_id")
        kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
        return back(rows.mapInPandas(run, kinds + f", `{found}` boolean"))
    rows, back = ids_as_text(docs.select("doc_id", "text"), "doc_id")
    return back(rows.mapInPandas(run, "doc_id string, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, spans array<struct<start: long, end: long>>"))


def without_spans(text: str, spans: list[tuple[int, int]]) -> str:
    """The text with its removal spans cut out."""
    data, out, at = text.encode("utf-8", "surrogatepass"), [], 0
    for start, end in spans:
        out.append(data[at:start])
        at = end
    return b"".join([*out, data[at:]]).decode("utf-8", "surrogatepass")


def op3_fm_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("spans")


ORACLE = r"""
WITH w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS words FROM documents
), q AS (
  SELECT coalesce(item_id::VARCHAR, '') AS item, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS words FROM benchmark
), phrases AS (
  SELECT DISTINCT item, least(len(words), 10) AS size, array_to_string(list_slice(words, k, k + least(len(words), 10) - 1), ' ') AS phrase
  FROM (SELECT item, words, unnest(range(1, greatest(len(words) - 9, 1) + 1)) AS k FROM q WHERE len(words) > 0)
), places AS (
  SELECT doc_id, k, size, array_to_string(list_slice(words, k, k + size - 1), ' ') AS phrase
  FROM (SELECT doc_id, words, size, unnest(range(1, len(words) - size + 2)) AS k FROM w, (SELECT DISTINCT size FROM phrases) WHERE len(words) >= size)
), found AS (SELECT doc_id, k, places.size, item FROM places JOIN phrases USING (phrase, size)),
hits AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + size)) AS p FROM (SELECT DISTINCT doc_id, k, size FROM found)) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS ids FROM (SELECT DISTINCT doc_id, item FROM found) GROUP BY doc_id)
SELECT doc_id, len(words)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN hits USING (doc_id) LEFT JOIN items USING (doc_id)
"""
