"""Counts of all strings of n characters of a text, in whole arrays: rows of a text are never made for each place.

The most frequent strings of several windows are found exactly in two passes. The first one counts all strings by bucket
of a hash; a bucket's count bounds the count of each string in it. The second one counts the strings of the buckets that
can matter. frequent_buckets() says which these are once a least count is known.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Buckets of the first pass, blocks of them that are added up as one row, and characters hashed at once.
BUCKETS, BLOCKS, PIECE = 1 << 20, 64, 1 << 20
#: Different strings that a task holds before it hands on their counts.
HELD = 200_000
_MUL, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def pieces(texts: Iterable[str | None], n: int, size: int = PIECE) -> Iterator[list[str]]:
    """Texts in lists of about so many characters; a long one in parts that overlap by n - 1, so each place is in one."""
    held, chars = [], 0
    for text in texts:
        for at in range(0, len(text or "") - n + 1, size):
            held.append(text[at : at + size + n - 1])
            chars += len(held[-1])
            if chars >= size:
                yield held
                held, chars = [], 0
    if held:
        yield held


def places(parts: list[str], n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code points of the parts (each of n or more), where a string of n begins, and its 64-bit hash."""
    codes = np.frombuffer("".join(parts).encode("utf-32-le", "surrogatepass"), np.uint32)
    m = len(codes) - n + 1
    h = np.zeros(m, np.uint64)
    for j in range(n):
        h *= _MUL
        h += codes[j : j + m]
    h ^= h >> np.uint64(32)
    h *= _MIX
    h ^= h >> np.uint64(29)
    begins = np.ones(m, bool)
    ends = np.cumsum([len(p) for p in parts])[:-1]
    for j in range(1, n):  # strings that would go on into the next part
        begins[ends - j] = False
    at = np.flatnonzero(begins)
    return codes, at, h[at]


def bucket_of(h: np.ndarray, buckets: int = BUCKETS) -> np.ndarray:
    return (h >> np.uint64(65 - buckets.bit_length())).astype(np.int64)


def strings(codes: np.ndarray, at: np.ndarray, n: int) -> list[str]:
    whole = codes[at[:, None] + np.arange(n)].tobytes().decode("utf-32-le", "surrogatepass")
    return [whole[i : i + n] for i in range(0, len(whole), n)]


def distinct(codes: np.ndarray, at: np.ndarray, h: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """A place and the count of each hash."""
    order = np.argsort(h, kind="stable")
    s = h[order]
    first = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]])) if len(s) else np.zeros(0, np.int64)
    return at[order[first]], np.diff(np.append(first, len(s)))


def exact_counts(codes: np.ndarray, at: np.ndarray, h: np.ndarray, n: int) -> Counter:
    """Counts of strings; hashes only bring equal ones together, and are checked."""
    rep, count = distinct(codes, at, h, n)
    own = np.repeat(rep, count)
    at = at[np.argsort(h, kind="stable")]
    for j in range(n):
        if (codes[at + j] != codes[own + j]).any():
            return Counter(strings(codes, at, n))
    return Counter(dict(zip(strings(codes, rep, n), count.tolist(), strict=True)))


def bucket_counts(rows: DataFrame, spans: Sequence[tuple[int, int]], n: int, buckets: int = BUCKETS) -> np.ndarray:
    """rows: split, text. Of each window, how many strings of n characters each bucket has. Splits that are in the same
    windows are counted as one; what comes to the driver is one array of this size for each window."""
    blocks = min(BLOCKS, buckets)
    spans = [tuple(s) for s in spans]

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        found: dict[tuple[int, ...], np.ndarray] = {}
        for batch in batches:
            for split, texts in batch.groupby("split", sort=False)["text"]:
                live = tuple(i for i, (lo, hi) in enumerate(spans) if lo <= split < hi)
                if not live:
                    continue
                own = found.setdefault(live, np.zeros(buckets, np.int64))
                for parts in pieces(texts, n):
                    own += np.bincount(bucket_of(places(parts, n)[2], buckets), minlength=buckets)
        for live, own in found.items():
            part = own.reshape(blocks, -1)
            yield pd.DataFrame({"live": [list(live)] * blocks, "block": range(blocks), "counts": [x.tobytes() for x in part]})

    def add(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros((len(spans), buckets // blocks), np.int64)
        for live, counts in zip(group["live"], group["counts"], strict=True):
            total[list(live)] += np.frombuffer(counts, np.int64)
        return pd.DataFrame({"block": [key[0]], "counts": [total.tobytes()]})

    parts = rows.select("split", "text").mapInPandas(count, "live array<int>, block int, counts binary")
    out = np.zeros((len(spans), blocks, buckets // blocks), np.int64)
    for r in parts.groupBy("block").applyInPandas(add, "block int, counts binary").collect():
        out[:, r["block"]] = np.frombuffer(r["counts"], np.int64).reshape(len(spans), -1)
    return out.reshape(len(spans), buckets)


def frequent_buckets(counts: np.ndarray, floors: Sequence[int]) -> np.ndarray:
    """Which buckets may hold a string that a window has so many times or more."""
    return (counts >= np.maximum(np.asarray(floors, np.int64), 1)[:, None]).any(0)


def counted(rows: DataFrame, wanted: np.ndarray, n: int) -> DataFrame:
    """split, gram, times: counts of all strings of the wanted buckets, several rows for a string."""
    shared, buckets = rows.sparkSession.sparkContext.broadcast(np.packbits(wanted)), len(wanted)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        mask = np.unpackbits(shared.value)[:buckets].astype(bool)
        held: dict[int, Counter] = {}

        def out() -> Iterator[pd.DataFrame]:
            for split, c in held.items():
                grams = list(c)
                for i in range(0, len(grams), 50_000):
                    yield pd.DataFrame({"split": split, "gram": grams[i : i + 50_000], "times": [c[g] for g in grams[i : i + 50_000]]})
            held.clear()

        for batch in batches:
            for split, texts in batch.groupby("split", sort=False)["text"]:
                for parts in pieces(texts, n):
                    codes, at, h = places(parts, n)
                    asked = mask[bucket_of(h, buckets)]
                    held.setdefault(int(split), Counter()).update(exact_counts(codes, at[asked], h[asked], n))
                    if sum(map(len, held.values())) > HELD:
                        yield from out()
        yield from out()

    return rows.select("split", "text").mapInPandas(run, "split long, gram string, times long")


def cut_to(grams: dict[str, int], k: int) -> tuple[dict[str, int], int]:
    """The k largest counters, less the largest one that goes, and that one: what any string may have lost."""
    if len(grams) <= k:
        return grams, 0
    lost = int(np.partition(np.fromiter(grams.values(), np.int64, len(grams)), len(grams) - k - 1)[len(grams) - k - 1])
    return {g: c - lost for g, c in grams.items() if c > lost}, lost


def summaries(rows: DataFrame, n: int, k: int) -> DataFrame:
    """split, grams, counts, lost: summaries of k counters for each split of a task. A string's true count lies between
    its counter (0 if it has none) and that plus lost. A task cuts its own to k at the end, and holds eight times as many
    before. In a piece, equal hashes count as equal strings."""
    local = 8 * k

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[int, tuple[Counter, int]] = {}
        for batch in batches:
            for split, texts in batch.groupby("split", sort=False)["text"]:
                for parts in pieces(texts, n, 4 * PIECE):
                    codes, at, h = places(parts, n)
                    rep, count = distinct(codes, at, h, n)
                    lost = 0
                    if len(rep) > local:
                        lost = int(np.partition(count, len(rep) - local - 1)[len(rep) - local - 1])
                        rep, count = rep[count > lost], count[count > lost] - lost
                    c, before = held.get(int(split), (Counter(), 0))
                    c.update(dict(zip(strings(codes, rep, n), count.tolist(), strict=True)))
                    c, more = cut_to(c, local)
                    held[int(split)] = Counter(c), before + lost + more
        for split, (c, lost) in held.items():
            kept, more = cut_to(c, k)
            yield pd.DataFrame({"split": [split], "grams": [list(kept)], "counts": [list(kept.values())], "lost": [lost + more]})

    return rows.select("split", "text").mapInPandas(run, "split long, grams array<string>, counts array<long>, lost long")


def merged_summary(group: pd.DataFrame, k: int) -> dict:
    total: Counter = Counter()
    for grams, counts in zip(group["grams"], group["counts"], strict=True):
        total.update(dict(zip(grams, map(int, counts), strict=True)))
    kept, lost = cut_to(total, k)
    return {"grams": list(kept), "counts": list(kept.values()), "lost": int(group["lost"].sum()) + lost}


def with_texts(rows: DataFrame, n: int) -> DataFrame:
    """Rows that have a string of n characters, and a split."""
    return rows.filter(F.col("split").isNotNull() & (F.length("text") >= n)).select("split", "text")
