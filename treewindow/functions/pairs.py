"""Counts of pairs of words that stand close together, in whole arrays: a state is all pairs of a hash bucket, packed.

A packed state holds, of each pair, the numbers of its two words and its count. Common words have the same numbers in all
states; the others are numbered in each state, which holds them once. Buckets go by a hash of a word that isn't common, if
the pair has one, so that such a word is in few states; pairs of two common words are dealt by both. Equal pairs are told
by their words, not by hashes, and which words count as common changes the size of states only, not the counts.
"""

from __future__ import annotations

import ctypes
import itertools
import struct
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .algebra import ROWS, BlackBox

#: Bytes of text that are counted at once, bytes of text for each bucket, and pairs that are unpacked at once.
PIECE, BUCKET_BYTES, UNPACKED = 16 << 20, 8 << 20, 100_000
#: Packed bytes after which freed memory is given back.
GIVEN_BACK = 8 << 20
#: Common words at most, and texts that they are taken from.
COMMON, COMMON_TEXTS = 1 << 17, 5_000
_MUL, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


_handled = [0]


def _give_back(handled: int = GIVEN_BACK) -> None:
    """Memory of arrays that are gone goes back to the system, where the C library can, each time so many packed bytes
    have been handled: a worker that is kept for later tasks would hold it besides theirs."""
    _handled[0] += handled
    if _handled[0] < GIVEN_BACK:
        return
    _handled[0] = 0
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def _planes(values: np.ndarray) -> tuple[int, bytes]:
    """How many bytes the greatest value needs, and the lowest bytes of all values first, then the next ones: high bytes
    are mostly 0."""
    width = max(1, (int(values.max(initial=0)).bit_length() + 7) // 8)
    own = np.ascontiguousarray(values, np.int64).view(np.uint8).reshape(-1, 8)
    out = np.empty((width, len(values)), np.uint8)
    for i in range(width):
        out[i] = own[:, i]
    return width, out.tobytes()


def _values(data: memoryview, width: int) -> np.ndarray:
    own = np.frombuffer(data, np.uint8).reshape(width, -1)
    out = np.zeros((own.shape[1], 8), np.uint8)
    for i in range(width):
        out[:, i] = own[i]
    return out.reshape(-1).view(np.int64)


def packed(common: int, words: pa.StringArray, a: np.ndarray, b: np.ndarray, n: np.ndarray) -> bytes:
    """Pairs in the order of a, then of b: numbers of common words, or behind those places in words; and counts."""
    offsets = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1]
    chars = memoryview(words.buffers()[2] or b"")[offsets[0] : offsets[-1]]
    ahead = np.diff(a, prepend=0)
    steps = np.where(ahead > 0, b, np.diff(b, prepend=0))  # b starts anew behind each a
    planes = [_planes(x) for x in (np.diff(offsets), ahead, steps, n)]
    raw = b"".join([planes[0][1], chars, *[x for _, x in planes[1:]]])
    return struct.pack("<qqqq4B", common, len(words), len(chars), len(a), *[w for w, _ in planes]) + pa.Codec("zstd", 1).compress(raw, asbytes=True)


def unpacked(data: bytes) -> tuple[int, pa.StringArray, np.ndarray, np.ndarray, np.ndarray]:
    common, words, chars, pairs, *widths = struct.unpack("<qqqq4B", data[:36])
    at = np.cumsum([0, widths[0] * words, chars, *[w * pairs for w in widths[1:]]])
    raw = memoryview(pa.Codec("zstd").decompress(data[36:], int(at[-1]), asbytes=True))
    part = [raw[lo:hi] for lo, hi in zip(at, at[1:], strict=False)]
    offsets = np.concatenate([[0], np.cumsum(_values(part[0], widths[0]))]).astype(np.int32)
    ahead, steps, n = (_values(x, w) for x, w in zip(part[2:], widths[1:], strict=True))
    b = np.cumsum(steps)
    first = np.flatnonzero(np.concatenate([[True], ahead[1:] > 0])) if pairs else np.zeros(0, np.int64)
    b -= np.repeat(b[first] - steps[first], np.diff(np.append(first, pairs)))
    return common, pa.StringArray.from_buffers(words, pa.py_buffer(offsets), pa.py_buffer(part[1])), np.cumsum(ahead), b, n


def added(states: Sequence[bytes]) -> bytes:
    """One state of several: counts of equal pairs are added up."""
    if len(states) == 1:
        return states[0]
    parts = [unpacked(s) for s in states]
    common = parts[0][0]
    words = pa.concat_arrays([p[1] for p in parts]).dictionary_encode()
    place = common + words.indices.to_numpy().astype(np.int64)
    first = np.cumsum([0, *[len(p[1]) for p in parts]])
    codes = []
    for (_, own, a, b, _), at in zip(parts, first, strict=False):
        numbers = np.concatenate([np.arange(common), place[at : at + len(own)]])
        codes.append(numbers[a] << 32 | numbers[b])
    code = np.concatenate(codes)
    n = np.concatenate([p[4] for p in parts])
    order = np.argsort(code)
    code = code[order]
    new = np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1]]))
    code = code[new]
    return packed(common, words.dictionary, code >> 32, code & 0xFFFFFFFF, np.add.reduceat(n[order], new))


def of_windows(states: Sequence[bytes], windows: Sequence[Sequence[int]], n_windows: int) -> tuple[pa.StringArray, np.ndarray, np.ndarray, np.ndarray]:
    """Words, a, b, and the counts in each window, of states that are each in some windows: one sort for all windows."""
    parts = [unpacked(s) for s in states]
    common = parts[0][0]
    words = pa.concat_arrays([p[1] for p in parts]).dictionary_encode()
    place = common + words.indices.to_numpy().astype(np.int64)
    first = np.cumsum([0, *[len(p[1]) for p in parts]])
    ends = np.cumsum([0, *[len(p[2]) for p in parts]])
    code, count = np.empty(ends[-1], np.int64), []
    for i, (_, own, a, b, n) in enumerate(parts):
        numbers = np.concatenate([np.arange(common), place[first[i] : first[i] + len(own)]])
        code[ends[i] : ends[i + 1]] = numbers[a] << 32 | numbers[b]
        count.append(n.astype(np.int32) if n.max(initial=0) < 1 << 31 else n)
        parts[i] = None  # arrays of all windows are large: none stays that isn't needed
    order = np.argsort(code)
    code = code[order]
    new = np.concatenate([[True], code[1:] != code[:-1]])[: len(code)]
    at = np.empty(len(code), np.int32)
    at[order] = np.cumsum(new, dtype=np.int32) - 1
    del order
    code = code[new]
    out = np.zeros((n_windows, len(code)), np.int64)
    for i, n in enumerate(count):
        for w in windows[i]:
            out[w, at[ends[i] : ends[i + 1]]] += n  # a state has each pair once
    return words.dictionary, code >> 32, code & 0xFFFFFFFF, out


def close_pairs(texts: pa.Array, distance: int) -> tuple[pa.StringArray, np.ndarray, np.ndarray]:
    """The words of the texts; each pair of a word and one up to so many places after it, as a code, once; its count."""
    lists = pc.ascii_split_whitespace(texts.drop_null())
    doc = np.repeat(np.arange(len(lists), dtype=np.int32), lists.value_lengths().to_numpy(zero_copy_only=False))
    tokens = lists.flatten()
    del lists
    real = pc.greater(pc.binary_length(tokens), 0)
    tokens, doc = tokens.filter(real).dictionary_encode(), doc[real.to_numpy(zero_copy_only=False)]
    at, words = tokens.indices.to_numpy().astype(np.int64), tokens.dictionary
    del tokens, real
    codes = [np.zeros(0, np.int64)]
    for d in range(1, min(distance, len(at) - 1) + 1):
        codes.append((at[:-d] << 32 | at[d:])[doc[d:] == doc[:-d]])
    del at, doc
    code = np.concatenate(codes)
    del codes
    code.sort()
    new = np.flatnonzero(np.concatenate([[len(code) > 0], code[1:] != code[:-1]]))
    return words, code[new], np.diff(np.append(new, len(code)))


def dealt(words: pa.StringArray, code: np.ndarray, n: np.ndarray, buckets: int, common: pa.StringArray) -> Iterator[tuple[int, bytes]]:
    """Each bucket that has pairs, and its state."""
    h = pd.util.hash_array(words.to_numpy(zero_copy_only=False).astype(object), categorize=False) * _MUL
    number = pc.fill_null(pc.index_in(words, common), -1).to_numpy(zero_copy_only=False).astype(np.int32)
    a, b, rare = (code >> 32).astype(np.int32), code.astype(np.int32), number < 0
    del code  # arrays of a piece's pairs are large: none stays that isn't needed
    mixed, at = h[a], np.flatnonzero(~rare[a])
    first, second = mixed[at], h[b[at]]
    mixed[at] = np.where(rare[b[at]], second, (first ^ first >> np.uint64(29)) * _MIX + second)
    del at, first, second
    mixed ^= mixed >> np.uint64(31)
    mixed *= _MUL
    mixed >>= np.uint64(33)
    mixed %= np.uint64(buckets)
    bucket = mixed.astype(np.uint16 if buckets <= 1 << 16 else np.int64)
    del mixed
    order = np.argsort(bucket, kind="stable")
    bucket, a, b, n = bucket[order], a[order], b[order], n[order]
    del order
    # the words of each bucket that aren't common, in one sorted list for all: the work doesn't grow with the buckets
    sides = [number[a], number[b]]
    held = [np.flatnonzero(side < 0) for side in sides]
    own = [bucket[at].astype(np.int64) << 32 | of[at] for at, of in zip(held, (a, b), strict=True)]
    del a, b
    both = np.sort(np.concatenate(own))
    both = both[np.flatnonzero(np.concatenate([[True], both[1:] != both[:-1]]))] if len(both) else both
    first = np.searchsorted(both, np.arange(buckets + 1) << 32)
    for side, at, x in zip(sides, held, own, strict=True):
        side[at] = len(common) + np.searchsorted(both, x) - first[bucket[at]]
    del held, own
    pair = sides[0].astype(np.int64) << 32 | sides[1]
    del sides
    bounds = np.searchsorted(bucket, np.arange(buckets + 1))
    for k in np.flatnonzero(np.diff(bounds)):
        lo, hi = bounds[k], bounds[k + 1]
        turn = np.argsort(pair[lo:hi])
        some = pair[lo:hi][turn]
        yield int(k), packed(len(common), words.take(pa.array(both[first[k] : first[k + 1]] & 0xFFFFFFFF)), some >> 32, some & 0xFFFFFFFF, n[lo:hi][turn])


def common_words(rows: DataFrame) -> list[str]:
    """Words that some of the texts have most often, most frequent first."""
    words = rows.sample(min(1.0, COMMON_TEXTS / max(rows.count(), 1)), 1).select(F.explode(F.split("text", r"\s+")).alias("w"))
    found = words.filter("w <> ''").groupBy("w").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    return [r.w for r in found.orderBy(F.desc("n"), "w").limit(COMMON).collect()]


def even_labels(spark: SparkSession, buckets: int, parts: int) -> list[int]:
    """Numbers for the buckets, of which Spark's hash deals as many as can be to each of the parts."""
    of: list[list[int]] = [[] for _ in range(parts)]
    for lo in itertools.count(0, 16 * (buckets + parts)):
        for r in spark.range(lo, lo + 16 * (buckets + parts)).select(F.col("id").cast("int").alias("id")).select("id", F.expr(f"pmod(hash(id), {parts})").alias("part")).collect():
            of[r.part].append(r.id)
        if min(map(len, of)) >= -(-buckets // parts):
            return [some[i] for i in range(-(-buckets // parts)) for some in of][:buckets]


def counted(rows: DataFrame, distance: int, labels: Sequence[int], common: Broadcast) -> DataFrame:
    """split, bucket, pairs: states of the texts of each split, several for a bucket; labels: what buckets are called."""
    buckets = len(labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[pa.Array]] = {}
        size, shared = 0, pa.array(common.value, pa.string())

        def out() -> Iterator[pa.RecordBatch]:
            for split, parts in held.items():
                found = list(dealt(*close_pairs(pa.concat_arrays(parts), distance), buckets, shared))
                parts.clear()
                for i in range(0, len(found), 256):
                    some = found[i : i + 256]
                    yield pa.RecordBatch.from_arrays([pa.array([split] * len(some), pa.int64()), pa.array([labels[k] for k, _ in some], pa.int32()), pa.array([s for _, s in some], pa.binary()), pa.array([1] * len(some), pa.int64())], ["split", "bucket", "pairs", ROWS])
            held.clear()

        for batch in batches:
            splits, texts = batch.column("split").to_numpy(), batch.column("text")
            sizes = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
            cut = (size + np.cumsum(sizes, dtype=np.int64)) // PIECE
            new = np.flatnonzero(np.concatenate([[True], (splits[1:] != splits[:-1]) | (cut[1:] != cut[:-1])])) if len(cut) else []
            for lo, hi in zip(new, [*new[1:], len(cut)], strict=True):
                if size + int(sizes[lo:hi].sum()) > PIECE and size:
                    yield from out()
                    size = 0
                held.setdefault(int(splits[lo]), []).append(texts.slice(lo, hi - lo))
                size += int(sizes[lo:hi].sum())
        yield from out()
        _give_back()

    return rows.filter("split IS NOT NULL").select("split", "text").mapInArrow(run, f"split long, bucket int, pairs binary, {ROWS} long")


class PairCounts(BlackBox):
    """How often pairs of words stand close together: lifts rows of split and text; its keys are the buckets.

    parts: leaves are dealt by bucket alone, into so many parts, as a memo that is bucketed by it asks for, and as many
    buckets to each. They stay as they were counted, several rows for a bucket: the nodes above merge all of them.
    """

    def __init__(self, distance: int, buckets: int, common: Broadcast, parts: int | None = None):
        super().__init__({}, {}, {"pairs": F.col("pairs")}, label=f"pairs by steps {distance} {buckets} {parts}", merge_fn=merged_states, schema="pairs binary")
        self.distance, self.common, self.parts, self.whole_leaves = distance, common, parts, parts is None
        self.labels = even_labels(SparkSession.active(), buckets, parts) if parts else range(buckets)

    def lifted(self, rows: DataFrame, by: Sequence[str]) -> DataFrame:
        states = counted(rows, self.distance, self.labels, self.common)
        return states.repartition(self.parts, "bucket") if self.parts else self.merged(states, by)


def merged_states(group: pd.DataFrame) -> dict:
    states = group["pairs"].tolist()
    state = added(states)
    _give_back(sum(map(len, states)))
    return {"pairs": state}


def as_rows(states: DataFrame, common: Broadcast) -> DataFrame:
    """a, b, n, slide_id of states under "pairs"."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared = pa.array(common.value, pa.string())
        for batch in batches:
            for slide, data in zip(batch.column("slide_id").to_pylist(), batch.column("pairs"), strict=True):
                _, words, a, b, n = unpacked(data.as_py())
                words = pa.concat_arrays([shared, words])
                for i in range(0, len(a), UNPACKED):
                    part = slice(i, i + UNPACKED)
                    yield pa.RecordBatch.from_arrays([words.take(pa.array(a[part])), words.take(pa.array(b[part])), pa.array(n[part]), pa.array(np.full(len(a[part]), slide, np.int32))], ["a", "b", "n", "slide_id"])
                del words, a, b, n
                _give_back(len(data.as_py()))

    return states.select("slide_id", "pairs").mapInArrow(run, "a string, b string, n long, slide_id int")


def as_rows_of_windows(states: DataFrame, windows: dict[str, list[int]], n_windows: int, common: Broadcast) -> DataFrame:
    """a, b, n, slide_id of windows, from the states of the nodes that they are merged from; windows: those of each node.

    All windows of a bucket are merged at once, and what comes from Python is each pair once with its count in every
    window, so that windows that overlap don't send the same words again.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nodes, data = [], []
        for batch in batches:
            nodes += batch.column("node").to_pylist()
            data += batch.column("pairs").to_pylist()
        shared, size = pa.array(common.value, pa.string()), sum(map(len, data))
        words, a, b, n = of_windows(data, [windows[x] for x in nodes], n_windows)
        data.clear()
        words = pa.concat_arrays([shared, words])
        for i in range(0, len(a), UNPACKED):
            part = slice(i, i + UNPACKED)
            yield pa.RecordBatch.from_arrays([words.take(pa.array(a[part])), words.take(pa.array(b[part])), *[pa.array(x[part]) for x in n]], names)
        del words, a, b, n
        _give_back(size)

    counts = [f"n{i}" for i in range(n_windows)]
    names = ["a", "b", *counts]
    rows = states.select("bucket", "node", "pairs").groupBy("bucket").applyInArrow(run, "a string, b string, " + ", ".join(f"{c} long" for c in counts))
    each = F.expr(f"stack({n_windows}, {', '.join(f'{c}, {i}' for i, c in enumerate(counts))}) AS (n, slide_id)")
    return rows.select("a", "b", each).filter("n > 0")
