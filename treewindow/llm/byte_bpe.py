"""Byte-level BPE: encoding by a rank queue under a hierarchical bitmap, and decoding."""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from heapq import heappop, heappush
from itertools import chain

import pandas as pd
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import ids_as_text, resident, table

#: Distinct pre-tokens that a worker remembers in each of two generations; longer ones are encoded anew each time.
REMEMBERED, LONGEST_REMEMBERED = 450_000, 64


class ByteBpe:
    """ranks: merge rank of each token's bytes; pattern: what splits a text into pre-tokens."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.tokens = ranks, {i: t for t, i in ranks.items()}
        self.split = regex.compile(pattern).findall
        self.known: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}  # what was known when known was last full; what is met again moves up
        self.bytes = [ranks.get(bytes([b]), -1) for b in range(256)]
        self.two = {(t[0], t[1]): r for t, r in ranks.items() if len(t) == 2}
        self.low = [0] * ((max(ranks.values(), default=0) >> 8) + 1)
        self.bits = [1 << i for i in range(max(256, len(self.low)))]

    def encode_piece(self, piece: bytes) -> list[int]:
        """Token ids of one pre-token, of any length: each merge takes the lowest rank, leftmost first.

        The parts are a linked list. buckets hold the positions of each rank that a pair of parts has; a bit stands for
        each rank that has a bucket, and above it a bit for each word of 256 ranks. The next rank is found by
        find-first-set, level by level. An entry whose pair has changed since is skipped.
        """
        get = self.ranks.get
        if (whole := get(piece)) is not None:
            return [whole]
        n = len(piece)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        ids = list(map(self.bytes.__getitem__, piece))  # a merged part's id is the rank of its merge
        rank_at = list(map(self.two.get, zip(piece, piece[1:])))  # None: the part and the next one don't merge
        rank_at.append(None)
        buckets: dict[int, list[int]] = {}
        top, low, bits = 0, self.low, self.bits  # the lower level is all zero between pieces
        for i, rank in enumerate(rank_at):
            if rank is not None:
                if rank in buckets:
                    buckets[rank].append(i)
                else:
                    buckets[rank] = [i]
                    word = rank >> 8
                    low[word] |= bits[rank & 255]
                    top |= bits[word]
        while top:
            word = (top & -top).bit_length() - 1
            marks = low[word]
            rank = word << 8 | (marks & -marks).bit_length() - 1
            bucket = buckets[rank]
            if len(bucket) > 1:
                i = heappop(bucket)
            else:
                i = bucket[0]
                del buckets[rank]
                low[word] = marks = marks & (marks - 1)
                if not marks:
                    top &= top - 1
            if rank_at[i] != rank:
                continue
            j = after[i]
            after[i] = k = after[j]
            ids[i], rank_at[j], left = rank, None, before[i]
            if k < n:
                before[k] = i
                rank_at[i] = rank = get(piece[i : after[k]])
            else:
                rank_at[i] = rank = None
            while True:  # the pair with the part after, then the one with the part before
                if rank is not None:
                    if rank in buckets:
                        heappush(buckets[rank], i)
                    else:
                        buckets[rank] = [i]
                        word = rank >> 8
                        low[word] |= bits[rank & 255]
                        top |= bits[word]
                if left < 0 or i == left:
                    break
                i = left
                rank_at[i] = rank = get(piece[i:k])
        out, i = [], 0
        while i < n:
            out.append(ids[i])
            i = after[i]
        return out

    def encode(self, text: str) -> list[int]:
        known, pieces = self.known, self.split(text)
        if len(known) >= REMEMBERED:
            self.older, self.known = known, {}
            known = self.known
        found = list(map(known.get, pieces))
        if None in found:
            older = self.older
            for at, ids in enumerate(found):
                if ids is None:
                    piece = pieces[at]
                    ids = found[at] = known.get(piece) or older.get(piece) or tuple(self.encode_piece(piece.encode("utf-8", "surrogatepass")))
                    if len(piece) <= LONGEST_REMEMBERED:
                        known[piece] = ids
        return list(chain.from_iterable(found))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


def load_ranks(path: str) -> dict[bytes, int]:
    """A rank file: a token in base 64 and its rank on each line."""
    with open(path, "rb") as lines:
        return {base64.b64decode(t): int(r) for t, r in (line.split() for line in lines if line.strip())}


def encoded(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Encodes every whole text and decodes the ids again; one row per input row, in no order.

    Returns doc_id, n_tokens, ids_sha256 and decoded_sha256, and the ids themselves if with_ids. A null text is empty
    (no tokens); ids may be null or repeat; no rows in, no rows out. The vocabulary is read on the driver from path and
    broadcast: its size is that of the file, whatever the corpus; one that lacks some byte can't spell every text and is
    refused with a ValueError. No shuffle; a worker holds one Arrow batch and
    two generations of at most REMEMBERED short pre-tokens.
    """
    spark = docs.sparkSession
    ranks = load_ranks(path)
    if missing := [b for b in range(256) if bytes([b]) not in ranks]:
        raise ValueError(f"the vocabulary has no token for the bytes {missing[:8]}")
    shared = spark.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        # the model keeps its memory of pre-tokens from task to task, until the worker turns to another operator
        model = resident(f"byte-bpe {path} {pattern}", lambda: ByteBpe(shared.value, pattern))
        number = {i: str(i) for i in model.tokens}
        for batch in batches:
            counts, id_digests, text_digests, kept = [], [], [], []
            for text in batch["text"]:
                ids = model.encode(text) if text else []
                counts.append(len(ids))
                id_digests.append(hashlib.sha256(",".join(map(number.__getitem__, ids)).encode()).hexdigest())
                text_digests.append(hashlib.sha256(model.decode(ids)).hexdigest())
                if with_ids:
                    kept.append(ids)
            out = {"doc_id": batch["doc_id"], "n_tokens": counts, "ids_sha256": id_digests, "decoded_sha256": text_digests}
            yield pd.DataFrame(out | ({"ids": kept} if with_ids else {}))

    rows, back = ids_as_text(docs.selectExpr(f"`{id_col}` AS doc_id", f"`{text_col}` AS text"), "doc_id")
    return back(rows.mapInPandas(run, "doc_id string, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids))


def default_vocabulary() -> tuple[str, str]:
    from treewindow import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"), *default_vocabulary())
