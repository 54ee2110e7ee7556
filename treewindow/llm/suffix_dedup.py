"""Suffix-array dedup: bytes covered by a 400-byte string that starts twice in the corpus are removed.

Every 400-byte window names an anchor, its least hashed 64-byte gram (the leftmost of equals). Equal windows have equal
anchors, so windows need only be compared among the fragments (runs of windows that share one anchor occurrence) of one
anchor. Fragments of anchors that occur once are done with; equal fragments (by two digests, with the anchor) are one.
The rest meet by anchor in shards, where external induced sorting carries the common prefixes that show which windows
occur twice. Fragments of an anchor that has more bytes than a shard are taken apart instead, and their windows meet by
two digests of their bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import resident, table, written
from .induced_sort import blocks, repeated, room
from .text import joined, mixed, prefix_sums, range_hashes

WIDTH, GRAM = 400, 64
#: Bits of a place in the keys that choose anchors.
PLACE_BITS = 24
#: Bytes of one vectorised step over texts, of one suffix array (twice as many at most), and of a task's fragments.
STEP_BYTES, SHARD_BYTES, TASK_BYTES = 1 << 20, 4 << 20, 16 << 20


def sliding_least(key: np.ndarray, width: int) -> np.ndarray:
    """The least of each width values in a row, by prefix and suffix minima of blocks."""
    n = len(key)
    blocks = -(-n // width)
    padded = np.full(blocks * width, np.iinfo(np.int64).max)
    padded[:n] = key
    square = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(square, axis=1).ravel()
    back = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - width + 1], ahead[width - 1 : n])


def least_grams(gram: np.ndarray) -> np.ndarray:
    """Of each window, the place of its gram with the least hash, the leftmost of equals.

    Hashes stand above the places in one key, always with as many bits, so equal windows choose alike whatever else the
    step holds.
    """
    span, reach = WIDTH - GRAM + 1, 1 << PLACE_BITS - 1
    least = np.empty(len(gram) - span + 1, np.int64)
    for at in range(0, len(least), reach):
        part = gram[at : at + reach + span - 1]
        key = (part >> np.uint64(PLACE_BITS + 1)).view(np.int64) << PLACE_BITS | np.arange(len(part))
        least[at : at + reach] = (sliding_least(key, span) & ((1 << PLACE_BITS) - 1)) + at
    return least


def fragments(texts: list[str | None]) -> tuple[np.ndarray, ...]:
    """Of all texts: text, first and last window start of each fragment, its anchor's hash and its own."""
    data, starts = joined(texts)
    size = np.diff(starts) - 1
    if not len(data) or size.max(initial=0) < WIDTH:
        none = np.zeros(0, np.int64)
        return none, none, none, none, none
    sums = prefix_sums(data)
    at = np.arange(max(len(data) - GRAM + 1, 0))
    gram = range_hashes(sums, at, at + GRAM)
    least = least_grams(gram)
    doc = np.repeat(np.arange(len(texts)), np.maximum(size - WIDTH + 1, 0))
    lead = np.cumsum(np.concatenate([[0], np.maximum(size - WIDTH + 1, 0)]))
    window = np.arange(len(doc)) - lead[doc] + starts[doc]
    anchor = least[window]
    new = np.flatnonzero(np.concatenate([[True], (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])]))
    last = np.append(new[1:], len(doc)) - 1
    first, final, of = window[new], window[last], doc[new]
    # the anchor's place belongs to the fragment: equal fragments have equal anchors
    own = mixed(range_hashes(sums, first, final + WIDTH) ^ mixed((anchor[new] - first).astype(np.uint64)))
    return of, first - starts[of], final - starts[of], gram[anchor[new]].view(np.int64), own.view(np.int64)


def steps(batch: pd.DataFrame) -> Iterator[pd.DataFrame]:
    size = batch["text"].map(lambda t: len(t) if isinstance(t, str) else 0).to_numpy()
    cut = np.cumsum(size) // STEP_BYTES
    for c in np.unique(cut):
        yield batch[cut == c]


def twice(data: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Of each byte place, whether the WIDTH bytes from it lie in one fragment and stand elsewhere in the shard too.

    bounds: where fragments start, and the end. Fragments are parted by a symbol below all bytes.
    """
    text, out = room(len(data) + len(bounds), np.int16), room(len(data), bool)
    text[:] = 1
    text[-1] = 0
    for lo, hi in blocks(len(data)):
        text[parted(lo, hi, bounds)] = data[lo:hi].astype(np.int16) + 2
    flag = repeated(text, 258, 2, WIDTH)
    for lo, hi in blocks(len(data)):
        out[lo:hi] = flag[parted(lo, hi, bounds)]
    return out


def parted(lo: int, hi: int, bounds: np.ndarray) -> np.ndarray:
    """Places of bytes lo to hi where a symbol stands behind each fragment."""
    at = np.arange(lo, hi)
    return at + np.searchsorted(bounds, at, "right") - 1


def window_keys(parts: list[bytes]) -> tuple[np.ndarray, ...]:
    """Of all windows of the fragments: fragment, place in it, and two digests of the bytes, independent of each other."""
    data, bounds = np.frombuffer(b"".join(parts), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in parts])])
    count = np.diff(bounds) - WIDTH + 1
    of = np.repeat(np.arange(len(parts)), count)
    place = np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count)
    start = bounds[of] + place
    h1, h2 = (range_hashes(prefix_sums(x), start, start + WIDTH).view(np.int64) for x in (data, 255 - data))
    return of, place, h1, h2


def keys(text: Column) -> list[Column]:
    """Two 64-bit hashes of a text, independent of each other."""
    return [F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(7), text).alias("k2")]


#: Bits at most of the sets that likely() tries rows against, and bits for each key below that.
SET_BITS, KEY_BITS = 1 << 26, 16


def likely(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """Rows whose k1 may be among the wanted ones: a set of bits is broadcast, so that texts no one asks for stay out of
    the join's shuffle. All rows that are wanted pass; some others do, which the join drops."""
    spark, keys = rows.sparkSession, wanted.select("k1").distinct()
    bits = min(SET_BITS, max(1 << 10, 1 << (KEY_BITS * keys.count()).bit_length()))
    slot = f"pmod(k1, {bits}L)"
    found = keys.groupBy(F.expr(f"{slot} div 64").alias("id")).agg(F.expr(f"bit_or(shiftleft(1L, cast({slot} % 64 AS int)))").alias("word"))
    every = spark.range(bits // 64).join(found, "id", "left").select(F.struct("id", F.coalesce("word", F.lit(0).cast("long")).alias("word")).alias("w"))
    one = every.agg(F.array_sort(F.collect_list("w")).alias("w")).select(F.transform("w", lambda w: w["word"]).alias("words"))
    return rows.join(F.broadcast(one), F.expr(f"getbit(words[cast({slot} div 64 AS int)], cast({slot} % 64 AS int)) = 1"), "left_semi")


def anchor_table(docs: DataFrame) -> DataFrame:
    """A row for each fragment of each document: anchor, fragment, text keys, first and last window start."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        resident()
        for batch in batches:
            for part in steps(batch):
                of, first, last, anchor, own = fragments(part["text"].tolist())
                yield pd.DataFrame({"anchor": anchor, "own": own, "k1": part["k1"].to_numpy()[of], "k2": part["k2"].to_numpy()[of], "first": first.astype(np.int32), "last": last.astype(np.int32)})

    return docs.mapInPandas(run, "anchor long, own long, k1 long, k2 long, first int, last int")


def suffix_dedup(docs: DataFrame) -> DataFrame:
    """Removes each byte covered by a 400-byte string that also starts anywhere else, in the same document or another.

    Returns doc_id, n_bytes, n_removed, n_spans, kept_sha256, one row per input row. Texts are UTF-8 bytes, null is empty;
    matches never cross documents and are judged on the input. Repeated rows are copies of each other; null ids pass; an
    empty table gives no rows.

    Copies of a text are one text in all that follows (they are removed whole, if 400 bytes long). Hot groups: equal
    fragments are counted by partial aggregation before they meet, so a passage that a third of all documents hold sends
    its inner fragments once; the fragments at its edges, all different, share one anchor but are dealt out by window, in
    rows that Spark sorts and spills. No task holds an anchor of more than SHARD_BYTES.
    """
    # the digest of the text as it is, for texts that lose nothing
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select("doc_id", *keys(text), F.octet_length(text).cast("long").alias("n_bytes"), F.sha2(text, 256).alias("whole"))
    count = docs.count()
    once = written(keyed.groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "texts", count)
    whole_texts = docs.select("doc_id", *keys(text), text.alias("text"))
    anchors = anchor_table(whole_texts.select("k1", "k2", "text"))
    seen = written(anchors.groupBy("anchor", "own", "k1", "k2", "first", "last").agg(F.count(F.lit(1)).alias("times")).drop("times"), "fragments")
    one = F.struct("k1", "k2", "first", "last")
    by_own = seen.groupBy("anchor", "own").agg(F.count(F.lit(1)).alias("times"), F.min(one).alias("one"))
    by_own = written(by_own, "fragments-distinct", 4 * count)
    many = by_own.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds")).filter("kinds > 1").select("anchor")
    asked = by_own.join(many, "anchor").select("anchor", "times", "one.*")
    asked = written(asked, "fragments-asked", 4 * count)

    weight = F.sum(F.col("last") - F.col("first") + WIDTH)
    heavy = written(asked.groupBy("anchor").agg(weight.alias("weight")).filter(F.col("weight") > SHARD_BYTES).select("anchor"), "anchors-heavy", count)
    light = asked.join(heavy, "anchor", "left_anti")
    total = asked.agg(weight).first()[0] or 0

    def texts(asked: DataFrame) -> DataFrame:
        wanted = asked.groupBy("k1", "k2").agg(F.collect_list(F.struct("anchor", "times", "first", "last")).alias("asked")).join(once, ["k1", "k2"])
        return likely(whole_texts, asked).join(wanted, ["k1", "k2"]).filter("doc_id <=> rep").select("k1", "k2", "text", "asked")

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for k1, k2, own, wants in zip(batch["k1"], batch["k2"], batch["text"], batch["asked"], strict=True):
                data = own.encode("utf-8", "surrogatepass")
                for at in range(0, len(wants), 2_000):
                    rows = [(w["anchor"], k1, k2, w["first"], w["times"] > 1, data[w["first"] : w["last"] + WIDTH]) for w in wants[at : at + 2_000]]
                    yield pd.DataFrame(rows, columns=["anchor", "k1", "k2", "first", "known", "bytes"])

    def windows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows, parts, size = [], [], 0
        for batch in batches:
            for k1, k2, own, wants in zip(batch["k1"], batch["k2"], batch["text"], batch["asked"], strict=True):
                data = own.encode("utf-8", "surrogatepass")
                for w in wants:
                    rows.append((w["anchor"], k1, k2, w["first"], w["times"] > 1))
                    parts.append(data[w["first"] : w["last"] + WIDTH])
                    size += len(parts[-1])
                    if size >= STEP_BYTES:
                        yield apart(rows, parts)
                        rows, parts, size = [], [], 0
        if rows:
            yield apart(rows, parts)

    def apart(rows: list[tuple], parts: list[bytes]) -> pd.DataFrame:
        of, place, h1, h2 = window_keys(parts)
        out = pd.DataFrame(rows, columns=["anchor", "k1", "k2", "at", "known"]).iloc[of]
        return out.assign(at=(out["at"].to_numpy() + place).astype(np.int32), h1=h1, h2=h2)

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        size = 0
        for batch in batches:
            batch = batch.assign(size=batch["bytes"].map(len))
            # whole anchors up to SHARD_BYTES make a shard
            anchor = batch["anchor"].to_numpy()
            for part in np.split(np.arange(len(batch)), np.flatnonzero(anchor[1:] != anchor[:-1]) + 1) if len(batch) else []:
                rows = batch.iloc[part]
                if size >= SHARD_BYTES and held[-1]["anchor"].iloc[-1] != rows["anchor"].iloc[0]:
                    yield found(pd.concat(held, ignore_index=True))
                    held, size = [], 0
                held.append(rows)
                size += int(rows["size"].sum())
        if held:
            yield found(pd.concat(held, ignore_index=True))

    def found(rows: pd.DataFrame) -> pd.DataFrame:
        """Of fragments not known to repeat whole, the windows that stand elsewhere."""
        rows = rows.drop_duplicates(["k1", "k2", "first"])
        data = np.frombuffer(b"".join(rows["bytes"]), np.uint8)
        bounds = np.concatenate([[0], np.cumsum(rows["size"].to_numpy())])
        flag = twice(data, bounds)
        known = np.repeat(rows["known"].to_numpy(bool), rows["size"].to_numpy())
        flag &= ~known
        edge = np.zeros(len(flag) + 1, bool)
        edge[bounds] = True
        opens = np.flatnonzero(flag & (edge[:-1] | ~np.concatenate([[False], flag[:-1]])))
        closes = np.flatnonzero(flag & (edge[1:] | ~np.concatenate([flag[1:], [False]])))
        of = np.searchsorted(bounds, opens, "right") - 1
        shift = rows["first"].to_numpy()[of] - bounds[of]
        return pd.DataFrame({"k1": rows["k1"].to_numpy()[of], "k2": rows["k2"].to_numpy()[of], "first": (opens + shift).astype(np.int32), "last": (closes + shift).astype(np.int32)})

    shards = max(12, total // TASK_BYTES + 1)
    pieces = texts(light).mapInPandas(cut, "anchor long, k1 long, k2 long, first int, known boolean, bytes binary")
    partly = pieces.repartition(shards, "anchor").sortWithinPartitions("anchor").mapInPandas(search, "k1 long, k2 long, first int, last int")
    whole = seen.join(by_own.filter("times > 1").select("anchor", "own"), ["anchor", "own"]).select("k1", "k2", "first", "last")
    if not heavy.isEmpty():
        single = texts(asked.join(heavy, "anchor", "left_semi")).mapInPandas(windows, "anchor long, k1 long, k2 long, at int, known boolean, h1 long, h2 long")
        met = single.withColumn("times", F.count(F.lit(1)).over(Window.partitionBy("anchor", "h1", "h2"))).filter("times > 1 AND NOT known")
        partly = partly.unionByName(met.select("k1", "k2", F.col("at").alias("first"), F.col("at").alias("last")))
    hits = written(whole.unionByName(partly), "windows-twice", 4 * count)

    # texts without copies that lose something
    single = once.filter("copies = 1")
    runs = hits.groupBy("k1", "k2").agg(F.collect_list(F.struct("first", "last")).alias("runs")).join(single, ["k1", "k2"])
    lossy = likely(whole_texts, runs).join(runs, ["k1", "k2"]).filter("doc_id <=> rep").select("k1", "k2", "text", "runs")

    def kept(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for k1, k2, own, spans in zip(batch["k1"], batch["k2"], batch["text"], batch["runs"], strict=True):
                data = own.encode("utf-8", "surrogatepass")
                gone, n, at, digest = 0, 0, 0, hashlib.sha256()
                end = 0
                for first, last in sorted((s["first"], s["last"]) for s in spans):
                    if first > end or not n:
                        digest.update(data[end:first])
                        n, at = n + 1, first
                        gone += last + WIDTH - first
                    else:
                        gone += max(0, last + WIDTH - end)
                    end = max(end, last + WIDTH)
                digest.update(data[end:])
                out.append((k1, k2, gone, n, digest.hexdigest()))
            yield pd.DataFrame(out, columns=["k1", "k2", "gone", "spans", "kept"])

    lost = lossy.mapInPandas(kept, "k1 long, k2 long, gone long, spans long, kept string").dropDuplicates(["k1", "k2"])
    status = written(once.filter("copies > 1").select("k1", "k2", "copies").join(lost, ["k1", "k2"], "full"), "texts-status", count)
    rows = keyed.join(status, ["k1", "k2"], "left")
    copied = F.col("copies").isNotNull() & (F.col("n_bytes") >= WIDTH)
    return rows.select(
        "doc_id",
        "n_bytes",
        F.when(copied, F.col("n_bytes")).otherwise(F.coalesce("gone", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copied, F.lit(1)).otherwise(F.coalesce("spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(copied, F.lit(hashlib.sha256(b"").hexdigest())).otherwise(F.coalesce("kept", "whole")).alias("kept_sha256"),
    )


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup(table(spark, sf_dir, "documents"))


#: Windows are compared by a hash of their bytes, in hexadecimal digits, cut from stretches of 256 windows.
ORACLE = f"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
c AS (SELECT doc_id, b, h[2 * b + 1 : 2 * (b + {WIDTH + 255})] AS g FROM (SELECT doc_id, h, unnest(range(0, greatest(len(h) // 2 - {WIDTH - 1}, 0), 256)) AS b FROM d)),
w AS (SELECT doc_id, b + i AS i, hash(g[2 * i + 1 : 2 * (i + {WIDTH})]) AS x FROM (SELECT doc_id, b, g, unnest(range(0, len(g) // 2 - {WIDTH - 1})) AS i FROM c)),
hit AS (SELECT doc_id, i FROM w WHERE x IN (SELECT x FROM w GROUP BY x HAVING count(*) > 1)),
marked AS (SELECT doc_id, i, CASE WHEN i - lag(i) OVER o > {WIDTH} OR lag(i) OVER o IS NULL THEN 1 ELSE 0 END AS first FROM hit WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
runs AS (SELECT doc_id, min(i) AS a, max(i) + {WIDTH} AS b FROM (SELECT *, sum(first) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM marked) GROUP BY doc_id, run),
pieces AS (SELECT doc_id, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS start, a AS stop FROM runs UNION ALL SELECT doc_id, max(b), NULL FROM runs GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(h[2 * start + 1 : 2 * coalesce(stop, len(h) // 2)], '' ORDER BY start) AS h FROM pieces JOIN d USING (doc_id) GROUP BY doc_id),
lost AS (SELECT doc_id, sum(b - a)::BIGINT AS n, count(*) AS spans FROM runs GROUP BY doc_id)
SELECT doc_id, (len(d.h) // 2)::BIGINT AS n_bytes, coalesce(n, 0)::BIGINT AS n_removed, coalesce(spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept.h, d.h))) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id) LEFT JOIN lost USING (doc_id)
"""
