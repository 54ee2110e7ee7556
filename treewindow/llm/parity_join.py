"""N-gram Jaccard join: parity sketches of shingle sets, pigeonhole-joined lane by lane in size bands, then verified.

A set of n shingles is XORed into a sketch of B lanes of 64 bits: each shingle flips the bits of its hash in the one lane
that the hash picks. Two sketches differ in at most as many lanes as the symmetric difference of the sets has members.
Jaccard similarity 4/5 allows a difference of a quarter of the smaller set, D, which touches at most D lanes. So at least
(non-empty lanes of A - D) of A's lanes stand in B's sketch too; that is A's need, and the same holds for B. Lanes of two sets are counted pair by
pair; lanes of more are crowded. A pair is asked for if its own lanes reach the need of both, less their crowded ones.
Sets with as many crowded lanes as they need (families of near copies) are first linked to one member of each lane;
then only members of a lane that are still in different components are asked for.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import ids_as_text, resident, table, written
from .components import components
from .text import SPACE_BYTES, joined, lowered, mixed, prefix_sums, range_hashes, runs

#: Similarity as a fraction.
NUM, DEN = 4, 5
#: Lane entries that one task of the join holds, about.
TASK_LANES = 400_000
#: Bits of the sketch that stands for a whole set, and members of a crowded lane that one task compares at once, about.
SKETCH_BITS, CHUNK = 2_048, 2_048
#: Text bytes that one vectorised step holds, about.
STEP_BYTES = 1 << 20
_WEIGHTS = mixed(np.arange(101, 106, dtype=np.uint64)) | np.uint64(1)


def band_edges(top: int = 1 << 40) -> np.ndarray:
    """Bands of set sizes: the first one, below 4, allows no difference at all."""
    edges = [0, 4]
    while edges[-1] < top:
        edges.append(max(edges[-1] + 3, edges[-1] * 8 // 5))
    return np.array(edges)


EDGES = band_edges()


def lanes_of(changes: int) -> int:
    """Lanes of which a set of four times the changes needs three tenths, about: it fills nine tenths of them."""
    return changes * 8 // 5 + 16 if changes else 0


#: Of each band: the difference that its largest set allows, and the lanes of its sketches.
ALLOWED = (EDGES[1:] - 1) // 4
LANES = np.array([lanes_of(int(d)) for d in ALLOWED])


def shingle_sets(texts: list[str | None], k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all texts, text by text in ascending order, and where each text's start."""
    data, starts = joined(texts)
    data = lowered(data)
    inside = ~SPACE_BYTES[data]
    inside[starts[1:] - 1] = False
    begin, end = runs(inside)
    bounds = np.searchsorted(begin, starts)
    words = range_hashes(prefix_sums(data), begin, end)
    count = np.diff(bounds)
    doc = np.repeat(np.arange(len(texts)), count)
    full = np.flatnonzero(np.arange(len(words)) + k <= np.repeat(bounds[1:], count))
    value = np.zeros(len(full), np.uint64)
    for j in range(k):
        value += words[full + j] * _WEIGHTS[j]
    value, of = mixed(value), doc[full]
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        sums = np.zeros(len(short), np.uint64)
        for j in range(k - 1):
            has = count[short] > j
            sums[has] += words[bounds[short[has]] + j] * _WEIGHTS[j]
        value = np.concatenate([value, mixed(sums ^ count[short].astype(np.uint64))])
        of = np.concatenate([of, short])
    order = np.lexsort((value, of))
    value, of = value[order], of[order]
    new = np.ones(len(value), bool)
    new[1:] = (value[1:] != value[:-1]) | (of[1:] != of[:-1])
    value, of = value[new], of[new]
    return value, np.searchsorted(of, np.arange(len(texts) + 1))


def set_keys(value: np.ndarray, bounds: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Two digests of each set, independent of each other; the first one leaves its lowest bit free."""
    out = []
    for s in (seed * 2 + 1, seed * 2 + 2):
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mixed(value ^ mixed(np.array([s], np.uint64))))])
        out.append(mixed(sums[bounds[1:]] - sums[bounds[:-1]] + np.diff(bounds).astype(np.uint64)).view(np.int64))
    return out[0] & ~np.int64(1), out[1]


def bit_sketches(value: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Of each set, a row of bytes: each member flips one bit. Rows differ in no more bits than the sets in members."""
    of = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    bit = (mixed(value + np.uint64(99)) % np.uint64(SKETCH_BITS)).astype(np.int64)
    odd = np.bincount(of * SKETCH_BITS + bit, minlength=(len(bounds) - 1) * SKETCH_BITS) & 1
    return np.packbits(odd.astype(bool).reshape(-1, SKETCH_BITS), axis=1)


def may_link(n: np.ndarray, bits: np.ndarray, m: np.ndarray, others: np.ndarray) -> np.ndarray:
    """Of sets with sizes n and sketches (rows of words), which may be similar to which others; no similar pair is lost."""
    out = np.zeros((len(n), len(m)), bool)
    for i in range(len(n)):
        near = np.flatnonzero((np.minimum(n[i], m) * DEN >= np.maximum(n[i], m) * NUM))
        apart = np.bitwise_count(others[near] ^ bits[i]).sum(1)
        out[i, near] = apart * (NUM + DEN) <= (n[i] + m[near]) * (DEN - NUM)
    return out


def sketches(value: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, ...]:
    """Non-empty lanes of all sets: set and lane key; and of each sketch: its set and need.

    A set has a sketch for its own band, and one for the band below if a set there can be similar to it.
    """
    n = np.diff(bounds)
    band = np.searchsorted(EDGES, n, "right") - 1
    down = (band > 1) & (n * NUM <= (EDGES[band] - 1) * DEN)
    sets, schemes = np.concatenate([np.flatnonzero(ALLOWED[band] > 0), np.flatnonzero(down)]), None
    schemes = np.concatenate([band[ALLOWED[band] > 0], band[down] - 1])
    size = n[sets]
    owner = np.repeat(np.arange(len(sets)), size)
    total = np.cumsum(size)
    h = value[np.arange(len(owner)) + np.repeat(bounds[sets] - (total - size), size)]
    h = mixed(h + mixed(schemes.astype(np.uint64) + np.uint64(7))[owner])
    width = LANES[schemes]
    lane = ((h >> np.uint64(32)) * width.astype(np.uint64)[owner] >> np.uint64(32)).astype(np.int64)
    first = np.concatenate([[0], np.cumsum(width)])
    slot = first[owner] + lane
    order = np.argsort(slot, kind="stable")
    slot, bits = slot[order], mixed(h[order])
    lead = np.flatnonzero(np.concatenate([[True], slot[1:] != slot[:-1]])) if len(slot) else np.zeros(0, np.int64)
    word = np.bitwise_xor.reduceat(bits, lead) if len(lead) else bits
    slot = slot[lead]
    owner = np.searchsorted(first, slot, "right") - 1
    filled = np.bincount(owner, minlength=len(sets))
    need = filled - size // 4
    key = mixed(word + mixed((slot - first[owner]).astype(np.uint64) << np.uint64(20) | schemes[owner].astype(np.uint64)))
    thin = np.flatnonzero(need <= 0)  # sketches that promise no lane share one of their band
    if len(thin):
        owner = np.concatenate([owner, thin])
        key = np.concatenate([key, mixed(schemes[thin].astype(np.uint64) + np.uint64(1 << 40))])
    return sets[owner], key, owner, need


def steps(batch: pd.DataFrame) -> Iterator[pd.DataFrame]:
    """The batch in pieces of about STEP_BYTES of text; a longer text is a piece of its own."""
    size = batch["text"].map(lambda t: len(t) if isinstance(t, str) else 0).to_numpy()
    cut = np.cumsum(size) // STEP_BYTES
    for c in np.unique(cut):
        yield batch[cut == c]


def set_table(docs: DataFrame, seed: int) -> DataFrame:
    """doc_id, n, k1, k2 and bit sketch of each document."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        resident()
        for batch in batches:
            for part in steps(batch):
                value, bounds = shingle_sets(part["text"].tolist())
                k1, k2 = set_keys(value, bounds, seed)
                yield pd.DataFrame({"doc_id": part["doc_id"].to_numpy(), "n": np.diff(bounds), "k1": k1, "k2": k2, "bits": [x.tobytes() for x in bit_sketches(value, bounds)]})

    rows, back = ids_as_text(docs.select("doc_id", "text"), "doc_id")
    return back(rows.mapInPandas(run, "doc_id string, n long, k1 long, k2 long, bits binary"))


def lane_buckets(docs: DataFrame, seed: int, buckets: int) -> DataFrame:
    """The lanes of all sets, packed by bucket of their keys: arrays of keys and of sketches side by side.

    A sketch is named by its set's digest, its lowest bit telling which of the set's two it is. Its need travels once,
    in a row without keys. Copies within a piece are one set already here, before the shuffle.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        resident()
        for batch in batches:
            for part in steps(batch):
                value, bounds = shingle_sets(part["text"].tolist())
                k1, _ = set_keys(value, bounds, seed)
                keep = np.zeros(len(k1), bool)
                keep[np.unique(k1, return_index=True)[1]] = True
                n = np.where(keep, np.diff(bounds), 0)
                value = value[np.repeat(keep, np.diff(bounds))]
                bounds = np.concatenate([[0], np.cumsum(n)])
                sets, key, owner, need = sketches(value, bounds)
                if not len(key):
                    continue
                of = np.zeros(len(need), np.int64)
                of[owner] = sets
                second = np.ones(len(need), np.int64)
                second[np.unique(of, return_index=True)[1]] = 0  # a set's own band stands first
                name = k1[of] & ~np.int64(1) | second
                bucket = ((key >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)
                order = np.argsort(bucket, kind="stable")
                bucket, key, owner = bucket[order], key[order], owner[order]
                lead = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
                ends = np.append(lead[1:], len(bucket))
                low = np.ascontiguousarray(key.view(np.uint8).reshape(-1, 8)[:, :5])
                names = name[owner]
                used = np.unique(owner)
                cut = list(zip(lead, ends, strict=True))
                yield pd.DataFrame(
                    {
                        "bucket": np.append(bucket[lead], abs(int(name[0])) % buckets),
                        "keys": [low[a:b].tobytes() for a, b in cut] + [b""],
                        "names": [names[a:b].tobytes() for a, b in cut] + [name[used].tobytes()],
                        "needs": [b""] * len(cut) + [need[used].tobytes()],
                    }
                )

    return docs.select("text").mapInPandas(run, "bucket long, keys binary, names binary, needs binary")


def met(packed: DataFrame, buckets: int, tasks: int) -> DataFrame:
    """What lanes tell. kind 0: sketches a and b are alone in n lanes; 1: a is the smallest sketch of n crowded lanes
    that b is in; 2: sketch b is one of n in crowded lane a; 3: sketch a needs n lanes."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[tuple] = []
        now = None
        for batch in batches:
            for row in batch.itertuples(index=False):
                if row.bucket != now and held:
                    yield from bucket_met(now, held)
                    held = []
                now = row.bucket
                held.append((row.keys, row.names, row.needs))
        if held:
            yield from bucket_met(now, held)

    def bucket_met(bucket: int, rows: list[tuple]) -> Iterator[pd.DataFrame]:
        for _, names, needs in rows:
            if needs:
                yield pd.DataFrame({"kind": 3, "a": np.frombuffer(names, np.int64), "b": 0, "n": np.frombuffer(needs, np.int64)})
        raw = np.frombuffer(b"".join(r[0] for r in rows), np.uint8).reshape(-1, 5)
        key = np.zeros((len(raw), 8), np.uint8)
        key[:, :5] = raw
        key = key.view(np.uint64).ravel()
        name = np.frombuffer(b"".join(r[1] for r in rows if not r[2]), np.int64)
        order = np.argsort(key, kind="stable")
        lead = np.flatnonzero(np.concatenate([[True], np.diff(key[order]) != 0])) if len(key) else np.zeros(0, np.int64)
        size = np.diff(np.append(lead, len(key)))
        order = order[np.repeat(size > 1, size)]  # a lane of one sketch tells nothing
        key, name = key[order], name[order]
        order = np.lexsort((name, key))
        key, name = key[order], name[order]
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (name[1:] != name[:-1])
        key, name = key[new], name[new]
        lead = np.flatnonzero(np.concatenate([[True], np.diff(key) != 0])) if len(key) else np.zeros(0, np.int64)
        size = np.diff(np.append(lead, len(key)))
        share, first = np.repeat(size, size), np.repeat(name[lead], size)
        for kind, which in ((0, share == 2), (1, share > 2)):
            at = np.flatnonzero(which & (first != name))
            pair, n = np.unique(np.stack([first[at], name[at]], 1), axis=0, return_counts=True)
            yield pd.DataFrame({"kind": kind, "a": pair[:, 0], "b": pair[:, 1], "n": n})
        at = np.flatnonzero(share > 2)
        yield pd.DataFrame({"kind": 2, "a": mixed(key[at] + mixed(np.array([bucket], np.uint64))).view(np.int64), "b": name[at], "n": share[at]})

    return packed.repartition(tasks, "bucket").sortWithinPartitions("bucket").mapInPandas(run, "kind int, a long, b long, n long")


def needed_bits(nodes: DataFrame, bits: int = 1 << 26) -> dict[int, bytes]:
    """A bitmap of hashed ids, of fixed size (8 MB) whatever the number of ids."""
    at = F.pmod(F.xxhash64("doc_id"), F.lit(bits))
    rows = nodes.select(F.bitmap_bucket_number(at).alias("part"), F.bitmap_bit_position(at).alias("bit")).groupBy("part").agg(F.bitmap_construct_agg("bit").alias("bits")).collect()
    return {r.part: bytes(r.bits) for r in rows}


def only_needed(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """doc_id and text of the rows whose id is among nodes; the bitmap keeps most others out of the shuffle."""
    bits = 1 << 26
    found = docs.sparkSession.sparkContext.broadcast(needed_bits(nodes, bits))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = sorted(found.value)
        bitmap = np.frombuffer(b"".join(found.value[k] for k in parts), np.uint8).reshape(len(parts), -1)
        for batch in batches:
            part, bit = batch["part"].to_numpy(), batch["bit"].to_numpy()
            row = np.searchsorted(parts, part)
            row[row == len(parts)] = 0
            keep = (np.array(parts)[row] == part) & (bitmap[row, bit >> 3] >> (bit & 7).astype(np.uint8) & 1 > 0) if parts else np.zeros(len(part), bool)
            yield batch.loc[keep, ["doc_id", "text"]]

    at = F.pmod(F.xxhash64("doc_id"), F.lit(bits))
    rows = docs.select("doc_id", "text", F.bitmap_bucket_number(at).alias("part"), F.bitmap_bit_position(at).alias("bit"))
    rows, back = ids_as_text(rows, "doc_id")
    return back(rows.mapInPandas(run, "doc_id string, text string")).join(nodes, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])


def verified(pairs: DataFrame, docs: DataFrame, per_task: int = 48) -> DataFrame:
    """Of pairs a, b of document ids, those whose sets have 100 * intersection >= 80 * union.

    Each pair's b travels to a; a popular a is copied for every per_task partners, so no group grows beyond that.
    """
    nodes = pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b")).distinct()
    heads = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / per_task).cast("int").alias("cuts"))
    spread = pairs.join(heads, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("cuts")).cast("int").alias("cut"), F.lit(False).alias("head"), F.col("b").alias("doc_id"))
    copies = heads.select("a", F.col("a").alias("b"), F.explode(F.sequence(F.lit(0), F.col("cuts") - 1)).alias("cut"), F.lit(True).alias("head"), F.col("a").alias("doc_id"))
    rows = copies.unionByName(spread).join(only_needed(docs, nodes), "doc_id").select("a", "b", "cut", "head", "text")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        heads: list[np.ndarray] = []
        group = None
        for batch in batches:
            out_a, out_b = [], []
            for part in steps(batch):
                value, bounds = shingle_sets(part["text"].tolist())
                for i, (a, b, first) in enumerate(zip(part["a"].tolist(), part["b"].tolist(), part["head"].tolist(), strict=True)):
                    own = value[bounds[i] : bounds[i + 1]]
                    if first:
                        now = a, int(part["cut"].iloc[i])
                        heads = [*heads, own.copy()] if now == group else [own.copy()]
                        group = now
                        continue
                    for head in heads:  # several where an id has several texts
                        if not len(head) or not len(own):
                            continue
                        at = np.searchsorted(head, own)
                        at[at == len(head)] = 0
                        both = int((head[at] == own).sum())
                        if 100 * both >= 80 * (len(head) + len(own) - both):
                            out_a.append(a)
                            out_b.append(b)
                            break
            yield pd.DataFrame({"a": out_a, "b": out_b}, dtype="int64")

    return rows.repartition(F.col("a"), F.col("cut")).sortWithinPartitions("a", "cut", F.desc("head")).mapInPandas(run, "a long, b long")


def words(bits: pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(bits), np.uint64).reshape(len(bits), -1)


def near_pairs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Pairs whose sketches allow a link."""
    for batch in batches:
        n, m = batch["n"].to_numpy(), batch["m"].to_numpy()
        apart = np.bitwise_count(words(batch["bits"]) ^ words(batch["others"])).sum(1)
        keep = (apart * (NUM + DEN) <= (n + m) * (DEN - NUM)) & (np.minimum(n, m) * DEN >= np.maximum(n, m) * NUM)
        yield batch.loc[keep, ["a", "b"]]


def within_lanes(rows: DataFrame) -> DataFrame:
    """Of the members of each lane (lane, members, node, label, n, bits), pairs of different labels whose sketches allow
    a link. A lane of many members is cut into chunks, and each two chunks meet in a group of their own."""
    cuts = F.ceil(F.col("members") / CHUNK).cast("int")
    chunk = F.pmod(F.xxhash64("node"), cuts).cast("int")
    pair = F.struct(F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"))
    spread = rows.withColumn("chunk", chunk).withColumn("other", F.explode(F.sequence(F.lit(0), cuts - 1)))
    spread = spread.select("lane", pair.alias("pair"), "chunk", "node", "label", "n", "bits")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        now = None
        for batch in batches:
            pair = pd.json_normalize(batch["pair"].tolist()) if len(batch) else pd.DataFrame({"i": [], "j": []})
            batch = batch.drop(columns="pair").assign(i=pair["i"].to_numpy(), j=pair["j"].to_numpy())
            for key, part in batch.groupby(["lane", "i", "j"], sort=False):
                if key != now and held:
                    yield met_in(pd.concat(held, ignore_index=True))
                    held = []
                now = key
                held.append(part)
        if held:
            yield met_in(pd.concat(held, ignore_index=True))

    def met_in(group: pd.DataFrame) -> pd.DataFrame:
        node, label, n, bits = group["node"].to_numpy(), group["label"].to_numpy(), group["n"].to_numpy(), words(group["bits"])
        out = []
        for at in range(0, len(node), 256):
            ok = may_link(n[at : at + 256], bits[at : at + 256], n, bits) & (label[at : at + 256, None] < label[None, :])
            x, y = np.nonzero(ok)
            out.append(np.stack([node[at + x], node[y]], 1))
        pairs = np.concatenate(out) if out else np.zeros((0, 2), np.int64)
        return pd.DataFrame({"a": pairs.min(1, initial=2**62), "b": pairs.max(1, initial=-(2**62))})

    return spread.repartition("lane", "pair").sortWithinPartitions("lane", "pair").mapInPandas(run, "a long, b long")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """Links documents whose sets of distinct five-word shingles have Jaccard similarity 0.8 or more.

    Returns doc_id, n_shingles, component_id (the smallest id reachable by links, itself included), one row per input
    row. Words are split by ASCII white space, A-Z in lower case; a text of fewer than five words is one shingle. A null
    text or one without words is empty and linked with nothing; repeated rows and equal sets share a component, as do the
    rows of one id whatever their texts, each of which links it; a row with a null id takes no part in links of different sets; an empty table gives no rows. ids are integers.
    """
    seed, count = 0, docs.count()
    while True:
        sets = written(set_table(docs, seed), "shingle-sets", count)
        nodes = sets.filter("n > 0").groupBy("k1").agg(F.min("doc_id").alias("node"), F.min("k2").alias("k2"), F.max("k2").alias("k2_top"), F.min("n").alias("n"), F.max("n").alias("n_top"), F.any_value("bits").alias("bits"))
        nodes = written(nodes, "shingle-nodes", count)
        if nodes.filter("k2 <> k2_top OR n <> n_top").isEmpty():
            break
        seed += 1  # two sets with one 64-bit digest: digest anew
    total = nodes.agg(F.sum("n")).first()[0] or 0
    tasks = max(12, -(-total // 2 // TASK_LANES))
    buckets = 2 * tasks
    found = written(met(lane_buckets(docs, seed, buckets), buckets, tasks), "lanes-met", 10 * count)
    whole = lambda c: F.col(c).bitwiseAND(F.lit(-2))  # noqa: E731  a set, from either of its sketches
    name = nodes.filter("node IS NOT NULL").select(whole("k1").alias("set"), "node")

    # what each sketch needs besides its crowded lanes
    crowded = found.filter("kind = 2").groupBy("b").agg(F.count(F.lit(1)).alias("hot"))
    needs = found.filter("kind = 3").groupBy("a").agg(F.max("n").alias("need")).join(crowded.withColumnRenamed("b", "a"), "a", "left")
    needs = written(needs.select(F.col("a").alias("sketch"), "need", (F.col("need") - F.coalesce("hot", F.lit(0))).alias("left")), "sketch-needs", 2 * count)

    def named(pairs: DataFrame) -> DataFrame:
        """Pairs of sketches as pairs of document ids."""
        sets = pairs.select(whole("a").alias("sa"), whole("b").alias("sb")).filter("sa <> sb").distinct()
        both = sets.join(name.toDF("sa", "na"), "sa").join(name.toDF("sb", "nb"), "sb")
        return both.select(F.least("na", "nb").alias("a"), F.greatest("na", "nb").alias("b")).distinct()

    def with_needs(pairs: DataFrame) -> DataFrame:
        return pairs.join(needs.toDF("a", "need_a", "left_a"), "a").join(needs.toDF("b", "need_b", "left_b"), "b")

    alone = with_needs(found.filter("kind = 0").groupBy("a", "b").agg(F.sum("n").alias("n"))).filter("n >= left_a AND n >= left_b")
    star = with_needs(found.filter("kind = 1").groupBy("a", "b").agg(F.sum("n").alias("n"))).filter("left_b <= 0 AND left_a <= 0 AND 3 * n >= least(need_a, need_b)")
    asked = written(named(alone.select("a", "b").union(star.select("a", "b"))), "links-asked", 2 * count)
    links = written(verified(asked, docs), "links", 2 * count)
    label = components(links)

    # Crowded lanes of sketches that have too few others. Two that share as many lanes as they need also share one
    # outside the (need - 1) most crowded lanes of either: of the lanes they share, the least crowded one.
    heavy = needs.filter("left <= 0").select(F.col("sketch").alias("b"), "need")
    crowding = Window.partitionBy("b").orderBy(F.desc("n"), "a")
    lanes = found.filter("kind = 2").join(heavy, "b").withColumn("place", F.row_number().over(crowding)).filter(F.col("place") >= F.col("need"))
    lanes = lanes.select(F.col("a").alias("lane"), whole("b").alias("set")).join(name, "set").select("lane", "node")
    lanes = written(lanes, "lanes-crowded", 10 * count)
    size_of = nodes.select("node", "n", "bits")
    for turn in (1, 2, 0):
        rest = lanes.join(label.toDF("node", "label"), "node", "left").withColumn("label", F.coalesce("label", "node"))
        several = rest.groupBy("lane").agg(F.min("label").alias("x"), F.max("label").alias("y"), F.count(F.lit(1)).alias("members"), F.min_by(F.struct("node", "label"), F.xxhash64("node", "lane", F.lit(turn))).alias("m")).filter("x <> y")
        rest = rest.join(several.select("lane", "m", "members"), "lane")
        if turn:  # one member of each lane, another one every time, with those of other components
            star = rest.filter("label <> m.label").select(F.least("node", "m.node").alias("a"), F.greatest("node", "m.node").alias("b")).distinct()
            sized = star.join(size_of.toDF("a", "n", "bits"), "a").join(size_of.toDF("b", "m", "others"), "b")
            more = sized.mapInPandas(near_pairs, "a long, b long")
        else:  # at last, all that are in different components still
            more = within_lanes(rest.join(size_of, "node"))
        more = written(more.distinct().join(asked, ["a", "b"], "left_anti"), "links-asked", 2 * count)
        if more.isEmpty():
            continue
        asked = written(asked.unionByName(more), "links-asked", 2 * count)
        new = written(verified(more, docs), "links", 2 * count)
        if not new.isEmpty():
            links = written(links.unionByName(new), "links", 2 * count)
            label = components(links)
    ids = nodes.filter("node IS NOT NULL").select("k1", "node").join(label.withColumnRenamed("id", "node"), "node", "left").select("k1", F.coalesce("label", "node").alias("component"))
    return sets.join(written(ids, "set-components", count), "k1", "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.coalesce("component", "doc_id")).otherwise(F.col("doc_id")).alias("component_id"))


def op6_parity_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents
), g AS (
  SELECT DISTINCT doc_id, array_to_string(words[k : k + 4], ' ') AS gram FROM (SELECT doc_id, words, unnest(range(1, greatest(len(words) - 3, 2))) AS k FROM w WHERE len(words) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
links AS (
  SELECT x.doc_id AS a, y.doc_id AS b FROM g x JOIN g y USING (gram) JOIN n p ON p.doc_id = x.doc_id JOIN n q ON q.doc_id = y.doc_id
  WHERE x.doc_id <> y.doc_id GROUP BY x.doc_id, y.doc_id, p.n, q.n HAVING 100 * count(*) >= 80 * (p.n + q.n - count(*))
), reach(a, b) AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(c.c, w.doc_id)) AS component_id
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT a AS doc_id, min(b) AS c FROM reach GROUP BY a) c USING (doc_id)
"""
