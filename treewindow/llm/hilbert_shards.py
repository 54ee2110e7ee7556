"""Sharding: rows in the order of a Hilbert curve over quantised metadata, cut into runs."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import table, written

#: Sort buckets that hot cells are cut into, at most about; but a bucket holds BUCKET_ROWS rows at least.
BUCKETS, BUCKET_ROWS = 100_000, 1_000


def curve(bits: int, dims: int) -> list[int]:
    """For each cell, its place on the Hilbert curve; a cell is its coordinates side by side, the first one highest."""
    mask, out = (1 << bits) - 1, [0] * (1 << bits * dims)
    for cell in range(len(out)):
        x = [cell >> bits * (dims - 1 - i) & mask for i in range(dims)]
        q = 1 << (bits - 1)
        while q > 1:  # from coordinates to the transposed index: undo excess work, then Gray-encode
            for i in range(dims):
                if x[i] & q:
                    x[0] ^= q - 1
                else:
                    swap = (x[0] ^ x[i]) & (q - 1)
                    x[0] ^= swap
                    x[i] ^= swap
            q >>= 1
        for i in range(1, dims):
            x[i] ^= x[i - 1]
        flip, q = 0, 1 << (bits - 1)
        while q > 1:
            if x[-1] & q:
                flip ^= q - 1
            q >>= 1
        index = 0
        for b in range(bits - 1, -1, -1):
            for i in range(dims):
                index = index << 1 | ((x[i] ^ flip) >> b & 1)
        out[cell] = index
    return out


def by_hash(col: Column, bits: int) -> Column:
    """A string's coordinate: the first bits of its MD5; null as the empty string."""
    return F.shiftright(F.conv(F.substring(F.md5(F.coalesce(col.cast("string"), F.lit(""))), 1, 2), 16, 10).cast("int"), 8 - bits)


def by_magnitude(col: Column, bits: int) -> Column:
    """A count's coordinate: half powers of two from 2**6 on."""
    half = F.floor(2 * F.log2(F.greatest(col, F.lit(1)).cast("double"))) - 12
    return F.least(F.greatest(half, F.lit(0)), F.lit((1 << bits) - 1)).cast("int")


def hilbert_shards(docs: DataFrame, dims: Sequence[Column], bits: int = 4, shards: int = 40, law: str = "rows", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Puts every row into one of the shards, each a run of the Hilbert order of its coordinates.

    dims are integer columns of the given number of bits (at most 16 bits in all, so the curve's table has a proven
    bound of 65,536 rows). law "rows": counts differ by one at most; "bytes": the cut goes by the running sum of sizes.
    Returns doc_id, size, text_crc32, law, shard, slot, grown_shard, the curve index and the coordinates dim_0, dim_1, ...
    (zone_map() has each shard's range of them). Rows of one cell are ordered by
    the MD5 of the id, then id, size, checksum; a null id counts as the empty string there, a null text has no bytes
    (size 16); repeated rows take slots side by side; an empty table gives no rows.

    No global sort: rows are counted by cell, a hot cell is cut by the id's MD5 into buckets (100,000 at most, besides one a cell), and each row
    finds its place from its bucket's offset, so the largest sort stays small however hot a source is.
    """
    if bits * len(dims) > 16:
        raise ValueError("the curve's table is broadcast; use at most 16 bits in all")
    if law not in ("rows", "bytes"):
        raise ValueError("law is rows or bytes")
    spark = docs.sparkSession
    cell = F.lit(0)
    for d in dims:
        cell = cell * (1 << bits) + d
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + 16).alias("size"), F.crc32(text).alias("text_crc32"), cell.cast("int").alias("cell"))
    rows = written(rows.withColumn("mark", F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), 1, 6), 16, 10).cast("long")), "hilbert-rows")

    place = curve(bits, len(dims))
    # at most 65,536 cells
    counts = {r.cell: r["count"] for r in rows.groupBy("cell").count().collect()}
    held = max(BUCKET_ROWS, sum(counts.values()) // BUCKETS)
    cuts = spark.createDataFrame([(c, place[c], -(-n // held)) for c, n in counts.items()] or [(0, 0, 1)], "cell int, curve int, cuts long")
    rows = rows.join(F.broadcast(cuts), "cell").withColumn("part", F.floor(F.col("mark") * F.col("cuts") / (1 << 24)))
    # at most BUCKETS and a row for each cell
    buckets = rows.groupBy("curve", "part").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes")).collect()
    at = total = 0
    starts = []
    for b in sorted(buckets, key=lambda b: (b.curve, b.part)):
        starts.append((b.curve, b.part, at, total))
        at, total = at + b.n, total + b["bytes"]
    where = spark.createDataFrame(starts or [(0, 0, 0, 0)], "curve int, part long, first long, before long")
    order = Window.partitionBy("curve", "part").orderBy("mark", "doc_id", "size", "text_crc32")
    rows = rows.join(F.broadcast(where), ["curve", "part"]).withColumn("rank", F.col("first") + F.row_number().over(order) - 1)
    if law == "rows":
        shard = F.floor(F.col("rank") * shards / max(at, 1)).cast("int") if at * shards < 2**52 else (F.col("rank").cast("decimal(38,0)") * shards / at).cast("int")
        slot = F.col("rank") - F.ceil(F.col("shard").cast("long") * at / shards)
    else:
        run = F.col("before") + F.coalesce(F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        rows = rows.withColumn("run", run)
        shard = F.least(F.floor(F.col("run") * shards / max(total, 1)), F.lit(shards - 1)).cast("int")
        firsts = rows.groupBy(shard.alias("shard")).agg(F.min("rank").alias("lead"))
        rows = rows.withColumn("shard", shard).join(F.broadcast(firsts), "shard")
        slot = F.col("rank") - F.col("lead")
    return rows.withColumn("shard", shard).select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", slot.cast("long").alias("slot"), F.lit(None).cast(T.IntegerType()).alias("grown_shard"), "curve", *[F.shiftright("cell", bits * (len(dims) - 1 - i)).bitwiseAND(F.lit((1 << bits) - 1)).alias(f"dim_{i}") for i in range(len(dims))])


def zone_map(placed: DataFrame) -> DataFrame:
    """Of each shard: its rows and the least and greatest of each coordinate, what a reader prunes files by."""
    dims = [c for c in placed.columns if c.startswith("dim_")]
    return placed.groupBy("shard").agg(F.count(F.lit(1)).alias("n"), *[f(c).alias(f"{c}_{name}") for c in dims for name, f in (("min", F.min), ("max", F.max))])


def shards_to_read(zones: DataFrame, ranges: dict[str, tuple[int, int]]) -> DataFrame:
    """The shards whose ranges meet those asked for, each first to last; the others hold no such row."""
    for c, (first, last) in ranges.items():
        zones = zones.filter((F.col(f"{c}_min") <= last) & (F.col(f"{c}_max") >= first))
    return zones.select("shard")


def document_dims(bits: int = 4) -> list[Column]:
    """Language, source and text size, the coordinates of documents."""
    return [by_hash(F.col("lang"), bits), by_hash(F.col("source"), bits), by_magnitude(F.coalesce(F.octet_length("text"), F.lit(0)), bits)]


def op1_hilbert_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hilbert_shards(table(spark, sf_dir, "documents"), document_dims())
