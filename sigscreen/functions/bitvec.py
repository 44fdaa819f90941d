"""Bit vectors as tables: sparse ``(part, pos)`` rows, or bitmaps of 32,768 bits ``(part, bucket, bitmap)``."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

MAX_BROADCAST_BITS = 1 << 33  # 1 GB
COLLECT_BITS = 1 << 28


def set_bits(items: DataFrame, positions: Column, *keys: str) -> DataFrame:
    """Distinct set bits of all items: sparse form."""
    return items.select(*keys, F.explode(positions).alias("p")).select(*keys, "p.part", "p.pos").distinct()


def to_bitmaps(bits: DataFrame, *keys: str) -> DataFrame:
    """Bitmap form; partial aggregation keeps the shuffle at one row per task and bucket."""
    at = F.col("pos") + 1  # bitmap buckets count from 1
    return bits.groupBy(*keys, "part", F.bitmap_bucket_number(at).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bitmap"))


def bits_or(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).groupBy("part", "bucket").agg(F.bitmap_or_agg("bitmap").alias("bitmap"))


def popcount(bitmaps: DataFrame, *keys: str) -> DataFrame:
    return bitmaps.groupBy(*keys, "part").agg(F.sum(F.bitmap_count("bitmap")).cast("bigint").alias("ones"))


def bits_xor(old: DataFrame, new: DataFrame) -> DataFrame:
    """Bits that differ, with ``now`` telling whether they are set in ``new``."""
    a, b = old.select("part", "pos", F.lit(True).alias("was")), new.select("part", "pos", F.lit(True).alias("now"))
    both = a.join(b, ["part", "pos"], "full")
    return both.where("was is null or now is null").select("part", "pos", F.col("now").isNotNull().alias("now"))


def apply_xor(old: DataFrame, delta: DataFrame) -> DataFrame:
    added = delta.where("now").select("part", "pos")
    return old.select("part", "pos").join(delta.where("not now"), ["part", "pos"], "left_anti").unionByName(added)


def bits_minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b, ["part", "pos"], "left_anti")


STRIPE = 1 << 20


def runs(bits: DataFrame, *keys: str) -> DataFrame:
    """Run-length form: (part, start, len) of maximal runs of set bits. Runs are found in stripes, so that no task
    sorts a whole part, and then joined where one goes on in the next stripe."""
    striped = bits.withColumn("stripe", F.floor(F.col("pos") / STRIPE))
    by = Window.partitionBy(*keys, "part", "stripe").orderBy("pos")
    island = F.col("pos") - F.row_number().over(by)
    pieces = striped.withColumn("g", island).groupBy(*keys, "part", "stripe", "g").agg(F.min("pos").alias("start"), F.count("*").alias("len")).drop("g")
    # only runs at both ends of a stripe can be longer than a piece: at most two pieces in a stripe
    edge = (F.col("start") % STRIPE == 0) | ((F.col("start") + F.col("len")) % STRIPE == 0)
    order = Window.partitionBy(*keys, "part").orderBy("start")
    edges = pieces.where(edge).withColumn("opens", F.when(F.lag(F.col("start") + F.col("len")).over(order) == F.col("start"), 0).otherwise(1))
    joined = edges.withColumn("g", F.sum("opens").over(order)).groupBy(*keys, "part", "g").agg(F.min("start").alias("start"), F.sum("len").alias("len")).drop("g")
    return pieces.where(~edge).drop("stripe").unionByName(joined)


def varint_bytes(n: Column) -> Column:
    """Bytes of a variable-length integer with 7 bits each."""
    return F.when(n < 1 << 7, 1).when(n < 1 << 14, 2).when(n < 1 << 21, 3).when(n < 1 << 28, 4).otherwise(5)


def rle_bytes(run_rows: DataFrame, *keys: str) -> DataFrame:
    """Bytes of the run-length form: each run is its distance from the last one and its length. Distances are
    taken within stripes; the first run of a stripe has its own from the last run of an earlier one."""
    striped = run_rows.withColumns({"stripe": F.floor(F.col("start") / STRIPE), "end": F.col("start") + F.col("len")})
    inner = Window.partitionBy(*keys, "part", "stripe").orderBy("start")
    rows = striped.withColumn("before", F.lag("end").over(inner))
    ends = striped.groupBy(*keys, "part", "stripe").agg(F.min("start").alias("first"), F.max("end").alias("last"))
    outer = Window.partitionBy(*keys, "part").orderBy("stripe")
    gaps = ends.select(*keys, "part", (F.col("first") - F.coalesce(F.lag("last").over(outer), F.lit(0))).alias("gap"), F.lit(None).cast("bigint").alias("len"))
    # a stripe's first run counts its length here and its distance above
    own = rows.select(*keys, "part", F.when(F.col("before").isNotNull(), F.col("start") - F.col("before")).alias("gap"), "len")
    size = lambda c: F.coalesce(varint_bytes(F.col(c)), F.lit(0)) * F.when(F.col(c).isNull(), 0).otherwise(1)
    return own.unionByName(gaps).groupBy(*keys, "part").agg(F.sum(size("gap") + size("len")).cast("bigint").alias("rle_bytes"))


def packed(bitmaps: DataFrame, sizes: dict[str, int]) -> dict[str, np.ndarray]:
    """Packed bits of some parts on the driver, by one job; the size is checked, as it will be broadcast."""
    total = sum(sizes.values())
    if total > MAX_BROADCAST_BITS:
        raise ValueError(f"{total} bits are too many to broadcast; compile the signatures in groups")
    out = {part: np.zeros(max(1, -(-bits // 8)) + 4096, np.uint8) for part, bits in sizes.items()}
    rows = bitmaps.where(F.col("part").isin(*sizes)).select("part", "bucket", "bitmap")
    # a bitmap row has 4 kB; few of them come at once, more come by partition
    for r in rows.collect() if total <= COLLECT_BITS else rows.toLocalIterator():
        to, at = out[r.part], (r.bucket - 1) * 4096
        to[at : at + 4096] |= np.frombuffer(bytes(r.bitmap), np.uint8)[: len(to) - at]
    return out


def pair(bitmaps: DataFrame, name: str, near_bits: int, far_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Near and far part of one vector, packed."""
    got = packed(bitmaps, {f"{name}_near": near_bits, f"{name}_far": far_bits})
    return got[f"{name}_near"], got[f"{name}_far"]
