"""Narrowing: which signatures can be needed, by testing their fragments against the echo."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bitvec
from ..functions.hashing import FilterParams, positions
from .kernels import test


def narrow(fragments: DataFrame, echo: DataFrame, p: FilterParams, part: str = "pattern", mode: str = "echo") -> DataFrame:
    """Fragments (or digests) whose bits are all in the echo, which is broadcast as packed bits; mode
    ``all`` keeps everything."""
    if mode == "all":
        return fragments
    maps = bitvec.to_bitmaps(echo.where(F.col("part").startswith(part)))
    shared = fragments.sparkSession.sparkContext.broadcast(bitvec.pair(maps, part, p.near_bits, p.far_bits))
    at = [f.name for f in fragments.schema].index("h1"), [f.name for f in fragments.schema].index("h2")

    def run(batches):
        near, far = shared.value
        for b in batches:
            h1, h2 = (b.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in at)
            ok = np.ones(len(h1), bool)
            for j in range(p.k):
                ok &= test(near if j < p.s else far, (h1 + j * h2) % (p.near_bits if j < p.s else p.far_bits))
            yield b.filter(pa.array(ok))

    return fragments.mapInArrow(run, fragments.schema)


def bit_index(fragments: DataFrame, p: FilterParams, part: str = "pattern") -> DataFrame:
    """(part, pos, sig_id, need): postings from bits to signatures."""
    spots = F.array_distinct(positions(F.col("h1"), F.col("h2"), p, part))
    return fragments.select("sig_id", F.explode(spots).alias("p"), F.size(spots).alias("need")).select("p.part", "p.pos", "sig_id", "need")


def narrow_indexed(index: DataFrame, echo: DataFrame, *keys: str) -> DataFrame:
    """The same answer from the postings of touched bits: signatures with all their bits touched."""
    return index.join(echo, ["part", "pos"]).groupBy(*keys, "sig_id", "need").agg(F.count("*").alias("n")).where("n = need").select(*keys, "sig_id")


def narrow_exact(fragments: DataFrame, hit_grams: DataFrame) -> DataFrame:
    """Lower bound: signatures whose fragment really occurred."""
    return fragments.join(hit_grams.select("gram").distinct(), "gram", "left_semi")
