"""SQL names for the engine's functions and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType, udtf
from pyspark.sql.types import BinaryType, LongType

from ..operators.kernels import roll_hash
from .hashing import np_table


class Grams:
    """Table function: windows of ``w`` bytes of a binary value."""

    def eval(self, content: bytes, w: int):
        for i in range(len(content or b"") - w + 1):
            yield i, bytes(content[i : i + w])


class ScanHits:
    """Table function: offsets at which a literal occurs in a binary value."""

    def eval(self, content: bytes, literal: bytes):
        at = (content or b"").find(literal) if literal else -1
        while at >= 0:
            yield (at,)
            at = content.find(literal, at + 1)


class BloomPositions:
    """Table function: the bits of an item with the given base hashes."""

    def eval(self, h1: int, h2: int, near_bits: int, far_bits: int, s: int, k: int, name: str):
        for j in range(k):
            near = j < s
            yield f"{name}_{'near' if near else 'far'}", (h1 + j * h2) % (near_bits if near else far_bits)


def _echo_agg(pos: pd.Series) -> bytes:
    at = pos.to_numpy(np.int64)
    out = np.zeros(int(at.max()) // 8 + 1 if len(at) else 0, np.uint8)
    np.bitwise_or.at(out, at >> 3, (1 << (at & 7)).astype(np.uint8))
    return out.tobytes()


_echo_agg.__annotations__ = {"pos": pd.Series, "return": bytes}
#: Aggregate: bit positions to a packed vector, lowest bit first.
echo_agg = F.pandas_udf(_echo_agg, BinaryType(), PandasUDFType.GROUPED_AGG)


def register(spark: SparkSession) -> None:
    """Registers ``roll_hash(gram, seed)``, ``echo_agg(pos)``, ``grams(content, w)``, ``scan_hits(content, literal)``
    and ``bloom_positions(h1, h2, near_bits, far_bits, s, k, name)``."""

    def first(gram: pd.Series, seed: pd.Series) -> pd.Series:
        return pd.Series([None if g is None else int(roll_hash(np.frombuffer(bytes(g), np.uint8), len(g), np_table(int(s)))[0]) for g, s in zip(gram, seed)], dtype="Int64")

    first.__annotations__ = {"gram": pd.Series, "seed": pd.Series, "return": pd.Series}
    spark.udf.register("roll_hash", F.pandas_udf(first, LongType()))
    spark.udtf.register("grams", udtf(Grams, returnType="pos int, gram binary"))
    spark.udtf.register("scan_hits", udtf(ScanHits, returnType="off int"))
    spark.udtf.register("bloom_positions", udtf(BloomPositions, returnType="part string, pos bigint"))
    spark.udf.register("echo_agg", echo_agg)
