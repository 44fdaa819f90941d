"""Hashes of byte windows and digests, as native expressions.

A window's hash is a cyclic polynomial over a table of 256 values per seed, taken from MD5 so that every
engine can rebuild it. ``kernels.roll_hash`` computes the same values for all windows of a buffer.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

U32 = 0xFFFFFFFF


@dataclass(frozen=True)
class FilterParams:
    """Sizes in bits (powers of two) of the cache-resident near part and the far part; ``s`` of ``k``
    positions are near. ``s == 0`` is a filter without partition."""

    near_bits: int = 1 << 22
    far_bits: int = 1 << 24
    s: int = 2
    k: int = 4
    window: int = 12

    @staticmethod
    def flat(bits: int, k: int = 4, window: int = 12) -> FilterParams:
        return FilterParams(near_bits=1, far_bits=bits, s=0, k=k, window=window)


def table(seed: int) -> list[int]:
    return [int(hashlib.md5(f"g{seed}:{b}".encode()).hexdigest()[:8], 16) for b in range(256)]


def np_table(seed: int) -> np.ndarray:
    return np.array(table(seed), np.uint32)


def _literal(values: list[int]) -> Column:
    # a foldable expression, so the plan holds one constant array
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def gram_hash(gram: Column, w: int, seed: int) -> Column:
    """Hash of a binary value of ``w`` bytes, 0 to 2^32 - 1 in a bigint."""
    codes = F.transform(F.sequence(F.lit(1), F.lit(w)), lambda i: F.conv(F.hex(F.substring(gram, i, F.lit(1))), 16, 10).cast("int"))
    return F.aggregate(codes, F.lit(0).cast("bigint"), turn(seed))


def turn(seed: int):
    """One step of a hash: from its value so far and the next byte's code to its next value."""
    values = _literal(table(seed))

    def step(acc, b):
        rotated = (F.shiftleft(acc, 1) + F.shiftright(acc, 31)).bitwiseAND(F.lit(U32))
        return rotated.bitwiseXOR(F.get(values, b))

    return step


def _piece(w: int) -> int:
    return max(g for g in (1, 2, 3, 4) if w % g == 0)


def piece_hashes(codes: Column, n: Column, w: int, seed: int) -> Column:
    """Hashes of the short pieces, from each place on, of which windows of ``w`` bytes consist. ``codes`` has ``n``
    bytes, ``w`` at least; tables are rotated by place, so nothing loops over a piece."""
    g = _piece(w)
    tables = [_literal([(v << k | v >> (32 - k)) & U32 for v in table(seed)]) for k in range(g - 1, -1, -1)]

    def piece(i):
        out = F.get(tables[0], F.get(codes, i))
        for j in range(1, g):
            out = out.bitwiseXOR(F.get(tables[j], F.get(codes, i + j)))
        return out

    return F.transform(F.sequence(F.lit(0), n - g), piece)


def joined_hash(pieces: Column, at: Column, w: int) -> Column:
    """``gram_hash`` of the window at a place, from the hashes of its pieces: little enough for compiled code."""
    g, out = _piece(w), None
    for j in range(0, w, g):
        x, k = F.get(pieces, at + j), (w - g - j) % 32
        if k:
            x = (F.shiftleft(x, k) + F.shiftright(x, 32 - k)).bitwiseAND(F.lit(U32))
        out = x if out is None else out.bitwiseXOR(x)
    return out


def gram_hashes(gram: Column, w: int) -> tuple[Column, Column]:
    """The two base hashes; the second one is odd."""
    return gram_hash(gram, w, 1), gram_hash(gram, w, 2).bitwiseOR(F.lit(1).cast("bigint"))


def digest_hashes(md5_hex: Column) -> tuple[Column, Column]:
    """Two base hashes from the quarters of a digest, joined by exclusive or."""
    q = [F.conv(F.substring(md5_hex, 1 + 8 * i, 8), 16, 10).cast("bigint") for i in range(4)]
    return q[0].bitwiseXOR(q[1]), q[2].bitwiseXOR(q[3]).bitwiseOR(F.lit(1).cast("bigint"))


def positions(h1: Column, h2: Column, p: FilterParams, part: str) -> Column:
    """array<struct<part, pos>>: the bits of an item, linear combinations of its base hashes."""
    return F.array(*(F.struct(F.lit(f"{part}_{'near' if j < p.s else 'far'}").alias("part"), F.pmod(h1 + j * h2, F.lit(p.near_bits if j < p.s else p.far_bits)).alias("pos")) for j in range(p.k)))
