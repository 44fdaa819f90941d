"""Closed forms: false positives, number of hashes, probes, sizes, latency."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from .hashing import FilterParams


def fpr(n: Column, m: Column, k: Column) -> Column:
    """Share of non-members that a filter of m bits with n items and k hashes lets pass."""
    return F.pow(1 - F.exp(-k * n / m), k)


def best_k(n: Column, m: Column) -> Column:
    """Number of hashes with the fewest false positives: (m/n) ln 2."""
    return m / n * F.lit(math.log(2))


def fill(n: Column, m: Column, hashes: Column) -> Column:
    return 1 - F.exp(-hashes * n / m)


def probes_per_miss(rho: Column, k: Column) -> Column:
    """Expected probes until the first zero bit or the last hash."""
    return (1 - F.pow(rho, k)) / (1 - rho)


def window_fpr(n: int, p: FilterParams) -> float:
    near = 1 - math.exp(-p.s * n / p.near_bits) if p.s else 1.0
    far = 1 - math.exp(-(p.k - p.s) * n / p.far_bits)
    return near**p.s * far ** (p.k - p.s)


def auto_params(n: int, target_file_fpr: float, file_bytes: int, near_bytes: int = 4 << 20, window: int = 12, s: int = 2, k: int = 4) -> FilterParams:
    """The near part fills the cache; the far part is the smallest power of two that meets the target for
    files of ``file_bytes``."""
    goal = 1 - (1 - target_file_fpr) ** (1 / max(1, file_bytes - window + 1))
    far = 1 << 15
    while far < 1 << 33 and window_fpr(n, FilterParams(near_bytes * 8, far, s, k, window)) > goal:
        far *= 2
    return FilterParams(near_bytes * 8, far, s, k, window)


def latency(n_bytes: Column, rtt_s: float, bytes_per_s: float) -> Column:
    """Seconds of one request and reply."""
    return F.lit(rtt_s) + n_bytes / F.lit(bytes_per_s)
