"""Shared pieces: batches of whole texts, and a byte-level word kernel.

All kernels take UTF-8 bytes. The word classes of the operators only separate at ASCII bytes, so
working on bytes gives the same words as working on characters.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigscreen.sources.shared import written  # noqa: F401  the operators take it from here

SLICE_BYTES = 2 << 20  # a kernel call sees about so many bytes; a longer text is one call of its own


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_slices(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Rows of the batches in slices of about ``most`` text bytes, with the texts as bytes (null: empty)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        texts = [x or b"" for x in batch.column(batch.schema.get_field_index(column)).cast(pa.large_binary()).to_pylist()]
        at = used = 0
        for i, t in enumerate(texts):
            if used and used + len(t) > most:
                yield batch.slice(at, i - at), texts[at:i]
                at, used = i, 0
            used += len(t) + 1
        yield batch.slice(at), texts[at:]


LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Words are runs of other bytes than white space (0x20 and 0x09 to 0x0D).
NOT_SPACE = np.ones(256, bool)
NOT_SPACE[[0x20, *range(0x09, 0x0E)]] = False
#: Words are runs of digits, letters and non-ASCII bytes, after lower-casing.
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True

_MASK = np.array([(1 << 8 * n) - 1 for n in range(8)] + [2**64 - 1], np.uint64)
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _B
    x = (x ^ (x >> np.uint64(29))) * _C
    return x ^ (x >> np.uint64(32))


class Words:
    """The words of some texts: byte ranges in ``data`` and, per text, the range of its words."""

    def __init__(self, texts: list[bytes], chars: np.ndarray, lower: bool = False):
        # two separators stand before each text: the second one opens it
        self.raw = b"\n\n" + b"\n\n".join(texts) + b"\n\n" + b"\0" * 8
        self.data = np.frombuffer(self.raw, np.uint8)
        if lower:
            self.data = LOWER[self.data]
        size = np.fromiter(map(len, texts), np.int64, len(texts))
        self.opens = np.cumsum(np.append(2, size + 2))  # where each text begins, and one more
        is_word = chars[self.data]
        is_word[-8:] = False
        self.is_word = is_word
        step = np.diff(is_word.view(np.int8), prepend=np.int8(0))
        self.start = np.flatnonzero(step == 1)
        self.end = np.flatnonzero(step == -1)
        self.first = np.searchsorted(self.start, self.opens)  # first[i]:first[i+1] are the words of text i
        self.count = np.diff(self.first)

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word's bytes."""
        eight = np.ndarray((len(self.data) - 7,), "<u8", np.ascontiguousarray(self.data), strides=(1,))
        size = self.end - self.start
        h = mix(size.astype(np.uint64) * _A)
        live, k = np.arange(len(size)), 0
        while len(live):
            h[live] = mix(h[live] ^ (eight[self.start[live] + k] & _MASK[np.minimum(size[live] - k, 8)]))
            k += 8
            live = live[size[live] > k]
        return h


def gram_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """A hash of each run of ``k`` consecutive word hashes."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    g = h[:n].copy()
    for j in range(1, k):
        g = g * _A + h[j : j + n]
    return mix(g)


def row_key(id_col: str = "doc_id", text_col: str = "text") -> list:
    """Two columns, never null, that name a document also where ids are null or repeated: rows that
    agree in both are copies of one row and get the same result."""
    return [F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("_did"), F.xxhash64(F.col(id_col), F.col(text_col)).alias("_rk")]


def free_name(docs: DataFrame, name: str) -> str:
    """``name`` with as many underscores as no column of ``docs`` has."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name
