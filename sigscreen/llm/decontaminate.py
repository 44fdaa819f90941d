"""Benchmark decontamination by multi-pattern search with block shift tables (Wu and Manber's method).

Test items become windows of 13 words. Windows with at least ``LONG`` bytes and shorter ones get a
matcher each: a shift table over hashed blocks skips positions at which no window can end; the hash of a
block with shift 0 leads to the bucket of windows whose compared part ends with such a block, the first
bytes narrow the bucket, and all bytes are then compared. Many cursors walk the text side by side, so that
each step is one vector operation.

Defined results: null or empty texts have no words and no hits; items without words match nothing; words of
items without an id are hit, but count for no item; repeated rows each get their own row; ids may be null;
no items give no hits. The items are a stated query set: their windows are broadcast, ``block_bytes`` of
text at a time.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ALNUM, Words, text_slices

WINDOW, SHARE, LONG, STRIP = 13, 20, 24, 512
TABLE_BITS = 20


class Matcher:
    """Shift table, buckets and windows of one length class."""

    def __init__(self, patterns: list[bytes]):
        self.patterns = patterns
        self.m = min(map(len, patterns))
        self.b = min(6, self.m)
        self.mask = np.uint64((1 << 8 * self.b) - 1)
        self.shift = np.full(1 << TABLE_BITS, self.m - self.b + 1, np.int64)
        heads = np.frombuffer(b"".join(p[: self.m] for p in patterns), np.uint8).reshape(-1, self.m)
        flat = np.append(heads.ravel(), np.zeros(8, np.uint8))
        eight = np.ndarray((heads.size,), "<u8", flat, strides=(1,)).reshape(-1, self.m)
        for j in range(self.m - self.b + 1):
            np.minimum.at(self.shift, self.slot(eight[:, j]), self.m - self.b - j)
        # a bucket has the windows of one hash of the last block among the first m bytes; within it they are
        # sorted by their first bytes
        self.head = np.uint64((1 << 8 * min(8, self.m)) - 1)
        slot, first = self.slot(eight[:, self.m - self.b]), eight[:, 0] & self.head
        self.order = np.lexsort((first, slot))
        self.first = first[self.order]
        self.bucket = np.searchsorted(slot[self.order], np.arange((1 << TABLE_BITS) + 1)).astype(np.int32)

    def slot(self, block: np.ndarray) -> np.ndarray:
        return ((block & self.mask) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - TABLE_BITS)).astype(np.int64)

    def in_bucket(self, slot: np.ndarray, value: np.ndarray, right: bool) -> np.ndarray:
        """Where in its bucket each value would be put, left or right of equal ones."""
        lo, hi = self.bucket[slot].astype(np.int64), self.bucket[slot + 1].astype(np.int64)
        while (open_ := lo < hi).any():
            mid = (lo + hi) >> 1
            there = self.first[np.minimum(mid, len(self.first) - 1)]
            go = open_ & ((there <= value) if right else (there < value))
            lo, hi = np.where(go, mid + 1, lo), np.where(open_ & ~go, mid, hi)
        return lo

    def find(self, text: np.ndarray, raw: bytes) -> list[tuple[int, int]]:
        """(position, window) of every occurrence; ``text`` has 8 bytes of padding."""
        n = len(text) - 8
        if n < self.m:
            return []
        eight = np.ndarray((n + 1,), "<u8", text, strides=(1,))
        at = np.arange(0, n, STRIP)
        stop = np.minimum(at + STRIP, n - self.m + 1)
        found = []
        at, stop = at[at < stop], stop[at < stop]
        while len(at):
            s = self.shift[self.slot(eight[at + self.m - self.b])]
            if (hit := at[s == 0]).size:
                found.append(hit)
            at = at + np.maximum(s, 1)
            live = at < stop
            at, stop = at[live], stop[live]
        if not found:
            return []
        where = np.concatenate(found)
        slot, value = self.slot(eight[where + self.m - self.b]), eight[where] & self.head
        lo, hi = self.in_bucket(slot, value, False), self.in_bucket(slot, value, True)
        out = []
        some = lo < hi
        for p, a, z in zip(where[some].tolist(), lo[some].tolist(), hi[some].tolist()):
            for i in self.order[a:z].tolist():
                if raw.startswith(self.patterns[i], p):
                    out.append((p, i))
        return out


def windows_of(items: list[tuple[object, bytes]], window: int = WINDOW) -> tuple[list[bytes], list[list[str]], list[int]]:
    """Distinct windows as ``b" w1 .. wn "``, their items' ids as strings, and their word counts."""
    owners: dict[bytes, set[str]] = defaultdict(set)
    size: dict[bytes, int] = {}
    w = Words([t for _, t in items], ALNUM, lower=True)
    raw = w.data.tobytes()
    for k, (item, _) in enumerate(items):
        words = [raw[a:z] for a, z in zip(w.start[w.first[k] : w.first[k + 1]], w.end[w.first[k] : w.first[k + 1]])]
        for i in range(max(1, len(words) - window + 1) if words else 0):
            p = b" " + b" ".join(words[i : i + window]) + b" "
            owners[p].update(() if item is None else (str(item),))
            size[p] = min(window, len(words))
    keys = sorted(owners)
    return keys, [sorted(owners[p]) for p in keys], [size[p] for p in keys]


def search(texts: list[bytes], matchers: list[tuple[Matcher, list[int]]], sizes: list[int], owners: list[list[str]]):
    """Per text: words, ranges [a, z, a, z ...] of hit words, and sorted item ids."""
    w = Words(texts, ALNUM, lower=True)
    before = np.append(False, w.is_word[:-1])
    keep = w.is_word | before
    keep[w.opens[:-1] - 1] = True
    keep[-8:] = False
    norm = np.where(w.is_word, w.data, np.uint8(32))[keep]
    first = np.flatnonzero((w.is_word & ~before)[keep])  # where each word begins
    text = np.append(norm, np.zeros(8, np.uint8))
    raw = norm.tobytes()
    marks = np.zeros(len(first) + 1, np.int64)
    items: dict[int, set[str]] = defaultdict(set)
    for matcher, own in matchers:
        for p, i in matcher.find(text, raw):
            word = int(np.searchsorted(first, p + 1))
            marks[word] += 1
            marks[word + sizes[own[i]]] -= 1
            items[int(np.searchsorted(w.first, word, "right")) - 1].update(owners[own[i]])
    hit = np.append(np.cumsum(marks[:-1]) > 0, False)
    ranges = []
    for a, z in zip(w.first[:-1].tolist(), w.first[1:].tolist()):
        edge = np.diff(hit[a:z].astype(np.int8), prepend=0, append=0)
        ranges.append(np.flatnonzero(edge).tolist())
    return w.count, ranges, [sorted(items.get(k, ())) for k in range(len(texts))]


def merged(a: list[int], b: list[int]) -> list[int]:
    """The union of two lists of ranges [a, z, a, z ...]."""
    out: list[int] = []
    for x, z in sorted([*zip(a[::2], a[1::2]), *zip(b[::2], b[1::2])]):
        if out and x <= out[-1]:
            out[-1] = max(out[-1], z)
        else:
            out += [x, z]
    return out


def contamination(docs: DataFrame, items: DataFrame, *, window: int = WINDOW, share: int = SHARE, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", block_bytes: int = 64 << 20, extra: tuple[str, ...] = ()) -> DataFrame:
    """One row per document: words, hit words, items, and whether at least one word in ``share`` is hit.

    ``extra`` names columns of ``docs`` that are carried along unchanged, with ``text_col`` allowed. Items of
    more than ``block_bytes`` are searched in blocks, one pass over the documents for each.
    """
    spark = docs.sparkSession
    columns = list(dict.fromkeys([id_col, text_col, *extra]))
    kept = [docs.schema[c] for c in columns]
    found = docs.select(*(F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(columns)), F.lit(0).cast("bigint").alias("n"), F.array().cast("array<int>").alias("ranges"), F.array().cast("array<string>").alias("ids"))
    pairs = items.select(F.col(item_col).alias("i"), F.coalesce(F.col(item_text_col), F.lit("")).alias("t"))
    blocks = max(1, -(-pairs.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0))).first()[0] // block_bytes))
    k, text = len(columns), f"c{columns.index(text_col)}"

    def searched(rows: DataFrame, shared, on: list[int]) -> DataFrame:
        """``on``: the columns that go on."""
        names = [*(f"c{i}" for i in on), "n", "ranges", "ids"]
        shape = ", ".join(f"c{i} {kept[i].dataType.simpleString()}" for i in on) + ", n bigint, ranges array<int>, ids array<string>"

        def run(batches):
            patterns, owners, sizes = shared.value
            matchers = []
            for own in ([i for i, p in enumerate(patterns) if len(p) >= LONG], [i for i, p in enumerate(patterns) if len(p) < LONG]):
                if own:
                    matchers.append((Matcher([patterns[i] for i in own]), own))
            for batch, texts in text_slices(batches, text):
                n, ranges, ids = search(texts, matchers, sizes, owners)
                ranges = [merged(a, b) if a else b for a, b in zip(batch.column(k + 1).to_pylist(), ranges)]
                ids = [sorted({*a, *b}) if a else b for a, b in zip(batch.column(k + 2).to_pylist(), ids)]
                yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in on), pa.array(n, pa.int64()), pa.array(ranges, pa.list_(pa.int32())), pa.array(ids, pa.list_(pa.string()))], names=names)

        return rows.mapInArrow(run, shape)

    for block in range(blocks):
        rows = pairs.where(F.pmod(F.xxhash64("t"), F.lit(blocks)) == block) if blocks > 1 else pairs
        on = range(k) if block + 1 < blocks else sorted({columns.index(c) for c in (id_col, *extra)})
        found = searched(found, spark.sparkContext.broadcast(windows_of([(r.i, r.t.encode()) for r in rows.collect()], window)), list(on))
    hit = F.aggregate("ranges", F.lit(0).cast("bigint"), lambda a, x: x - a)  # begins and ends alternate
    out = [F.col(f"c{columns.index(c)}").alias(c) for c in (id_col, *extra)]
    return found.withColumn("hit", hit).select(*out, F.col("n").alias("n_words"), F.col("hit").alias("n_hit"), F.size("ids").cast("bigint").alias("n_items"), F.col("ids").alias("item_ids"), ((F.col("hit") > 0) & (F.col("hit") * share >= F.col("n"))).alias("contaminated"))


def clean(docs: DataFrame, items: DataFrame, *, text_col: str = "text", **options) -> DataFrame:
    """``docs``, with all its columns, without the contaminated rows."""
    names = {c: f"_c{i}" for i, c in enumerate(docs.columns)}
    inner = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in names.items())).withColumn("_row", F.lit(0))
    found = contamination(inner, items, id_col="_row", text_col=names[text_col], extra=tuple(names.values()), **options)
    return found.where(~F.col("contaminated")).select(*(F.col(n).alias(c) for c, n in names.items()))


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contamination(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "item_ids"), 256).alias("items_sha256"), "contaminated")


SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
p AS (SELECT DISTINCT item_id, least(len(w), 13) AS n, array_to_string(w[i:i + least(len(w), 13) - 1], ' ') AS g FROM (SELECT *, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM p),
g AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS g FROM (SELECT d.doc_id, d.w, sizes.n, unnest(range(1, len(d.w) - sizes.n + 2)) AS i FROM d, sizes WHERE len(d.w) >= sizes.n)),
m AS (SELECT g.doc_id, g.i, g.n, p.item_id FROM g JOIN p ON g.n = p.n AND g.g = p.g),
h AS (SELECT doc_id, count(DISTINCT k) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS k FROM m) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS s FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(h.n_hit, 0) AS n_hit, coalesce(t.n_items, 0) AS n_items, sha256(coalesce(t.s, '')) AS items_sha256, coalesce(h.n_hit, 0) > 0 AND 20 * coalesce(h.n_hit, 0) >= len(d.w) AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)
"""
