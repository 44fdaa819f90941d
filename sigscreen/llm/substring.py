"""Substring dedup: compressed FM-indexes per shard, and matching statistics of streamed word segments.

A window is 35 consecutive words. Each window has a key that only depends on its words (the smallest hash
of its 12-word grams); consecutive windows with one key form a segment. Keys whose gram stands at one place
of the table cannot belong to a repeated window and are set aside. The distinct segments of the other keys go to shards
by key, so that equal windows meet; the windows of a key with more of them than fit are counted one by one
first, and those that occur twice go to shards by a hash of the whole window. A shard sorts the suffixes of its segments, keeps their transform in a
wavelet matrix (packed bits with block counts) and streams the segments right to left. Backward search
extends a match by one word; where fewer than two occurrences would be left, the match is shortened to its
parent interval. Wherever the statistic reaches 35 words, the window is repeated, and its words go.
Segments that occur several times are indexed once, with their number as weight.

Hashes only decide where segments meet and which are equal within a key; words are compared by their
bytes. Defined results: null and empty texts have no words; rows that agree in id and text count as
separate occurrences and share their result; ids may be null; texts shorter than a window stay whole; no
rows give no rows; columns but the id and the text are not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import _A, NOT_SPACE, Words, gram_hashes, mix, row_key, text_slices, written

WINDOW, GRAM, MOST_WINDOWS = 35, 12, 64
SHARD_WORDS = 1_500_000
_INVERSE = np.uint64(pow(int(_A), -1, 2**64))


def segments(texts: list[bytes], window: int = WINDOW) -> tuple[Words, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words, and per segment: text, first word within it, number of windows, key, content hash, and whether
    the segment may repeat a window itself."""
    w = Words(texts, NOT_SPACE)
    h = w.hashes()
    g = gram_hashes(h, min(GRAM, window))
    span = window - min(GRAM, window) + 1
    least, width = g, 1
    while 2 * width <= span:
        least = np.minimum(least[: len(least) - width], least[width:])
        width *= 2
    if width < span:
        least = np.minimum(least[: len(least) - (span - width)], least[span - width :])
    n = np.maximum(w.count - window + 1, 0)
    owner = np.repeat(np.arange(len(texts)), n)
    within = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    key = least[w.first[:-1][owner] + within] if len(owner) else np.zeros(0, np.uint64)
    opens = np.ones(len(owner), bool)
    opens[1:] = (owner[1:] != owner[:-1]) | (key[1:] != key[:-1])
    run = np.flatnonzero(opens)
    # long runs of one key, as in texts that repeat themselves, are cut
    age = np.arange(len(owner)) - np.repeat(run, np.diff(np.append(run, len(owner))))
    at = np.flatnonzero(opens | (age % MOST_WINDOWS == 0))
    size = np.diff(np.append(at, len(owner)))
    power = np.cumprod(np.append(np.uint64(1), np.full(len(h), _A)))
    back = np.cumprod(np.append(np.uint64(1), np.full(len(h), _INVERSE)))
    sums = np.append(np.uint64(0), np.cumsum(h * power[:-1]))
    a = w.first[:-1][owner[at]] + within[at]
    z = a + size + window - 1
    content = mix((sums[z] - sums[a]) * back[a] + (z - a).astype(np.uint64))
    # a key whose gram stands at two places of one segment can have equal windows within the segment
    hits = np.append(0, np.cumsum(g[: len(least)] == least)) if len(owner) else np.zeros(1, np.int64)
    last = a + size - 1
    places = hits[np.minimum(last + 1, len(hits) - 1)] - hits[a] if len(at) else np.zeros(0, np.int64)
    for t in range(1, span):
        places = places + (g[last + t] == key[at])
    return w, owner[at], within[at], size, key[at].view(np.int64), content.view(np.int64), places > 1


class WaveletMatrix:
    """Rank over a sequence of integers: one packed bit vector per bit of the values, top bit first."""

    def __init__(self, values: np.ndarray):
        self.n = len(values)
        self.bits = max(1, int(values.max(initial=0)).bit_length())
        self.rows = []
        for level in range(self.bits - 1, -1, -1):
            bit = (values >> level & 1).astype(bool)
            packed = np.packbits(bit, bitorder="little")
            words = np.append(packed, np.zeros(8 - len(packed) % 8 + 8, np.uint8))
            words = words[: len(words) // 8 * 8].view("<u8")
            counts = np.append(0, np.cumsum(np.bitwise_count(words), dtype=np.int64)).astype(np.int32)
            self.rows.append((level, words, counts, int(self.n - bit.sum())))
            values = np.concatenate([values[~bit], values[bit]])
        top = 1 << self.bits
        self.base = self._walk(np.arange(top), np.zeros(top, np.int64))

    def _walk(self, value: np.ndarray, pos: np.ndarray) -> np.ndarray:
        for level, words, counts, zeros in self.rows:
            at = pos >> 6
            ones = counts[at] + np.bitwise_count(words[at] & ((np.uint64(1) << (pos & 63).astype(np.uint64)) - np.uint64(1)))
            pos = np.where(value >> level & 1, zeros + ones, pos - ones)
        return pos

    def rank(self, value: np.ndarray, pos: np.ndarray) -> np.ndarray:
        """How often each value occurs before each position."""
        return self._walk(value, pos) - self.base[value]


class FMIndex:
    """Over word symbols from 1 on; 0 ends a segment. Counts are sums of the segments' weights."""

    def __init__(self, text: np.ndarray, weight: np.ndarray):
        n = len(text)
        ends = text == 0
        rank = np.where(ends, np.cumsum(ends) - 1, text + int(ends.sum()))
        ranks, h = [rank], 1
        while True:
            after = np.append(rank[h:], np.full(min(h, n), -1))[:n]
            pair = rank * (int(rank.max()) + n + 2) + after + 1
            order = np.argsort(pair, kind="stable")
            fresh = np.empty(n, np.int64)
            fresh[order] = np.append(0, np.cumsum(np.diff(pair[order]) != 0))
            rank = fresh
            if rank[order[-1]] == n - 1:
                break
            ranks.append(rank.astype(np.int32))
            h *= 2
        self.order = order
        a, b = order[:-1].copy(), order[1:].copy()
        common = np.zeros(n - 1, np.int64)
        for level in range(len(ranks) - 1, -1, -1):
            same = ranks[level][a] == ranks[level][b]
            step = same.astype(np.int64) << level
            common += step
            a += step
            b += step
        self.common = np.concatenate([[-1], common, [-1]]).astype(np.int32)
        self.least = [self.common]
        while 2 << (len(self.least) - 1) <= n:
            last, w = self.least[-1], 1 << (len(self.least) - 1)
            self.least.append(np.minimum(last[: len(last) - w], last[w:]))
        self.n = n
        self.before = np.append(0, np.cumsum(np.bincount(text)))
        self.wavelet = WaveletMatrix(text[order - 1])
        self.weight = np.append(0, np.cumsum(weight[order]))

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Suffix intervals of the matches with one more symbol in front."""
        both = self.wavelet.rank(np.concatenate([symbol, symbol]), np.concatenate([lo, hi]))
        k = len(symbol)
        return self.before[symbol] + both[:k], self.before[symbol] + both[k:]

    def parent(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The smallest larger interval of suffixes with a common prefix, and that prefix's length."""
        depth = np.maximum(self.common[lo], self.common[hi])
        lo, hi = lo.copy(), hi.copy()
        for level in range(len(self.least) - 1, -1, -1):
            table, w = self.least[level], 1 << level
            at = lo - w + 1
            go = (at >= 0) & (table[np.maximum(at, 0)] >= depth)
            lo[go] -= w
            go = (hi < len(table)) & (table[np.minimum(hi, len(table) - 1)] >= depth)
            hi[go] += w
        root = depth <= 0
        return np.where(root, 0, lo), np.where(root, self.n, hi), np.where(root, 0, depth)


def matching_statistics(index: FMIndex, text: np.ndarray, begin: np.ndarray, end: np.ndarray, least: int = 2) -> np.ndarray:
    """Per position of the segments, the longest match from there on that occurs ``least`` times."""
    out = np.zeros(len(text), np.int64)
    i, stop = end - 1, begin
    lo, hi, size = np.zeros(len(i), np.int64), np.full(len(i), index.n, np.int64), np.zeros(len(i), np.int64)
    while True:
        live = i >= stop
        if not live.all():
            i, stop, lo, hi, size = i[live], stop[live], lo[live], hi[live], size[live]
        if not len(i):
            return out
        a, z = index.extend(text[i], lo, hi)
        ok = (z > a) & (index.weight[z] - index.weight[a] >= least)
        lo, hi, size = np.where(ok, a, lo), np.where(ok, z, hi), size + ok
        out[i[ok]] = size[ok]
        short = np.flatnonzero(~ok & (size > 0))
        if len(short):
            lo[short], hi[short], size[short] = index.parent(lo[short], hi[short])
            i = i - 1
            i[short] += 1
        else:
            i = i - 1


def search_shard(bodies: list[bytes], weights: np.ndarray, windows: np.ndarray, window: int = WINDOW) -> list[list[int]]:
    """Per segment the word ranges [a1, z1, a2, z2 ...] that repeated windows cover."""
    w = Words(bodies, NOT_SPACE)
    raw = b"".join(b + b" " for b in bodies)
    starts = np.flatnonzero(np.diff(NOT_SPACE[np.frombuffer(b" " + raw, np.uint8)].view(np.int8)) == 1)
    offsets = np.append(starts, len(raw)).astype(np.int32)
    words = pa.BinaryArray.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(raw)])
    symbol = words.dictionary_encode().indices.to_numpy(zero_copy_only=False).astype(np.int64) + 1
    # a 0 after each segment
    k = len(bodies)
    text = np.zeros(len(symbol) + k, np.int64)
    begin = w.first[:-1] + np.arange(k)
    end = begin + w.count
    mask = np.ones(len(text), bool)
    mask[end] = False
    text[mask] = symbol
    index = FMIndex(text, np.repeat(weights, w.count + 1))
    far = matching_statistics(index, text, begin, end) >= window
    out = []
    for b, n in zip(begin.tolist(), windows.tolist()):
        flag = np.diff(far[b : b + n].astype(np.int8), prepend=0, append=0)
        a, z = np.flatnonzero(flag == 1), np.flatnonzero(flag == -1) + window - 1
        out.append(np.stack([a, z], 1).ravel().tolist())
    return out


def repeated_words(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, shard_words: int = SHARD_WORDS) -> DataFrame:
    """(_did, _rk, marks): the segments of each document with repeated windows; marks are (j0, ranges)."""
    keyed = docs.select(*row_key(id_col, text_col), F.col(text_col).alias("text"))

    def keys(batches):
        for _, texts in text_slices(batches):
            *_, m, _, twice = segments(texts, window)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([m, m[twice]]), pa.int64())], names=["m"])

    def places(batches):
        for batch, texts in text_slices(batches):
            _, owner, at, n, m, s, _ = segments(texts, window)
            owner = pa.array(owner, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(owner), batch.column(1).take(owner), pa.array(at, pa.int32()), pa.array(n, pa.int32()), pa.array(m), pa.array(s)], names=["_did", "_rk", "j", "n", "m", "s"])

    often = keyed.select("text").mapInArrow(keys, "m bigint").groupBy("m").agg(F.count("*").alias("k")).where("k > 1").select("m")
    found_schema = "_did string, _rk bigint, j int, n int, m bigint, s bigint"
    found = written(keyed.mapInArrow(places, found_schema).join(often, "m", "left_semi"), "segments")
    # a key with more distinct segments than half a shard, as of a passage with ever other neighbours, is cut into windows
    heavy = written(found.groupBy("m", "s").agg(F.first("n").alias("n")).groupBy("m").agg(F.sum(F.col("n") + window - 1).alias("words")).where(F.col("words") * 2 > shard_words).select("m"), "heavy-keys")
    if heavy.limit(1).count():
        of_heavy = found.join(heavy, "m", "left_semi").groupBy("_did", "_rk").agg(F.collect_set(F.struct("j", "n")).alias("runs"))

        def windows(batches):
            for batch, texts in text_slices(batches):
                w = Words(texts, NOT_SPACE)
                h = w.hashes()
                runs = [(i, r["j"] + k) for i, own in enumerate(batch.column(2).to_pylist()) for r in own for k in range(r["n"])]
                owner, at = (pa.array([x[k] for x in runs], pa.int64()) for k in (0, 1))
                first = w.first[:-1][owner.to_numpy()] + at.to_numpy() if runs else np.zeros(0, np.int64)
                g = gram_hashes(h, window)[first]
                m, s = (mix(g + x).view(np.int64) for x in (np.uint64(1), np.uint64(2)))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(owner), batch.column(1).take(owner), at.cast(pa.int32()), pa.array(np.ones(len(runs), np.int32)), pa.array(m), pa.array(s)], names=["_did", "_rk", "j", "n", "m", "s"])

        single = written(keyed.join(of_heavy, ["_did", "_rk"]).select("_did", "_rk", "runs", "text").mapInArrow(windows, found_schema), "windows")
        twice = single.groupBy("m").agg(F.count("*").alias("k")).where("k > 1").select("m")
        found = written(found.join(heavy, "m", "left_anti").unionByName(single.join(twice, "m", "left_semi")), "segments")
    distinct = found.groupBy("m", "s").agg(F.count("*").alias("c"), F.min(F.struct("_did", "_rk", "j", "n")).alias("r"))
    picks = distinct.groupBy(F.col("r._did"), F.col("r._rk")).agg(F.collect_list(F.struct("m", "s", "c", "r.j", "r.n")).alias("picks"))
    shards = max(1, -(-found.count() * (window + MOST_WINDOWS // 5) // shard_words))

    def cut(batches):
        for batch, texts in text_slices(batches):
            w = Words(texts, NOT_SPACE)
            rows = []
            for i, picks in enumerate(batch.column(0).to_pylist()):
                for p in picks:
                    a = w.first[i] + p["j"]
                    z = a + p["n"] + window - 2
                    rows.append((p["m"] % shards, p["m"], p["s"], p["c"], p["n"], b" ".join(w.raw[w.start[a] : w.end[z]].split())))
            if rows:
                cols = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary()))], names=["shard", "m", "s", "c", "n", "body"])

    bodies = keyed.join(picks, ["_did", "_rk"]).select("picks", "text").mapInArrow(cut, "shard bigint, m bigint, s bigint, c bigint, n int, body binary")

    def search(table: pa.Table) -> pa.Table:
        place = table.select(["m", "s"]).to_pandas()
        first = np.flatnonzero(~place.duplicated().to_numpy())  # rows that agree in id and text bring a segment twice
        table = table.take(first)
        spans = search_shard(table["body"].to_pylist(), table["c"].to_numpy(), table["n"].to_numpy(), window)
        some = [i for i, x in enumerate(spans) if x]
        return pa.table({"m": table["m"].take(some), "s": table["s"].take(some), "spans": pa.array([spans[i] for i in some], pa.list_(pa.int32()))})

    marks = bodies.groupBy("shard").applyInArrow(search, "m bigint, s bigint, spans array<int>")
    return found.join(marks, ["m", "s"]).groupBy("_did", "_rk").agg(F.collect_list(F.struct("j", "spans")).alias("marks"))


def dedup_substrings(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, shard_words: int = SHARD_WORDS, with_text: bool = False) -> DataFrame:
    """Per document: id, n_words, n_removed, kept_sha256, and with ``with_text`` the kept words."""
    marks = repeated_words(docs, id_col=id_col, text_col=text_col, window=window, shard_words=shard_words)
    joined = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("text"), *row_key(id_col, text_col)).join(marks, ["_did", "_rk"], "left").select("_id", "text", "marks")
    field = docs.schema[id_col]
    schema = f"`{field.name}` {field.dataType.simpleString()}, n_words bigint, n_removed bigint, kept_sha256 string" + ", kept string" * with_text

    def run(batches):
        for batch, texts in text_slices(batches):
            w = Words(texts, NOT_SPACE)
            gone = np.zeros(len(w.start) + 1, np.int64)
            for i, marks in enumerate(batch.column(2).to_pylist()):
                for m in marks or ():
                    at = w.first[i] + m["j"]
                    for a, z in zip(m["spans"][::2], m["spans"][1::2]):
                        gone[at + a] += 1
                        gone[at + z] -= 1
            keep = np.cumsum(gone[:-1]) == 0
            kept = []
            for i, t in enumerate(texts):
                a, z = w.first[i], w.first[i + 1]
                own = t.split() if keep[a:z].all() else [w.raw[w.start[k] : w.end[k]] for k in (a + np.flatnonzero(keep[a:z])).tolist()]
                kept.append(b" ".join(own))
            n = np.append(0, np.cumsum(~keep))
            cols = [batch.column(0), pa.array(w.count, pa.int64()), pa.array(n[w.first[1:]] - n[w.first[:-1]], pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept])]
            yield pa.RecordBatch.from_arrays([*cols, *([pa.array(kept, pa.binary()).cast(pa.string())] if with_text else [])], names=[field.name, "n_words", "n_removed", "kept_sha256", *(["kept"] if with_text else [])])

    return joined.mapInArrow(run, schema)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_substrings(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, array_to_string(w[i:i + 34], ' ') AS g FROM (SELECT *, unnest(range(1, len(w) - 33)) AS i FROM d WHERE len(w) >= 35)),
r AS (SELECT g FROM g GROUP BY g HAVING count(*) > 1),
h AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS k FROM g JOIN r USING (g)),
x AS (SELECT doc_id, list(k) AS ks FROM h GROUP BY doc_id),
u AS (SELECT doc_id, k, w[k] AS s FROM (SELECT *, unnest(range(1, len(w) + 1)) AS k FROM d)),
o AS (SELECT doc_id, string_agg(s, ' ' ORDER BY k) AS kept FROM u ANTI JOIN h USING (doc_id, k) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(ks), 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN x USING (doc_id) LEFT JOIN o USING (doc_id)
"""
