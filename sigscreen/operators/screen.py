"""Screening: one pass over the files that probes every window, marks suspects and records the echo."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bitvec
from ..functions.hashing import FilterParams, digest_hashes, joined_hash, piece_hashes, positions, turn
from ..schemas import HITS
from .catalogue import Catalogue
from .kernels import Once, Screen, eight_bytes


def screen_with(spark: SparkSession, files: DataFrame, p: FilterParams, near: np.ndarray, far: np.ndarray, with_gram: bool = False) -> DataFrame:
    """Rows of ``HITS``: one per hit, and one per batch (``off`` null) with its probe counts."""
    shared = spark.sparkContext.broadcast((near, far))
    names = [x.split()[0] for x in HITS.split(", ")]
    types = [{"bigint": pa.int64(), "string": pa.string(), "binary": pa.binary()}[x.split()[1]] for x in HITS.split(", ")]

    def run(batches):
        scan = Screen(p, *shared.value)
        for batch in batches:
            content = [x or b"" for x in batch.column(3).to_pylist()]
            sizes = np.array([len(x) for x in content], np.int64)
            raw = b"".join(content)
            data, ends = np.frombuffer(raw, np.uint8), np.cumsum(sizes)
            scan.windows = scan.near_probes = scan.far_probes = 0
            for pos, h1, h2 in scan.slices(data, ends):
                owner = np.searchsorted(ends, pos, "right")
                take = pa.array(owner, pa.int64())
                grams = [raw[i : i + p.window] for i in pos.tolist()] if with_gram else None
                zero = pa.array(np.zeros(len(pos), np.int64))
                yield pa.RecordBatch.from_arrays([*(batch.column(i).cast(types[i]).take(take) for i in range(3)), pa.array(pos - (ends - sizes)[owner], pa.int64()), pa.array(h1, pa.int64()), pa.array(h2, pa.int64()), pa.array(grams, pa.binary()) if with_gram else pa.nulls(len(pos), pa.binary()), zero, zero, zero], names=names)
            yield pa.RecordBatch.from_arrays([pa.array([None], t) for t in types[:7]] + [pa.array([x], pa.int64()) for x in (scan.windows, scan.near_probes, scan.far_probes)], names=names)

    return files.select("file_id", "client_id", "kind", "content").mapInArrow(run, HITS)


PIECE = 4 << 20


def pieces(sizes: np.ndarray) -> Iterator[tuple[int, int]]:
    """All rows in ranges of about ``PIECE`` bytes at most; a row that is larger has a range of its own."""
    first, held = 0, 0
    for i, n in enumerate(sizes.tolist()):
        if i > first and held + n > PIECE:
            yield first, i
            first, held = i, 0
        held += n
    if first < len(sizes):
        yield first, len(sizes)


def grams_with(files: DataFrame, key: Column, p: FilterParams, near: np.ndarray, far: np.ndarray) -> DataFrame:
    """``grams_with_any`` of one filter."""
    return grams_with_any(files, key, [(p, near, far)])


def grams_with_any(files: DataFrame, key: Column, filters: list[tuple[FilterParams, np.ndarray, np.ndarray]]) -> DataFrame:
    """(key, gram): the windows that pass the filter of their length, with a number of their file such as its id.
    Contents are read once for all filters. Repeats are left out where they are found, a slice of the contents at a
    time, so that a filter which most windows pass costs neither memory nor rows; those of batches with different keys
    stay. Contents of a batch are copied a piece at a time, however large it is."""
    shared = files.sparkSession.sparkContext.broadcast(filters)

    def run(batches):
        scans, known = [(Screen(*x), Once(x[0].window)) for x in shared.value], None
        for batch in batches:
            keys = batch.column(0).dictionary_encode(null_encoding="encode")
            code = np.asarray(keys.indices)
            if known is None or not keys.dictionary.equals(known):  # keys are numbered by batch
                known = keys.dictionary
                for _, once in scans:
                    once.forget()
            for first, last in pieces(np.asarray(pc.binary_length(batch.column(1)).fill_null(0))):
                content = [x or b"" for x in batch.column(1).slice(first, last - first).to_pylist()]
                ends = np.cumsum([len(x) for x in content])
                raw = b"".join([*content, b"\0" * 8])
                data = np.frombuffer(raw, np.uint8)
                eight = eight_bytes(data)
                for scan, once in scans:
                    for pos, h1, _ in scan.slices(data[:-8], ends):
                        key_of = code[first + np.searchsorted(ends, pos, "right")]
                        new = once(eight, pos, h1, key_of)
                        grams = pa.array([raw[i : i + scan.p.window] for i in pos[new].tolist()], pa.binary())
                        yield pa.RecordBatch.from_arrays([keys.dictionary.take(pa.array(key_of[new])), grams], names=["key", "gram"])

    return files.select(key.cast("bigint").alias("key"), "content").mapInArrow(run, "key bigint, gram binary")


def no_hits(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], HITS)


def screen(files: DataFrame, cat: Catalogue) -> DataFrame:
    """Pattern screen of the files against a catalogue."""
    return screen_with(files.sparkSession, files, cat.params, cat.words["pattern_near"], cat.words["pattern_far"])


def windows_of(files: DataFrame, w: int) -> DataFrame:
    """(file_id, off, gram): each window as a row of its own, without the content beside it."""
    n = F.octet_length("content")
    each = F.transform(F.sequence(F.lit(0), n - w), lambda i: F.struct(i.cast("bigint").alias("off"), F.substring(F.col("content"), i + 1, F.lit(w)).alias("gram")))
    return files.where(n >= w).select("file_id", F.explode(each).alias("x")).select("file_id", "x.off", "x.gram")


def screen_sql(files: DataFrame, bits: DataFrame, p: FilterParams) -> DataFrame:
    """The same hits with native expressions only: every window is a row that is probed where it is, near bits first;
    survivors alone get the second hash and meet the far bits. The near part is broadcast, as it fits a cache."""
    w, n = p.window, F.octet_length("content")
    codes = F.transform(F.split(F.decode("content", "ISO-8859-1"), ""), lambda c: F.ascii(c))
    coded = files.where(n >= w).select("file_id", n.alias("n"), codes.alias("codes"))
    pieces = coded.select("file_id", "n", "codes", piece_hashes(F.col("codes"), F.col("n"), w, 1).alias("pieces"))
    at = pieces.select("file_id", "codes", "pieces", F.explode(F.sequence(F.lit(0), F.col("n") - w)).alias("i"))
    out = at.select("file_id", F.col("i").cast("bigint").alias("off"), joined_hash(F.col("pieces"), F.col("i"), w).alias("h1"), F.slice("codes", F.col("i") + 1, w).alias("own"))
    for j in range(p.k):
        if j == 1:
            out = second_hash(out)
        part, size = ("near", p.near_bits) if j < p.s else ("far", p.far_bits)
        pos = F.pmod(F.col("h1") + j * F.col("h2") if j else F.col("h1"), F.lit(size))
        # never null, distinct and an inner join: else a test for nulls or a semi join moves below, to rows with whole contents
        own = bits.where(F.col("part") == f"pattern_{part}").select("pos").distinct()
        out = out.withColumn("pos", F.coalesce(pos, F.lit(0))).join(F.broadcast(own) if part == "near" else own, "pos").drop("pos")
    return (out if p.k > 1 else second_hash(out)).select("file_id", "off", "h1", "h2")


def second_hash(windows: DataFrame) -> DataFrame:
    h2 = F.aggregate("own", F.lit(0).cast("bigint"), turn(2)).bitwiseOR(F.lit(1).cast("bigint"))
    return windows.select("file_id", "off", "h1", h2.alias("h2"))


def screen_exact_grams(files: DataFrame, fragments: DataFrame, w: int) -> DataFrame:
    """Suspects of a screen without hash errors: exact equality of windows and fragments."""
    return windows_of(files, w).join(fragments.select("gram").distinct(), "gram", "left_semi").select("file_id").distinct()


def screen_digests(hashes: DataFrame, cat: Catalogue) -> DataFrame:
    """Rows (with ``digest``) whose digest passes the digest filter, and their base hashes."""
    h1, h2 = digest_hashes(F.col("digest"))
    spots = hashes.select("digest").distinct().withColumns({"h1": h1, "h2": h2})
    all_bits = F.array_distinct(positions(F.col("h1"), F.col("h2"), cat.params, "digest"))
    probes = spots.select("digest", "h1", "h2", F.explode(all_bits).alias("p"), F.size(all_bits).alias("need")).select("digest", "h1", "h2", "need", "p.part", "p.pos")
    ok = probes.join(cat.bits, ["part", "pos"], "left_semi").groupBy("digest", "h1", "h2", "need").agg(F.count("*").alias("n")).where("n = need")
    return hashes.join(ok.select("digest", "h1", "h2"), "digest")


def echo(hits: DataFrame, p: FilterParams, part: str = "pattern", *keys: str) -> DataFrame:
    """The bits that the hits touched: the second vector."""
    return bitvec.set_bits(hits.select(*keys, "h1", "h2").distinct(), positions(F.col("h1"), F.col("h2"), p, part), *keys)


def counters(hits: DataFrame) -> DataFrame:
    return hits.where("off is null").agg(*(F.sum(c).alias(c) for c in ("windows", "near_probes", "far_probes")))
