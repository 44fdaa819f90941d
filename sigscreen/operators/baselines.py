"""Exact scanners that try every signature on every file, and the single-filter prescreen."""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bitvec
from ..functions.hashing import FilterParams, np_table, positions
from .catalogue import Catalogue, hashed_fragments, select_fragments, signature_grams
from .confirm import candidates
from .kernels import AhoCorasick, WuManber, roll_hash
from .screen import screen_with

MAX_DRIVER_PATTERNS = 100_000  # signatures of one pass; more take several passes
AUTOMATON_BYTES = 1 << 17  # of the strings of one automaton
OUT = "file_id bigint, file_kind string, sig_id bigint, visits bigint, states bigint"


def _blocks(sigs: DataFrame) -> Iterator[list]:
    """The signatures in lists of about ``MAX_DRIVER_PATTERNS``."""
    cols = sigs.select("sig_id", "kind", "pattern", "runs", "regex")
    rows = cols.limit(MAX_DRIVER_PATTERNS + 1).collect()
    if len(rows) <= MAX_DRIVER_PATTERNS:
        yield rows
        return
    k = -(-2 * sigs.count() // MAX_DRIVER_PATTERNS)
    for i in range(k):
        yield cols.where(F.pmod(F.xxhash64("sig_id"), F.lit(k)) == i).collect()


def _scan(files: DataFrame, make) -> DataFrame:
    """``make`` gives, on the executor, a function from the bytes of some files and where they end to pairs of
    file and signature, and two counters."""

    def run(batches):
        scan = make()
        for b in batches:
            content = [x or b"" for x in b.column(2).to_pylist()]
            ends = np.cumsum([len(x) for x in content])
            pairs, visits, states = scan(b"".join(content), ends)
            file, sig = (pa.array([x[k] for x in pairs], pa.int64()) for k in (0, 1))
            ids, kinds = b.column(0).cast(pa.int64()).take(file), b.column(1).take(file)
            one = lambda *x: pa.array([*x], pa.int64())
            zero = pa.array(np.zeros(len(pairs), np.int64))
            names = [x.split()[0] for x in OUT.split(", ")]
            yield pa.RecordBatch.from_arrays([ids, kinds, sig, zero, zero], names=names)
            yield pa.RecordBatch.from_arrays([one(None), pa.array([None], pa.string()), one(None), one(visits), one(states)], names=names)

    return files.select("file_id", "kind", "content").mapInArrow(run, OUT)


def inside(found: np.ndarray, where: np.ndarray, size: np.ndarray, ends: np.ndarray) -> set[tuple[int, int]]:
    """(file, pattern) of the occurrences that do not cross the end of a file."""
    file = np.searchsorted(ends, where, "right")
    ok = where + size[found] <= ends[np.minimum(file, len(ends) - 1)] if len(found) else np.zeros(0, bool)
    return set(zip(file[ok].tolist(), found[ok].tolist()))


def _automata(strings: list[bytes]) -> list[tuple[AhoCorasick, list[int]]]:
    """Automata over the strings, each over about ``AUTOMATON_BYTES``, with the strings' numbers."""
    out, own, size = [], [], 0
    for i, x in enumerate(strings):
        if own and size + len(x) > AUTOMATON_BYTES:
            out.append(own)
            own, size = [], 0
        own.append(i)
        size += len(x)
    return [(AhoCorasick([strings[i] for i in x]), x) for x in [*out, own] if x]


def _passes(files: DataFrame, sigs: DataFrame, scanner) -> DataFrame:
    """One pass over the files for each block of signatures; none if there are no signatures."""
    spark, out = files.sparkSession, None
    for rows in _blocks(sigs):
        if rows:
            got = _scan(files, scanner(spark.sparkContext.broadcast([r.asDict(recursive=True) for r in rows])))
            out = got if out is None else out.unionByName(got)
    return spark.createDataFrame([], OUT) if out is None else out


def aho_corasick_scan(files: DataFrame, sigs: DataFrame) -> DataFrame:
    """Literals and wildcards by automaton over all their runs; a regex decides where all runs of a wildcard
    occur. Counter rows have a null ``sig_id``, the bytes read and the distinct states visited."""

    def scanner(shared):
        def make():
            strings, owner = [], []
            for k, r in enumerate(shared.value):
                for x in r["runs"]:
                    strings.append(bytes(x["bytes"]))
                    owner.append(k)
            need: dict[int, int] = defaultdict(int)
            for k in owner:
                need[k] += 1
            regex = {k: re.compile(r["regex"].encode()) for k, r in enumerate(shared.value) if r["kind"] != "literal"}
            automata = [(a, own, np.array([len(strings[i]) for i in own], np.int64)) for a, own in _automata(strings)]

            def scan(raw: bytes, ends: np.ndarray):
                have: dict[tuple[int, int], int] = defaultdict(int)
                states = 0
                for a, own, size in automata:
                    a.seen[:] = False
                    for f, p in inside(*a.find(raw, track=True), size, ends):
                        have[f, owner[own[p]]] += 1
                    states += int(a.seen.sum())
                begin = np.append(0, ends)
                # runs without bytes can't be found, so a signature of gaps only never matches here
                ids = [(f, shared.value[k]["sig_id"]) for (f, k), n in have.items() if n == need[k] and (k not in regex or regex[k].search(raw, int(begin[f]), int(ends[f])))]
                return ids, len(raw) * len(automata), states

            return scan

        return make

    return _passes(files, sigs, scanner)


def wu_manber_scan(files: DataFrame, sigs: DataFrame, block: int = 3) -> DataFrame:
    """Literals by block shift table; the counter is the number of table lookups."""

    def scanner(shared):
        def make():
            ids = [r["sig_id"] for r in shared.value]
            strings = [bytes.fromhex(r["pattern"]) for r in shared.value]
            size = np.array([len(x) for x in strings], np.int64)
            wm = WuManber(strings, block)

            def scan(raw: bytes, ends: np.ndarray):
                before = wm.lookups
                return [(f, ids[p]) for f, p in inside(*wm.find(raw), size, ends)], wm.lookups - before, 0

            return scan

        return make

    return _passes(files, sigs.where("kind = 'literal'"), scanner)


def found_of(scan: DataFrame) -> DataFrame:
    return scan.where("sig_id is not null").select("file_id", "file_kind", "sig_id").distinct()


def pattern_scan(files: DataFrame, sigs: DataFrame) -> DataFrame:
    """Exact pattern baseline: shift table for literals, automaton for wildcards."""
    return found_of(wu_manber_scan(files, sigs)).unionByName(found_of(aho_corasick_scan(files, sigs.where("kind = 'wild'")))).distinct()


def digest_scan(hashes: DataFrame, digests: DataFrame) -> DataFrame:
    return hashes.select("file_id", "digest").join(digests.select("sig_id", "digest"), "digest").select("file_id", "sig_id").distinct()


def exact_scan(files: DataFrame, sigs: DataFrame, digests: DataFrame | None = None, kinds: tuple[str, ...] = ("digest", "pattern")) -> DataFrame:
    """(file_id, sig_id): all signatures on all files."""
    out = []
    if "pattern" in kinds:
        out.append(pattern_scan(files, sigs).select("file_id", "sig_id"))
    if "digest" in kinds and digests is not None:
        out.append(digest_scan(files.select("file_id", F.md5("content").alias("digest")), digests))
    found = out[0]
    for x in out[1:]:
        found = found.unionByName(x)
    return found.distinct()


def contains_scan(files: DataFrame, literals: DataFrame) -> DataFrame:
    """The plain theta join, as the reference on small data; Spark decides whether the literals fit a broadcast."""
    body = literals.select("sig_id", F.unhex("pattern").alias("body"))
    return files.join(body, F.contains(F.col("content"), F.col("body"))).select("file_id", "sig_id")


def rabin_karp_exact(files: DataFrame, sigs: DataFrame, w: int) -> DataFrame:
    """Windows whose rolling hash is that of a literal's first ``w`` bytes, by lookup among all such hashes; only
    those become rows, and one comparison of bytes per literal with that hash decides."""
    heads = sigs.where("kind = 'literal'").select("sig_id", F.unhex("pattern").alias("body")).where(F.octet_length("body") >= w)
    heads = hashed_fragments(heads.withColumn("gram", F.substring(F.col("body"), 1, w)), w)
    spark, table = files.sparkSession, np_table(1)
    known = spark.sparkContext.broadcast(np.unique(np.array([r.h1 for r in heads.select("h1").distinct().collect()], np.uint32)))

    def run(batches):
        for b in batches:
            content = [x or b"" for x in b.column(1).to_pylist()]
            ends = np.cumsum([len(x) for x in content])
            h = roll_hash(np.frombuffer(b"".join(content), np.uint8), w, table)
            k = np.searchsorted(known.value, h)
            at = np.flatnonzero(known.value[np.minimum(k, len(known.value) - 1)] == h) if len(known.value) else np.zeros(0, np.int64)
            file = np.searchsorted(ends, at, "right")
            ok = at + w <= ends[file]
            at, file = at[ok], file[ok]
            begin = np.append(0, ends)[file]
            yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()).take(pa.array(file, pa.int64())), pa.array(at - begin, pa.int64()), pa.array(h[at].astype(np.int64))], names=["file_id", "off", "h1"])

    spots = files.select("file_id", "content").mapInArrow(run, "file_id bigint, off bigint, h1 bigint")
    tries = spots.join(heads.select("sig_id", "h1", "body"), "h1").join(files.select("file_id", "content"), "file_id")
    same = F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.octet_length("body")) == F.col("body")
    return tries.where(same).select("file_id", "sig_id").distinct()


def flat_filter(fragments: DataFrame, p: FilterParams):
    bits = bitvec.to_bitmaps(bitvec.set_bits(fragments, positions(F.col("h1"), F.col("h2"), p, "flat")))
    return bitvec.pair(bits, "flat", 8, p.far_bits)


def rabin_karp_bloom(files: DataFrame, cat_sigs: DataFrame, p: FilterParams) -> DataFrame:
    """Windows through one flat filter; each hit is verified against the literals with its hash."""
    fragments = hashed_fragments(select_fragments(signature_grams(cat_sigs, p.window), None), p.window)
    hits = screen_with(files.sparkSession, files, p, *flat_filter(fragments, p))
    body = cat_sigs.select("sig_id", F.unhex("pattern").alias("body"))
    tries = candidates(hits, fragments).join(body, "sig_id").select("file_id", "sig_id", (F.col("off") - F.col("pos")).alias("at"), "body").where("at >= 0").distinct()
    return tries.join(files.select("file_id", "content"), "file_id").where(F.substring(F.col("content"), (F.col("at") + 1).cast("int"), F.octet_length("body")) == F.col("body")).select("file_id", "sig_id").distinct()


def plain_prescreen(files: DataFrame, cat_sigs: DataFrame, p: FilterParams) -> tuple[DataFrame, DataFrame]:
    """One flat filter, no echo, digests off: suspects are scanned with all literals. (found, hits)"""
    fragments = hashed_fragments(select_fragments(signature_grams(cat_sigs, p.window), None), p.window)
    hits = screen_with(files.sparkSession, files, p, *flat_filter(fragments, p))
    suspects = files.join(hits.where("off is not null").select("file_id").distinct(), "file_id", "left_semi")
    short = cat_sigs.where(F.octet_length(F.unhex("pattern")) < p.window)
    found = found_of(wu_manber_scan(suspects, cat_sigs)).unionByName(found_of(wu_manber_scan(files, short)))
    return found.select("file_id", "sig_id").distinct(), hits
