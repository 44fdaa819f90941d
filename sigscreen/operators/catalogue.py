"""Catalogue compilation: grammar, windows of signatures, document frequency, choice of fragments, bits."""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bitvec
from ..functions.hashing import FilterParams, digest_hashes, np_table, positions
from ..functions.models import auto_params
from ..schemas import RUNS
from ..sources.shared import written
from .kernels import rotl

TOKEN = re.compile(r"\?\?|\*|\{(\d+)\}|\{(\d+)-(\d+)\}|\{-(\d+)\}|\{(\d+)-\}|\(([0-9a-fA-F|]+)\)|([0-9a-fA-F]{2})")
NO_LIMIT = 1 << 30


def parse_pattern(pattern: str) -> tuple[list[tuple[bytes, int, int]], str]:
    """Fixed runs with the gap before each (least, most), and a regex over one character per byte.

    Hex pairs are fixed bytes; ``??`` is any byte, ``{n}``, ``{n-m}``, ``{-m}``, ``{n-}`` and ``*`` are gaps,
    ``(aa|bb)`` is a choice, which ends a run and counts as a gap of its lengths."""
    runs: list[tuple[bytes, int, int]] = []
    regex, run, low, high, at = ["(?s)"], b"", 0, 0, 0

    def close():
        nonlocal run, low, high
        if run:
            runs.append((run, low, high))
            run, low, high = b"", 0, 0

    for m in TOKEN.finditer(pattern):
        if m.start() != at:
            raise ValueError(f"unknown token at {at} of a pattern")
        at = m.end()
        if m[7]:
            run += bytes.fromhex(m[7])
            regex.append(f"\\x{m[7].lower()}")
            continue
        close()
        if m[6]:
            options = m[6].split("|")
            if any(len(o) % 2 or not o for o in options):
                raise ValueError("a choice needs whole bytes")
            sizes = [len(o) // 2 for o in options]
            a, b = min(sizes), max(sizes)
            regex.append("(?:" + "|".join("".join(f"\\x{o[i:i + 2].lower()}" for i in range(0, len(o), 2)) for o in options) + ")")
        else:
            t = m[0]
            a, b = (1, 1) if t == "??" else (0, NO_LIMIT) if t == "*" else (int(m[1]),) * 2 if m[1] else (int(m[2]), int(m[3])) if m[2] else (0, int(m[4])) if m[4] else (int(m[5]), NO_LIMIT)
            if a > b:
                raise ValueError("a gap's bounds are in the wrong order")
            regex.append(f".{{{a},{'' if b >= NO_LIMIT else b}}}")
        low, high = low + a, min(NO_LIMIT, high + b)
    if at != len(pattern):
        raise ValueError(f"unknown token at {at} of a pattern")
    close()
    return runs, "".join(regex)


def with_runs(sigs: DataFrame) -> DataFrame:
    """Pattern signatures with ``runs`` and ``regex``; literals need no Python."""
    lit = sigs.where("kind = 'literal'").select("*", F.array(F.struct(F.unhex("pattern").alias("bytes"), F.lit(0).alias("gap_min"), F.lit(0).alias("gap_max"))).cast(RUNS).alias("runs"), F.lit("").alias("regex"))

    def parse(batches):
        for b in batches:
            got = [parse_pattern(p) for p in b["pattern"]]
            yield b.assign(runs=[[{"bytes": r, "gap_min": a, "gap_max": z} for r, a, z in runs] for runs, _ in got], regex=[x for _, x in got])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in sigs.schema) + f", runs {RUNS}, regex string"
    return lit.unionByName(sigs.where("kind = 'wild'").mapInPandas(parse, schema))


def signature_grams(sigs: DataFrame, w: int) -> DataFrame:
    """(sig_id, run_no, pos, gram): the windows inside the fixed runs of each signature, from the left."""
    runs = sigs.select("sig_id", F.posexplode("runs").alias("run_no", "run")).select("sig_id", "run_no", F.col("run.bytes").alias("b")).where(F.octet_length("b") >= w)
    each = runs.select("sig_id", "run_no", "b", F.explode(F.sequence(F.lit(0), F.octet_length("b") - w)).alias("pos"))
    return each.select("sig_id", "run_no", "pos", F.substring(F.col("b"), F.col("pos") + 1, F.lit(w)).alias("gram"))


def hashed_fragments(fragments: DataFrame, w: int) -> DataFrame:
    """``fragments`` with the base hashes of ``gram``, the values of ``hashing.gram_hashes``, a batch at a time."""
    fields = fragments.schema.fields
    at, names = fragments.columns.index("gram"), [*fragments.columns, "h1", "h2"]
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in fields), "h1 bigint, h2 bigint"])
    t1, t2 = np_table(1), np_table(2)

    def run(batches):
        for batch in batches:
            grams = np.frombuffer(b"".join(batch.column(at).to_pylist()), np.uint8).reshape(-1, w)
            h1, h2 = (np.bitwise_xor.reduce([rotl(t[grams[:, i]], w - 1 - i) for i in range(w)]).astype(np.int64) for t in (t1, t2))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(h1), pa.array(h2 | 1)], names=names)

    return fragments.mapInArrow(run, schema)


def filter_for(n: int, w: int) -> FilterParams:
    """A filter for an exact check afterwards: about 16 bits for each of ``n`` items."""
    far = min(1 << 32, 1 << max(18, (16 * max(1, n) - 1).bit_length()))
    return FilterParams(min(far, 1 << 22), far, 2, 4, w)


MOST_GRAMS = 1 << 28  # windows of one temporary filter; more take several passes


MOST_JOINED = 1 << 17  # windows that a broadcast join may hold


def gram_places(grams: DataFrame, files: DataFrame, w: int | Sequence[int], key: Column | None = None) -> DataFrame:
    """(file_id, gram): files with a window of ``grams``, or (key, gram) with a coarser ``key`` of the files. The windows
    become a temporary filter of a size that fits their number; files are screened with it, so that only a few windows
    of the files are ever rows, each once for a key and batch, and an exact join on the window's bytes removes the
    filter's errors. Windows may have several lengths ``w``, each with a filter of its own, for which files are read once."""
    from .screen import grams_with_any

    parts = []
    for x in [w] if isinstance(w, int) else sorted(set(w)):
        own = grams if isinstance(w, int) else grams.where(F.octet_length("gram") == x)
        distinct = written(hashed_fragments(own.select("gram").distinct(), x), "grams")
        n = distinct.count()
        k = max(1, -(-n // MOST_GRAMS))
        for i in range(k):
            parts.append((distinct if k == 1 else distinct.where(F.pmod(F.xxhash64("gram"), F.lit(k)) == i), -(-n // k), x))
    out = None
    for group in passes(parts):
        filters, real = [], None
        for some, n, x in group:
            p = filter_for(n, x)
            filters.append((p, *bitvec.pair(bitvec.to_bitmaps(bitvec.set_bits(some, positions(F.col("h1"), F.col("h2"), p, "tmp"))), "tmp", p.near_bits, p.far_bits)))
            real = some.select("gram") if real is None else real.unionByName(some.select("gram"))
        real = F.broadcast(real) if sum(n for _, n, _ in group) <= MOST_JOINED else real
        got = grams_with_any(files, F.col("file_id") if key is None else key, filters).join(real, "gram", "left_semi").select("key", "gram").distinct()
        out = got if out is None else out.unionByName(got)
    return out.withColumnRenamed("key", "file_id") if key is None else out


def passes(parts: list[tuple[DataFrame, int, int]]) -> list[list[tuple[DataFrame, int, int]]]:
    """(windows, number, length) in groups for one pass each, of about ``MOST_GRAMS`` windows at most."""
    out, held = [], 0
    for part in parts:
        if not out or held + part[1] > MOST_GRAMS:
            out.append([])
            held = 0
        out[-1].append(part)
        held += part[1]
    return out


def doc_freq(grams: DataFrame, clean: DataFrame, w: int) -> DataFrame:
    """(gram, df): clean files per window, for windows that occur in one at least."""
    return gram_places(grams, clean, w).groupBy("gram").agg(F.count("*").alias("df"))


def clean_seen(grams: DataFrame, clean: DataFrame, w: int | Sequence[int]) -> DataFrame:
    """Windows that occur in clean files: existence only."""
    return gram_places(grams, clean, w, F.lit(0)).select("gram")


def common(grams: DataFrame, clean: DataFrame, w: int, max_df: int = 0) -> DataFrame:
    """Windows that occur in more than ``max_df`` clean files; files are counted only where the number matters."""
    return doc_freq(grams, clean, w).where(F.col("df") > max_df).select("gram") if max_df > 0 else clean_seen(grams, clean, w)


def select_fragments(grams: DataFrame, barred: DataFrame | None, *keys: str) -> DataFrame:
    """(sig_id, run_no, pos, gram): each signature's first window that is not ``barred``, or its first one at all; with
    ``keys`` before it, one for each of them."""
    if barred is not None:
        grams = grams.join(barred.select("gram"), "gram", "left_anti")
    best = grams.groupBy(*keys, "sig_id").agg(F.min_by(F.struct("run_no", "pos", "gram"), F.struct("run_no", "pos")).alias("x"))
    return best.select(*keys, "sig_id", "x.run_no", "x.pos", "x.gram")


def route(sigs: DataFrame, fragments: DataFrame, w: int) -> DataFrame:
    """(sig_id, route, reason): pattern, digest, or residual because all runs are short or all windows common."""
    short = ~F.exists("runs", lambda r: F.octet_length(r["bytes"]) >= w)
    joined = sigs.join(fragments.select("sig_id", F.lit(True).alias("has")), "sig_id", "left")
    return joined.select("sig_id", F.when(F.col("has"), "pattern").otherwise("residual").alias("route"), F.when(F.col("has"), "").when(short, "short").otherwise("high_df").alias("reason"))


@dataclass
class Catalogue:
    """A compiled version: tables, and the packed bits of both vector pairs on the driver."""

    params: FilterParams
    sigs: DataFrame
    fragments: DataFrame
    routes: DataFrame
    digests: DataFrame
    bits: DataFrame
    words: dict[str, np.ndarray] = field(default_factory=dict)
    counts: dict[tuple[str, str], int] = field(default_factory=dict)  # by kind and route

    @property
    def residual(self) -> DataFrame:
        return self.sigs.join(self.routes.where("route = 'residual'").select("sig_id"), "sig_id", "left_semi")

    def has(self, kind: str | None = None, route: str | None = None) -> bool:
        """Whether there is a signature of the kind and route."""
        return any(n for (k, r), n in self.counts.items() if kind in (None, k) and route in (None, r))


#: What sizes a filter when no parameters are given: false suspects among files of so many bytes, and a cache.
TARGET_FPR, FILE_BYTES, CACHE_BYTES = 0.01, 1 << 16, 1 << 19


def compile_catalogue(spark: SparkSession, sigs: DataFrame, clean: DataFrame | None, params: FilterParams | None = None, *, use_df: bool = True, max_df: int = 0, window: int = 12) -> Catalogue:
    """Step one: digests go into their filter whole; of each pattern one window that clean files do not
    have; what has none is residual. Without ``params``, the far part is sized for the number of fragments."""
    w = params.window if params else window
    patterns = written(with_runs(sigs.where("kind in ('literal', 'wild')")), "patterns")
    grams = signature_grams(patterns, w)
    barred = common(grams, clean, w, max_df) if use_df and clean is not None else None
    fragments = written(hashed_fragments(select_fragments(grams, barred), w), "fragments")
    digests = sigs.where("kind = 'digest'").select("sig_id", F.lower("digest").alias("digest"))
    d1, d2 = digest_hashes(F.col("digest"))
    digests = digests.withColumns({"h1": d1, "h2": d2})
    routes = route(patterns, fragments, w)
    counted = routes.join(patterns.select("sig_id", "kind"), "sig_id").groupBy("kind", "route").agg(F.count("*").alias("n"))
    counted = counted.unionByName(digests.agg(F.lit("digest").alias("kind"), F.lit("digest").alias("route"), F.count("*").alias("n")))
    counts = {(r.kind, r.route): r.n for r in counted.collect()}
    n = sum(x for (_, r), x in counts.items() if r == "pattern")
    p = params or auto_params(max(1, n, counts["digest", "digest"]), TARGET_FPR, FILE_BYTES, CACHE_BYTES, w)
    bits = bitvec.set_bits(fragments, positions(F.col("h1"), F.col("h2"), p, "pattern")).unionByName(bitvec.set_bits(digests, positions(F.col("h1"), F.col("h2"), p, "digest")))
    bits = written(bits, "bits")
    near, far = bitvec.pair(bitvec.to_bitmaps(bits.where("part like 'pattern%'")), "pattern", p.near_bits, p.far_bits)
    return Catalogue(p, patterns, fragments, routes, digests, bits, {"pattern_near": near, "pattern_far": far}, counts)


def groups_of(sigs: DataFrame, most_bits: int | None = None) -> list[DataFrame]:
    """The signatures in as many parts as have vectors that can be broadcast."""
    k = max(1, -(-sigs.count() * 64 // (most_bits or bitvec.MAX_BROADCAST_BITS)))
    return [sigs] if k == 1 else [sigs.where(F.pmod(F.xxhash64("sig_id"), F.lit(k)) == i) for i in range(k)]


# Projected signature sets

def project_literals(literals: DataFrame, factor: int, seed: int = 1) -> DataFrame:
    """``factor`` copies of each literal with its bytes in a pseudo-random order."""
    n = F.octet_length("b")
    rows = literals.select("sig_id", F.unhex("pattern").alias("b"), F.explode(F.sequence(F.lit(1), F.lit(factor))).alias("copy"))
    order = F.transform(F.sequence(F.lit(1), n), lambda i: F.struct(F.md5(F.concat_ws(":", F.lit(seed), "copy", "sig_id", i).cast("binary")).alias("k"), F.hex(F.substring("b", i, F.lit(1))).alias("x")))
    # the mixed bytes first: a new column named sig_id must not shadow the one in the order's key
    mixed = rows.select("sig_id", "copy", F.array_join(F.transform(F.array_sort(order), lambda s: s["x"]), "").alias("pattern"))
    return mixed.select((F.col("sig_id") * 1000 + F.col("copy") + 1_000_000).alias("sig_id"), F.lit("literal").alias("kind"), "pattern", F.lit(None).cast("string").alias("digest"))


def project_digests(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    return spark.range(n).select((F.col("id") + 2_000_000_000).alias("sig_id"), F.lit("digest").alias("kind"), F.lit(None).cast("string").alias("pattern"), F.md5(F.concat_ws(":", F.lit(seed), "id").cast("binary")).alias("digest"))


def project_catalogue(literals: DataFrame, digests: DataFrame, digest_share: float = 0.84) -> DataFrame:
    """The literals with as many digests as make the share: the given ones and, for the rest, projected ones."""
    n, have = round(literals.count() * digest_share / (1 - digest_share)), digests.count()
    return literals.unionByName(digests).unionByName(project_digests(literals.sparkSession, max(0, n - have)))


def logical_hits(found: DataFrame, clauses: list[tuple[int, list[list[int]]]]) -> DataFrame:
    """(file_id, sig_id) of logical signatures, each an OR of clauses whose members must all be found."""
    have = found.groupBy("file_id").agg(F.collect_set("sig_id").alias("have"))
    rules = F.array(*(F.struct(F.lit(i).cast("bigint").alias("id"), F.array(*(F.array(*(F.lit(x).cast("bigint") for x in c)) for c in dnf)).alias("dnf")) for i, dnf in clauses))
    return have.select("file_id", F.explode(rules).alias("r"), "have").where(F.exists("r.dnf", lambda c: F.size(F.array_except(c, F.col("have"))) == 0)).select("file_id", F.col("r.id").alias("sig_id"))


def apply_whitelist(found: DataFrame, files: DataFrame, digests: DataFrame) -> DataFrame:
    """Detections without files whose digest is on the white list."""
    good = files.select("file_id", F.md5("content").alias("digest")).join(digests.select("digest"), "digest", "left_semi")
    return found.join(good, "file_id", "left_anti")


def advise_window(sigs: DataFrame, clean: DataFrame, windows: tuple[int, ...] = (6, 8, 10, 12, 14, 16)) -> DataFrame:
    """(w, route, reason, n): residual signatures by window, to weigh accuracy against the residual scan."""
    out = None
    for w in windows:
        grams = signature_grams(sigs, w)
        r = route(sigs, select_fragments(grams, clean_seen(grams, clean, w)), w).groupBy("route", "reason").agg(F.count("*").alias("n")).select(F.lit(w).alias("w"), "route", "reason", "n")
        out = r if out is None else out.unionByName(r)
    return out
