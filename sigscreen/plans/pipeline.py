"""Screen, narrow, confirm: the plan that replaces a substring join of all files with all signatures.

Two driver barriers: the catalogue's bits are broadcast before the screen, and the small echo is complete
before narrowing. Hits, echo and suspects are tiny beside the files; contents are read once by the screen
and again only for suspects.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import FilterParams
from ..operators import baselines, confirm, narrow, screen
from ..operators.catalogue import Catalogue, compile_catalogue, groups_of
from ..sources.files import sections
from ..sources.shared import written


@dataclass
class ScanReport:
    detections: DataFrame  # file_id, file_kind, sig_id, via
    suspects: DataFrame  # file_id, file_kind
    narrowed: DataFrame
    echo: DataFrame
    hits: DataFrame
    seconds: dict[str, float] = field(default_factory=dict)


def scan(files: DataFrame, cat: Catalogue, *, use_screen: bool = True, whole_digests: bool = True, section_digests: bool = False, rescan: bool = False, timed: bool = False) -> ScanReport:
    """Steps two to four over ``files``. Without the screen, the exact scanner does all the work. Classes of
    signatures that the catalogue does not have cost nothing. ``rescan`` confirms by an exact scan of the suspects with the
    narrowed signatures instead of at the hits. Raw files only: leave out both kinds of digests."""
    p = cat.params
    seconds: dict[str, float] = {}
    at = time.perf_counter()

    def lap(name: str):
        nonlocal at
        seconds[name] = time.perf_counter() - at
        at = time.perf_counter()

    parts: list[DataFrame] = []
    kinds = files.select("file_id", F.col("kind").alias("file_kind"))
    if use_screen:
        # hits are few; written, so that echo, narrowing and confirmation share one pass over the contents
        hits = written(screen.screen(files, cat), "hits")
        if cat.has(route="residual"):
            residual = confirm.scan_residual(files, cat.residual).select("file_id", "file_kind", "sig_id", F.lit("residual").alias("via"))
            parts.append(written(residual, "residual") if timed else residual)
        if timed:
            lap("screen")
        real = hits.where("off is not null")
        touched = screen.echo(real, p)
        narrowed = cat.fragments.join(narrow.narrow_indexed(narrow.bit_index(cat.fragments, p), touched), "sig_id", "left_semi")
        suspects = real.select("file_id", F.col("kind").alias("file_kind")).distinct()
        if timed:
            narrowed = written(narrowed, "narrowed")
            lap("narrow")
        if cat.has(route="pattern"):
            content = files.join(suspects.withColumnRenamed("file_kind", "kind"), ["file_id", "kind"], "left_semi")
            found = confirm.confirm_rescan(content, narrowed, cat) if rescan else confirm.confirm_anchored(real, narrowed, content, cat)
            parts.append(found.select("file_id", "file_kind", "sig_id", F.lit("pattern").alias("via")))
    else:
        hits, touched = screen.no_hits(files.sparkSession), cat.bits.where("part like 'pattern%'")
        narrowed, suspects = cat.fragments, kinds
        parts.append(baselines.pattern_scan(files, cat.sigs).withColumn("via", F.lit("exact")))
    if cat.has("digest") and (whole_digests or section_digests):
        rows = []
        if whole_digests:
            rows.append(files.select("file_id", F.col("kind").alias("file_kind"), F.md5("content").alias("digest")))
        if section_digests:
            rows.append(sections(files).select("file_id", "digest").distinct().join(kinds, "file_id").select("file_id", "file_kind", "digest"))
        hashes = rows[0] if len(rows) == 1 else rows[0].unionByName(rows[1])
        passed = screen.screen_digests(hashes, cat) if use_screen else hashes
        parts.append(confirm.confirm_digest(passed, cat.digests).withColumn("via", F.lit("digest")))
    found = files.sparkSession.createDataFrame([], "file_id bigint, file_kind string, sig_id bigint, via string") if not parts else parts[0]
    for x in parts[1:]:
        found = found.unionByName(x)
    if timed:
        found = written(found, "found")
        lap("confirm")
    return ScanReport(found, suspects, narrowed, touched, hits, seconds)


def screen_and_confirm(spark: SparkSession, files: DataFrame, sigs: DataFrame, clean: DataFrame | None, params: FilterParams | None = None, *, use_df: bool = True, most_bits: int | None = None, **options) -> ScanReport:
    """All four steps: files and signatures to detections, with the same result as ``exact_scan``. Without
    ``params``, filters are sized for the signatures, which are compiled and scanned in groups if their vectors would be
    too large to broadcast (``most_bits``)."""
    out = None
    for part in [sigs] if params else groups_of(sigs, most_bits):
        at = time.perf_counter()
        cat = compile_catalogue(spark, part, clean, params, use_df=use_df)
        build = time.perf_counter() - at
        got = scan(files, cat, **options)
        got.seconds = {"build": build} | got.seconds
        out = got if out is None else joined(out, got)
    return out


def joined(a: ScanReport, b: ScanReport) -> ScanReport:
    """The report of two groups of signatures over the same files."""
    both = lambda x, y: x.unionByName(y)
    seconds = {k: a.seconds.get(k, 0) + b.seconds.get(k, 0) for k in {**a.seconds, **b.seconds}}
    return ScanReport(both(a.detections, b.detections), both(a.suspects, b.suspects).distinct(), both(a.narrowed, b.narrowed), both(a.echo, b.echo).distinct(), both(a.hits, b.hits), seconds)


def rewrite_contains_join(files: DataFrame, patterns: DataFrame, params: FilterParams | None = None) -> DataFrame:
    """``files JOIN patterns ON contains(content, pattern)`` with both sides reduced first.

    ``patterns`` has ``sig_id`` and ``pattern`` (hex). Returns (file_id, sig_id)."""
    sigs = patterns.select("sig_id", F.lit("literal").alias("kind"), "pattern", F.lit(None).cast("string").alias("digest"))
    report = screen_and_confirm(files.sparkSession, files, sigs, None, params, use_df=False)
    return report.detections.select("file_id", "sig_id").distinct()
