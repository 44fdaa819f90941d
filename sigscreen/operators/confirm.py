"""Confirmation: the exact predicate on suspects and narrowed signatures only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .catalogue import Catalogue


def candidates(hits: DataFrame, narrowed: DataFrame) -> DataFrame:
    """(file_id, kind, sig_id, off, pos): places where a narrowed signature's fragment may stand. Equality of
    both base hashes is the join key, so the substring search has become an equi-join."""
    spots = hits.where("off is not null").select("file_id", F.col("kind").alias("file_kind"), "off", "h1", "h2")
    return spots.join(narrowed.select("sig_id", "run_no", "pos", "h1", "h2"), ["h1", "h2"])


def confirm_anchored(hits: DataFrame, narrowed: DataFrame, files: DataFrame, cat: Catalogue) -> DataFrame:
    """(file_id, file_kind, sig_id) of literal and wildcard signatures; every hit offset is tried."""
    found = candidates(hits, narrowed)
    content = files.select("file_id", F.col("kind").alias("file_kind"), "content")
    defs = cat.sigs.select("sig_id", F.col("kind").alias("sig_kind"), F.unhex(F.when(F.col("kind") == "literal", F.col("pattern"))).alias("body"), "regex")
    out = []
    if cat.has("literal", "pattern"):
        lit = found.join(defs.where("sig_kind = 'literal'"), "sig_id").select("file_id", "file_kind", "sig_id", (F.col("off") - F.col("pos")).alias("at"), "body").where("at >= 0").distinct()
        same = F.substring(F.col("content"), (F.col("at") + 1).cast("int"), F.octet_length("body")) == F.col("body")
        out.append(lit.join(content, ["file_id", "file_kind"]).where(same).select("file_id", "file_kind", "sig_id"))
    if cat.has("wild", "pattern"):
        wild = found.join(defs.where("sig_kind = 'wild'"), "sig_id").select("file_id", "file_kind", "sig_id", "regex").distinct()
        out.append(wild.join(content, ["file_id", "file_kind"]).where(F.rlike(F.decode("content", "ISO-8859-1"), F.col("regex"))).select("file_id", "file_kind", "sig_id"))
    if not out:
        return files.sparkSession.createDataFrame([], "file_id bigint, file_kind string, sig_id bigint")
    return (out[0] if len(out) == 1 else out[0].unionByName(out[1])).distinct()


def confirm_rescan(suspects: DataFrame, narrowed: DataFrame, cat: Catalogue) -> DataFrame:
    """The same detections by an exact scan of the suspect files with the narrowed signatures only."""
    from .baselines import pattern_scan

    return pattern_scan(suspects, cat.sigs.join(narrowed.select("sig_id"), "sig_id", "left_semi"))


def confirm_digest(passed: DataFrame, digests: DataFrame) -> DataFrame:
    """(file_id, file_kind, sig_id) of rows whose digest is a signature's."""
    return passed.join(digests.select("sig_id", "digest"), "digest").select("file_id", "file_kind", "sig_id").distinct()


def scan_residual(files: DataFrame, residual: DataFrame) -> DataFrame:
    """Residual signatures are tried exactly on every file, whatever the screen says."""
    from .baselines import pattern_scan

    return pattern_scan(files, residual)
