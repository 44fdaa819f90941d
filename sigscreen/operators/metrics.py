"""Cost and accuracy measures over the results of scans."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def file_fpr(files: DataFrame, suspects: DataFrame, found: DataFrame, *by: str) -> DataFrame:
    """Suspects without a detection over files without a detection."""
    clean = files.select("file_id", *by).join(found.select("file_id").distinct(), "file_id", "left_anti")
    marked = clean.join(suspects.select("file_id", F.lit(1).alias("s")).distinct(), "file_id", "left")
    n = F.count("*")
    return marked.groupBy(*by).agg(n.alias("n_clean"), F.sum(F.coalesce("s", F.lit(0))).cast("bigint").alias("n_false"), F.round(F.sum(F.coalesce("s", F.lit(0))) / n, 9).alias("fpr"))


def screen_out(files: DataFrame, sigs: DataFrame, report) -> DataFrame:
    """One row: files and suspects, signatures and narrowed ones, of these the ones that matched nothing, and the
    shares excluded."""
    one = lambda df, name: df.agg(F.count("*").alias(name))
    needless = report.narrowed.select("sig_id").join(report.detections.select("sig_id").distinct(), "sig_id", "left_anti")
    counts = one(files, "n_files")
    for df, name in ((report.suspects, "n_suspects"), (sigs, "n_sigs"), (report.narrowed, "n_narrowed"), (needless, "n_needless")):
        counts = counts.crossJoin(F.broadcast(one(df, name)))  # single rows
    return counts.withColumns({"files_out": F.round(1 - F.col("n_suspects") / F.col("n_files"), 9), "sigs_out": F.round(1 - F.col("n_narrowed") / F.col("n_sigs"), 9)})


def speed_up(seconds: float, baseline_seconds: float) -> float:
    """How many times faster than the baseline."""
    return baseline_seconds / seconds if seconds else float("inf")


def false_negatives(exact: DataFrame, found: DataFrame) -> DataFrame:
    return exact.select("file_id", "sig_id").exceptAll(found.select("file_id", "sig_id"))


def same_result(a: DataFrame, b: DataFrame) -> bool:
    """Whether two sets of detections are equal."""
    return false_negatives(a, b).isEmpty() and false_negatives(b, a).isEmpty()


def coverage_curve(found: DataFrame) -> DataFrame:
    """Cumulative share of detections by rank of the signature."""
    n = found.groupBy("sig_id").agg(F.count("*").alias("detections"))
    rank = Window.orderBy(F.desc("detections"), "sig_id")  # one row per signature that was matched
    return n.select("sig_id", "detections", F.row_number().over(rank).cast("bigint").alias("sig_rank"), F.sum("detections").over(rank.rowsBetween(Window.unboundedPreceding, 0)).cast("bigint").alias("running")).crossJoin(F.broadcast(n.agg(F.sum("detections").alias("total")))).select("sig_id", "sig_rank", "detections", F.round(F.col("running") / F.col("total"), 9).alias("cum_share"))


def share_matched(found: DataFrame, sigs: DataFrame) -> DataFrame:
    return sigs.select("sig_id").join(found.select("sig_id", F.lit(1).alias("hit")).distinct(), "sig_id", "left").agg(F.count("*").alias("n_sigs"), F.count("hit").alias("n_hit"), F.round(F.count("hit") / F.count("*"), 9).alias("share"))


def infection_rate(files: DataFrame, found: DataFrame) -> DataFrame:
    bad = files.select("file_id", F.octet_length("content").alias("n")).join(found.select("file_id", F.lit(1).alias("hit")).distinct(), "file_id", "left")
    return bad.agg(F.count("*").alias("n_files"), F.count("hit").alias("n_infected"), F.round(F.count("hit") / F.count("*"), 9).alias("rate"), F.round(F.sum(F.when(F.col("hit") == 1, F.col("n")).otherwise(0)) / F.sum("n"), 9).alias("byte_rate"))


def throughput(run: Callable[[], object], n_bytes: int, n: int = 3) -> dict[str, float]:
    """First (cold) and mean (warm) rates in MB/s."""
    times = []
    for _ in range(n):
        t = time.perf_counter()
        run()
        times.append(time.perf_counter() - t)
    warm = times[1:] or times
    return {"cold_mb_s": n_bytes / 1e6 / times[0], "mb_s": n_bytes / 1e6 / (sum(warm) / len(warm)), "sec": sum(warm) / len(warm)}
