"""Clients and a server: which bits and signatures travel, and how many bytes they take."""

from __future__ import annotations

import zlib

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from ..functions import bitvec
from ..functions.hashing import FilterParams
from .catalogue import Catalogue
from .narrow import bit_index, narrow_indexed
from .screen import echo


@F.pandas_udf(LongType())
def gzip_bytes(data: pd.Series) -> pd.Series:
    """Bytes after deflate, the size that a message takes on the wire."""
    return data.map(lambda x: 0 if x is None else len(zlib.compress(bytes(x), 6)))


def pattern_bytes(sigs: DataFrame) -> Column:
    return F.coalesce(F.length("pattern") / 2, F.lit(16)).cast("bigint")


def client_echo(hits: DataFrame, p: FilterParams) -> DataFrame:
    """(client_id, part, pos): each client's echo."""
    return echo(hits.where("off is not null"), p, "pattern", "client_id")


def serve(echoes: DataFrame, fragments: DataFrame, p: FilterParams, replicas: int = 1) -> DataFrame:
    """(client_id, sig_id): what the server sends each client, from its postings."""
    rows = echoes.repartition(replicas, "client_id") if replicas > 1 else echoes
    return narrow_indexed(bit_index(fragments, p), rows, "client_id")


def traffic(echoes: DataFrame, served: DataFrame, sigs: DataFrame) -> DataFrame:
    """(client_id, echo_bytes, narrowed_bytes, total_bytes): run-length echo up, signatures down."""
    up = bitvec.rle_bytes(bitvec.runs(echoes, "client_id"), "client_id").groupBy("client_id").agg(F.sum("rle_bytes").cast("bigint").alias("echo_bytes"))
    sizes = sigs.select("sig_id", (F.length("pattern") / 2).cast("bigint").alias("n"))
    down = served.join(sizes, "sig_id").groupBy("client_id").agg(F.sum("n").cast("bigint").alias("narrowed_bytes"))
    out = up.join(down, "client_id", "left").withColumn("narrowed_bytes", F.coalesce("narrowed_bytes", F.lit(0)).cast("bigint"))
    return out.withColumn("total_bytes", F.col("echo_bytes") + F.col("narrowed_bytes"))


def client_confirm(hits: DataFrame, served: DataFrame, files: DataFrame, cat: Catalogue) -> DataFrame:
    """(client_id, file_id, sig_id): each client confirms with the signatures it was sent."""
    from .confirm import confirm_anchored

    found = confirm_anchored(hits, cat.fragments.join(served.select("sig_id").distinct(), "sig_id", "left_semi"), files, cat)
    own = files.select("file_id", F.col("kind").alias("file_kind"), "client_id")
    return found.join(own, ["file_id", "file_kind"]).join(served, ["client_id", "sig_id"], "left_semi").select("client_id", "file_id", "sig_id")


def ship_files(files: DataFrame) -> DataFrame:
    """Bytes per client when files go to the server."""
    return files.groupBy("client_id").agg(F.sum(F.octet_length("content")).cast("bigint").alias("n_bytes"), F.count("*").alias("n_files"))


def server_scan(files: DataFrame, cat: Catalogue) -> DataFrame:
    """(client_id, n_files, n_bytes, n_detections): clients ship all files to a server that screens and confirms."""
    from ..plans.pipeline import scan

    found = scan(files, cat).detections.select("file_id", F.col("file_kind").alias("kind"), "sig_id").distinct()
    n = found.groupBy("file_id", "kind").agg(F.count("*").alias("n"))
    both = files.select("client_id", "file_id", "kind", F.octet_length("content").alias("size")).join(n, ["file_id", "kind"], "left")
    return both.groupBy("client_id").agg(F.count("*").alias("n_files"), F.sum("size").cast("bigint").alias("n_bytes"), F.sum(F.coalesce("n", F.lit(0))).cast("bigint").alias("n_detections"))


def ship_all(sigs: DataFrame) -> DataFrame:
    """Bytes when all signatures go to a client."""
    return sigs.groupBy("kind").agg(F.count("*").alias("n_sigs"), F.sum(pattern_bytes(sigs)).cast("bigint").alias("n_bytes"))


def publish(cat: Catalogue) -> DataFrame:
    """(msg, raw_bytes, wire_bytes) of the initial download: packed bits and the residual set."""
    maps = bitvec.to_bitmaps(cat.bits).select(F.col("part").alias("msg"), F.octet_length("bitmap").cast("bigint").alias("raw"), gzip_bytes("bitmap").alias("wire"))
    rest = cat.residual.select(F.lit("residual").alias("msg"), (F.length("pattern") / 2).cast("bigint").alias("raw"), gzip_bytes(F.unhex("pattern")).alias("wire"))
    return maps.unionByName(rest).groupBy("msg").agg(F.sum("raw").alias("raw_bytes"), F.sum("wire").alias("wire_bytes"))


def add_cover(bits: DataFrame, p: FilterParams, per_mille: int, seed: int = 1) -> DataFrame:
    """The echo with pseudo-random further bits, so that a set bit proves little."""
    spark = bits.sparkSession
    out = bits.select("part", "pos")
    for part, m, on in (("pattern_near", p.near_bits, p.s), ("pattern_far", p.far_bits, p.k - p.s)):
        if on:
            noise = spark.range(m * per_mille // 1000).select(F.lit(part).alias("part"), F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(part), F.lit(seed), "id").cast("binary")), 1, 8), 16, 10).cast("bigint"), F.lit(m)).alias("pos"))
            out = out.unionByName(noise)
    return out.distinct()


def hash_update(fragments: DataFrame) -> DataFrame:
    """(sig_id, h1, h2): eight bytes from which a client sets a new signature's bits itself."""
    return fragments.select("sig_id", "h1", "h2")


class ClientCache:
    """Signatures that a client already has; they act as residual ones and need no network."""

    def __init__(self, have: DataFrame):
        self.have = have.select("client_id", "sig_id").distinct()

    def missing(self, served: DataFrame) -> DataFrame:
        return served.join(self.have, ["client_id", "sig_id"], "left_anti")

    def merge(self, served: DataFrame) -> ClientCache:
        return ClientCache(self.have.unionByName(served.select("client_id", "sig_id")))


def incremental_fetch(before: DataFrame, now: DataFrame, fragments: DataFrame, p: FilterParams) -> DataFrame:
    """Signatures that a repeat scan needs beyond those of the last echo."""
    index = bit_index(fragments, p)
    return narrow_indexed(index, now).join(narrow_indexed(index, before), "sig_id", "left_anti")


def privacy_report(echoes: DataFrame, files: DataFrame) -> DataFrame:
    """Bytes that leave each client with and without the screen."""
    up = bitvec.rle_bytes(bitvec.runs(echoes, "client_id"), "client_id").groupBy("client_id").agg(F.sum("rle_bytes").cast("bigint").alias("echo_bytes"))
    return ship_files(files).join(up, "client_id", "left").select("client_id", F.col("n_bytes").alias("file_bytes"), F.coalesce("echo_bytes", F.lit(0)).cast("bigint").alias("echo_bytes"))


def client_memory(cat: Catalogue, narrowed: DataFrame) -> DataFrame:
    """Bytes that a small client holds: the vectors, the narrowed set that takes their place, the residual set."""
    p = cat.params
    size = lambda rows, name: rows.agg(F.coalesce(F.sum(F.length("pattern") / 2), F.lit(0)).cast("bigint").alias(name))
    own = size(narrowed.join(cat.sigs.select("sig_id", "pattern"), "sig_id"), "narrowed_bytes")
    return own.crossJoin(F.broadcast(size(cat.residual, "residual_bytes"))).select(F.lit(2 * (p.near_bits + p.far_bits) // 8).cast("bigint").alias("vector_bytes"), "narrowed_bytes", "residual_bytes")
