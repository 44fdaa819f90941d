"""Gateway streams: arrivals are screened per micro-batch; rates, deduplication and echoes are stateful.

Streams read slices of a Parquet arrival table with ``availableNow``, so results equal those of a batch.
"""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bitvec
from ..functions.hashing import positions
from ..operators.catalogue import Catalogue
from ..operators.screen import screen
from ..plans.pipeline import scan
from ..sources.shared import shared_dir


def arrivals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, ts, user_id, file_id): a stream over the events table; files are dealt round robin."""
    n = spark.read.parquet(f"{sf_dir}/documents.parquet").count()
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    # a stream reads folders or patterns of files, and event time must have a zone
    src = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parque[t]")
    return src.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", (F.col("event_id") % n).alias("file_id"))


def drained(stream: DataFrame, mode: str, checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over all data that is there now and returns its rows, which are written to the shared folder:
    the last batch in complete mode, all batches in other modes."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    last: list[int] = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/rows/batch={number}")
        last[:] = [number]

    w = stream.writeStream.foreachBatch(keep).outputMode(mode).trigger(availableNow=True)
    w.option("checkpointLocation", checkpoint or f"{base}/checkpoint").start().awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema)
    rows = spark.read.schema(stream.schema)
    return rows.parquet(f"{base}/rows/batch={last[0]}") if mode == "complete" else rows.option("recursiveFileLookup", "true").parquet(f"{base}/rows")


def tumbling(stream: DataFrame, infected: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "365 days") -> DataFrame:
    """Arrivals and infected arrivals per window, tumbling or sliding."""
    hit = infected.select("file_id", F.lit(1).alias("hit")).distinct()
    win = F.window("ts", size, slide) if slide else F.window("ts", size)
    both = stream.withWatermark("ts", late).join(hit, "file_id", "left")
    return both.groupBy(win.alias("w")).agg(F.count("*").alias("n"), F.count("hit").alias("n_hit")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "n_hit")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "365 days") -> DataFrame:
    """Arrivals per user and session."""
    s = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def fresh(stream: DataFrame, digests: DataFrame, horizon: str = "3650 days") -> DataFrame:
    """Arrivals whose content has not been seen within the horizon."""
    known = stream.join(digests, "file_id")
    return known.withWatermark("ts", horizon).dropDuplicatesWithinWatermark(["digest"])


def delayed(stream: DataFrame, every: int, by: str) -> DataFrame:
    """The stream with each ``every``-th arrival's event time ``by`` earlier, and ``late`` marking it."""
    late = F.col("event_id") % every == 0
    return stream.withColumns({"late": late, "ts": F.when(late, F.col("ts") - F.expr(f"interval {by}")).otherwise(F.col("ts"))})


def screened(stream: DataFrame, files: DataFrame, cat: Catalogue, client: Column | None = None) -> DataFrame:
    """Hits of arriving files; stateless, so it runs on a stream as on a table, and late arrivals are screened too.
    ``client`` is what goes by as client, from columns of the stream and of the files."""
    content = stream.join(files, "file_id").select("file_id", (F.col("client_id") if client is None else client.cast("string")).alias("client_id"), "kind", "content")
    return screen(content, cat)


def echo_stream(stream: DataFrame, files: DataFrame, cat: Catalogue) -> DataFrame:
    """Each client's accumulated echo, as bitmaps that are joined by or (update or complete mode)."""
    hits = screened(stream, files, cat).where("off is not null")
    spots = hits.select("client_id", F.explode(positions(F.col("h1"), F.col("h2"), cat.params, "pattern")).alias("p")).select("client_id", "p.part", "p.pos")
    return bitvec.to_bitmaps(spots, "client_id")


def echo_state(stream: DataFrame, files: DataFrame, cat: Catalogue, keep_ms: int = 86_400_000, late: str = "1 day") -> DataFrame:
    """(client_id, ones): bits set so far in each client's echo (update mode). The state is two packed vectors; it is
    given up when a client has not hit anything for ``keep_ms`` of event time."""
    p = cat.params
    # the time travels with the client, as hits have no column for it
    tagged = screened(stream, files, cat, F.concat_ws("|", F.unix_millis("ts").cast("string"), "client_id")).where("off is not null")
    parts = F.split("client_id", "[|]", 2)
    hits = tagged.select(parts[1].alias("client_id"), F.timestamp_millis(parts[0].cast("bigint")).alias("ts"), "h1", "h2").withWatermark("ts", late)

    def step(key, batches, state):
        if state.hasTimedOut:
            state.remove()
            return
        near, far = (np.frombuffer(x, np.uint8).copy() for x in state.get) if state.exists else (np.zeros(-(-p.near_bits // 8), np.uint8), np.zeros(-(-p.far_bits // 8), np.uint8))
        last = 0
        for b in batches:
            h1, h2 = b["h1"].to_numpy(np.int64), b["h2"].to_numpy(np.int64)
            last = max(last, int(b["ts"].max().timestamp() * 1000))
            for j in range(p.k):
                pos = (h1 + j * h2) % (p.near_bits if j < p.s else p.far_bits)
                np.bitwise_or.at(near if j < p.s else far, pos >> 3, (1 << (pos & 7)).astype(np.uint8))
        state.update((near.tobytes(), far.tobytes()))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + keep_ms)
        yield pd.DataFrame({"client_id": [key[0]], "ones": [int(np.bitwise_count(near).sum()) + int(np.bitwise_count(far).sum())]})

    return hits.groupBy("client_id").applyInPandasWithState(step, "client_id string, ones bigint", "near binary, far binary", "update", "EventTimeTimeout")


def confirmed(stream: DataFrame, files: DataFrame, cat: Catalogue) -> DataFrame:
    """(file_id, sig_id) of all arrivals: each micro-batch is screened, narrowed and confirmed as a table."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark).rstrip('/')}/confirmed-{uuid.uuid4().hex}"

    def one(batch: DataFrame, number: int) -> None:
        found = scan(files.join(batch.select("file_id").distinct(), "file_id", "left_semi"), cat).detections
        found.select("file_id", "sig_id").distinct().write.mode("overwrite").parquet(f"{base}/rows/batch={number}")

    stream.writeStream.foreachBatch(one).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("file_id bigint, sig_id bigint").option("recursiveFileLookup", "true").parquet(f"{base}/rows").distinct()


def with_versions(spark: SparkSession, slices: list[DataFrame], files: DataFrame, versions: list[Catalogue]) -> DataFrame:
    """(file_id, sig_id): slices of arrivals come one after the other as micro-batches, and batch i is scanned with
    version i of the catalogue, or the last one."""
    base = f"{shared_dir(spark).rstrip('/')}/versions-{uuid.uuid4().hex}"
    n = files.count()
    schema = slices[0].schema

    def one(batch: DataFrame, number: int) -> None:
        arrived = batch.select((F.col("event_id") % n).alias("file_id")).distinct()
        cat = versions[min(number, len(versions) - 1)]
        found = scan(files.join(arrived, "file_id", "left_semi"), cat).detections
        found.select("file_id", "sig_id").distinct().write.mode("overwrite").parquet(f"{base}/rows/batch={number}")

    # one file per slice; a run of the stream after each, as arrivals would come, from one checkpoint
    for i, part in enumerate(slices):
        part.coalesce(1).write.parquet(f"{base}/in/slice={i}")
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{base}/in")
        stream.writeStream.foreachBatch(one).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("file_id bigint, sig_id bigint").option("recursiveFileLookup", "true").parquet(f"{base}/rows").distinct()


def verdicts(stream: DataFrame, verdict: DataFrame, within: str = "1 hour") -> DataFrame:
    """Arrivals with verdicts on the same file that come up to ``within`` later (stream to stream join)."""
    a = stream.withWatermark("ts", within)
    b = verdict.select(F.col("file_id").alias("v_file"), F.col("ts").alias("v_ts"), "bad").withWatermark("v_ts", within)
    return a.join(b, F.expr(f"file_id = v_file and v_ts >= ts and v_ts <= ts + interval {within}")).drop("v_file")
