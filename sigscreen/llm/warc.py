"""WARC archives: writing with deduplication and segmentation, and segment reassembly.

``write_archives`` turns pages into WARC/1.1 records packed into archive blobs of bounded size. Of equal
payloads of at least ``min_dup_bytes`` bytes the one with the smallest id is a response and the others
are revisit records that name it; shorter ones are all responses. Bodies use chunked transfer framing.
A block longer than ``segment_bytes`` is split: the first record has segment number 1, and continuation
records carry the origin's id, their number and, in the last, the total length.

``read_archives`` parses the blobs. Whole records are decoded at once; segmented ones are grouped by
origin, ordered by segment number, checked for gaps and for the total length, and then decoded; a failed
check is reported in ``error`` instead of a payload. Defined results: null payloads are empty; a null id
sorts after all others; rows that repeat an id each get a record, and if they tie for the smallest id of
a payload, all of them are responses; extra columns, of any name, are ignored; no rows give no archives.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import written

MIN_DUP_BYTES, SEGMENT_BYTES, ARCHIVE_BYTES, CHUNK_BYTES = 100, 16_384, 4 << 20, 4096
DATE = "2024-01-01T00:00:00Z"


def chunked(body: bytes, size: int = CHUNK_BYTES) -> bytes:
    parts = [b"%x\r\n%b\r\n" % (len(c), c) for c in (body[i : i + size] for i in range(0, len(body), size))]
    return b"".join(parts) + b"0\r\n\r\n"


def dechunked(data: bytes) -> bytes:
    """The body within chunked framing; chunk extensions and trailers are skipped."""
    out, at = [], 0
    while True:
        end = data.index(b"\r\n", at)
        size = int(data[at:end].split(b";")[0], 16)
        at = end + 2
        if not size:
            return b"".join(out)
        if data[at + size : at + size + 2] != b"\r\n":
            raise ValueError("a chunk does not end where its size says")
        out.append(data[at : at + size])
        at += size + 2


def record(kind: str, key: str, block: bytes, **more: str) -> bytes:
    head = [f"WARC/1.1\r\nWARC-Type: {kind}\r\nWARC-Record-ID: <urn:record:{key}>\r\nWARC-Date: {DATE}\r\nContent-Length: {len(block)}"]
    head += [f"{k.replace('_', '-')}: {v}" for k, v in more.items() if v]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def records_of(key: str, uri: str, payload: bytes, digest: str, refers: str | None, segment_bytes: int) -> list[bytes]:
    """The WARC records of one page."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n"
    about = {"WARC_Target_URI": uri, "WARC_Payload_Digest": f"sha256:{digest}"}
    if refers is not None:
        return [record("revisit", key, http, **about, WARC_Refers_To=f"<urn:record:{refers}>", WARC_Profile="http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    block = http + chunked(payload)
    if len(block) <= segment_bytes:
        return [record("response", key, block, **about)]
    pieces = [block[i : i + segment_bytes] for i in range(0, len(block), segment_bytes)]
    out = [record("response", key, pieces[0], **about, WARC_Segment_Number="1")]
    for n, piece in enumerate(pieces[1:], 2):
        total = str(len(block)) if n == len(pieces) else ""
        out.append(record("continuation", f"{key}.{n}", piece, WARC_Target_URI=uri, WARC_Segment_Number=str(n), WARC_Segment_Origin_ID=f"<urn:record:{key}>", WARC_Segment_Total_Length=total))
    return out


def parse(blob: bytes) -> Iterator[tuple[dict[str, str], memoryview]]:
    """Headers and block of each record of an archive."""
    at, view = 0, memoryview(blob)
    while at < len(blob):
        end = blob.index(b"\r\n\r\n", at)
        first, *lines = bytes(view[at:end]).decode().split("\r\n")
        if not first.startswith("WARC/"):
            raise ValueError(f"no record begins at byte {at}")
        head = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines)}
        size = int(head["content-length"])
        yield head, view[end + 4 : end + 4 + size]
        at = end + 8 + size


def body_of(block: bytes) -> bytes:
    """The decoded body of an HTTP response block."""
    head, _, body = block.partition(b"\r\n\r\n")
    return dechunked(body) if b"transfer-encoding: chunked" in head.lower() else body


def write_archives(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_dup_bytes: int = MIN_DUP_BYTES, segment_bytes: int = SEGMENT_BYTES, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """(archive binary, n_records): the pages' records, several MB per row, as a written table."""
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url"), F.coalesce(F.encode(F.col(payload_col), "UTF-8"), F.lit(b"")).alias("body"))
    rows = rows.withColumn("digest", F.sha2("body", 256))
    long = F.octet_length("body") >= min_dup_bytes
    # written, so that the join can split a payload with many copies
    same = written(rows.where(long).groupBy("digest").agg(F.min("id").alias("least"), F.count("*").alias("n")).where("n > 1").select("digest", "least"), "warc-equal")
    refers = F.when(long & F.col("least").isNotNull() & ~F.col("id").eqNullSafe(F.col("least")), F.col("least").cast("string"))
    planned = rows.join(same, "digest", "left").select(F.col("id").cast("string").alias("id"), "url", "body", "digest", refers.alias("refers"))

    def run(batches):
        blob, size, n = [], 0, 0
        for batch in batches:
            for key, url, body, digest, refers in zip(*(c.to_pylist() for c in batch.columns)):
                key = "null" if key is None else key
                for r in records_of(key, (url or "").replace("\r", "").replace("\n", ""), body, digest, refers, segment_bytes):
                    blob.append(r)
                    size += len(r)
                    n += 1
                if size >= archive_bytes:
                    yield pa.RecordBatch.from_arrays([pa.array([b"".join(blob)], pa.binary()), pa.array([n], pa.int64())], names=["archive", "n_records"])
                    blob, size, n = [], 0, 0
        if blob:
            yield pa.RecordBatch.from_arrays([pa.array([b"".join(blob)], pa.binary()), pa.array([n], pa.int64())], names=["archive", "n_records"])

    return written(planned.mapInArrow(run, "archive binary, n_records bigint"), "warc-archives")


PAGES = "id string, uri string, record_type string, refers_to string, payload_bytes bigint, payload_digest string, payload binary, error string"


def _urn(x: str | None) -> str | None:
    return x and x.removeprefix("<urn:record:").removesuffix(">")


def read_archives(archives: DataFrame, *, with_payload: bool = True) -> DataFrame:
    """One row per page record of the archives; see ``PAGES``. Payloads are decoded and digested anew;
    a revisit's row has the size and digest of the response that it names."""

    def page(head: dict, block: bytes, error: str | None = None) -> tuple:
        kind, key = head["warc-type"], _urn(head["warc-record-id"])
        if kind == "revisit":
            return key, head.get("warc-target-uri"), kind, _urn(head["warc-refers-to"]), None, head["warc-payload-digest"].partition(":")[2], None, None
        body = None
        if not error:
            try:
                body = body_of(block)
            except ValueError as x:
                error = f"bad framing: {x}"
        digest = body is not None and hashlib.sha256(body).hexdigest() or None
        if body is not None and (said := head.get("warc-payload-digest")) and said != f"sha256:{digest}":
            error = "the payload does not have the digest that its header states"
        return key, head.get("warc-target-uri"), kind, None, None if body is None else len(body), digest, body if with_payload else None, error

    names = [x.split()[0] for x in PAGES.split(", ")]
    types = {"string": pa.string(), "bigint": pa.int64(), "binary": pa.binary(), "int": pa.int32()}

    def batch(rows, schema):
        kinds = [types[x.split()[1]] for x in schema.split(", ")]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=[x.split()[0] for x in schema.split(", ")])

    def whole(batches):
        for b in batches:
            for blob in b.column(0).to_pylist():
                rows = [page(head, bytes(block)) for head, block in parse(blob) if "warc-segment-number" not in head]
                if rows:
                    yield batch(rows, PAGES)

    parts = "origin string, segment int, total bigint, uri string, digest string, block binary"

    def segments(batches):
        for b in batches:
            for blob in b.column(0).to_pylist():
                rows = []
                for head, block in parse(blob):
                    if "warc-segment-number" in head:
                        total = head.get("warc-segment-total-length")
                        rows.append((_urn(head.get("warc-segment-origin-id") or head["warc-record-id"]), int(head["warc-segment-number"]), total and int(total), head.get("warc-target-uri"), head.get("warc-payload-digest"), bytes(block)))
                if rows:
                    yield batch(rows, parts)

    def joined(batches):
        for b in batches:
            rows = []
            for origin, pieces in zip(*(c.to_pylist() for c in b.columns)):
                # an id that several pages repeat has several chains; equal pieces then are neighbours
                copies = sum(p["segment"] == 1 for p in pieces) or 1
                for k in range(copies):
                    chain = pieces[k::copies]
                    data = b"".join(p["block"] for p in chain)
                    total = chain[-1]["total"]
                    error = None
                    if [p["segment"] for p in chain] != list(range(1, len(chain) + 1)):
                        error = "segments are missing"
                    elif total is None or total != len(data):
                        error = f"segments have {len(data)} bytes, not {total}"
                    head = {"warc-type": "response", "warc-record-id": origin, "warc-target-uri": chain[0]["uri"], "warc-payload-digest": chain[0]["digest"]}
                    rows.append(page({k: v for k, v in head.items() if v is not None}, data, error))
            if rows:
                yield batch(rows, PAGES)

    chains = archives.select("archive").mapInArrow(segments, parts).groupBy("origin").agg(F.array_sort(F.collect_list(F.struct("segment", "total", "uri", "digest", "block"))).alias("pieces"))
    # written, as revisits look up their responses: archives are parsed for whole records and for segments, once each
    pages = written(archives.select("archive").mapInArrow(whole, PAGES).unionByName(chains.mapInArrow(joined, PAGES)), "warc-pages")
    named = pages.where("record_type = 'response'").select(F.col("id").alias("refers_to"), F.col("payload_bytes").alias("_size"), F.col("payload_digest").alias("_digest"))
    wanted = pages.where("record_type = 'revisit'").select("refers_to").distinct()
    sizes = named.join(wanted, "refers_to", "left_semi").groupBy("refers_to", "_digest").agg(F.max("_size").alias("_size"))
    revisits = pages.where("record_type = 'revisit'").withColumnRenamed("payload_digest", "_digest").join(sizes, ["refers_to", "_digest"], "left")
    revisits = revisits.select("id", "uri", "record_type", "refers_to", F.col("_size").alias("payload_bytes"), F.col("_digest").alias("payload_digest"), "payload", F.when(F.col("_size").isNull(), "the response is missing").alias("error"))
    return pages.where("record_type = 'response'").select(*names).unionByName(revisits)


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    archives = write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return read_archives(archives, with_payload=False).select(F.expr("try_cast(id as bigint)").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast("bigint").alias("refers_to"))


SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
d AS (SELECT page_id, octet_length(b) AS n, sha256(b) AS s FROM p),
m AS (SELECT s, min(page_id) AS least FROM d WHERE n >= 100 GROUP BY s)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, s AS payload_digest, CASE WHEN n >= 100 AND page_id <> least THEN 'revisit' ELSE 'response' END AS record_type,
CASE WHEN n >= 100 AND page_id <> least THEN least END AS refers_to FROM d LEFT JOIN m USING (s)
"""
