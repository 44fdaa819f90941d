"""Media columns: Matroska files with 8-bit PCM audio, written and parsed at the byte level.

The writer makes one audio track, clusters of laced SimpleBlocks and cues. The parser walks
variable-length EBML elements (unknown sizes of segment and clusters included), resolves no, Xiph, EBML
and fixed-size lacing and returns a packet table with track, timestamp and byte range; samples are read
only through that table. Defined results: null texts are empty; an empty text is one frame of padding;
repeated rows each get their own row; ids may be null; no rows give no media; other columns are not read.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import text_slices

FRAME, RATE = 576, 8000
FRAMES_PER_BLOCK, BLOCKS_PER_CLUSTER = 8, 16

# Fixed values of the container format: element ids.
EBML, SEGMENT, INFO, TRACKS, TRACK, AUDIO, CLUSTER, CUES = 0x1A45DFA3, 0x18538067, 0x1549A966, 0x1654AE6B, 0xAE, 0xE1, 0x1F43B675, 0x1C53BB6B
TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, CUE_POINT, CUE_TIME, CUE_PLACE, CUE_TRACK, CUE_CLUSTER = 0xE7, 0xA3, 0xA0, 0xA1, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
MASTER = {SEGMENT, INFO, TRACKS, TRACK, AUDIO, CLUSTER, CUES, BLOCK_GROUP, CUE_POINT, CUE_PLACE}


def vint(n: int, width: int = 0) -> bytes:
    """A size as variable-length integer; all ones is reserved for an unknown size."""
    width = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * width).to_bytes(width, "big")


def element(kind: int, body: bytes) -> bytes:
    return kind.to_bytes((kind.bit_length() + 7) // 8, "big") + vint(len(body)) + body


def number(kind: int, n: int) -> bytes:
    return element(kind, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


HEAD = element(EBML, number(0x4286, 1) + number(0x42F7, 1) + number(0x42F2, 4) + number(0x42F3, 8) + element(0x4282, b"matroska") + number(0x4287, 4) + number(0x4285, 2))
ABOUT = element(INFO, number(0x2AD7B1, 1_000_000) + element(0x4D80, b"packets") + element(0x5741, b"packets")) + element(
    TRACKS, element(TRACK, number(0xD7, 1) + number(0x73C5, 1) + number(0x83, 2) + number(0x9C, 1) + element(0x86, b"A_PCM/INT/LIT") + element(AUDIO, element(0xB5, struct.pack(">d", RATE)) + number(0x9F, 1) + number(0x6264, 8)))
)


def block(track: int, at: int, frames: list[bytes], lacing: str = "fixed") -> bytes:
    """Body of a SimpleBlock; ``lacing`` is none, xiph, ebml or fixed."""
    code = {"none": 0, "xiph": 1, "fixed": 2, "ebml": 3}[lacing]
    head = vint(track) + struct.pack(">hB", at, 0x80 | code << 1)
    sizes = [len(f) for f in frames]
    if code:
        head += bytes([len(frames) - 1])
    if lacing == "xiph":
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif lacing == "ebml":
        head += vint(sizes[0]) if len(sizes) > 1 else b""
        for a, b in zip(sizes, sizes[1:-1]):
            width = next(w for w in range(1, 9) if abs(b - a) < 1 << 7 * w - 1)
            head += vint(b - a + (1 << 7 * width - 1) - 1, width)
    return head + b"".join(frames)


def encode(payload: bytes, lacing: str = "fixed") -> bytes:
    """A Matroska file whose packets are the payload's frames of 576 samples."""
    per = FRAMES_PER_BLOCK * BLOCKS_PER_CLUSTER * FRAME
    body, cues = [ABOUT], []
    at = len(ABOUT)
    for start in range(0, len(payload), per):
        base = start * 1000 // RATE
        blocks = [number(TIMESTAMP, base)]
        for b in range(start, min(start + per, len(payload)), FRAMES_PER_BLOCK * FRAME):
            end = min(b + FRAMES_PER_BLOCK * FRAME, start + per, len(payload))
            blocks.append(element(SIMPLE_BLOCK, block(1, b * 1000 // RATE - base, [payload[i : i + FRAME] for i in range(b, end, FRAME)], lacing)))
        cluster = element(CLUSTER, b"".join(blocks))
        cues.append(element(CUE_POINT, number(CUE_TIME, base) + element(CUE_PLACE, number(CUE_TRACK, 1) + number(CUE_CLUSTER, at))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(cues)))
    return HEAD + element(SEGMENT, b"".join(body))


def read_vint(data: bytes, at: int, marker: bool) -> tuple[int, int]:
    """Value and next position; with ``marker`` the length bit stays, as in element ids."""
    first = data[at]
    width = 9 - first.bit_length()
    if width > 8 or at + width > len(data):
        raise ValueError(f"no variable-length integer at byte {at}")
    n = int.from_bytes(data[at : at + width], "big")
    return (n if marker else n ^ 1 << 7 * width), at + width


def laces(data: bytes, at: int, end: int, code: int) -> list[tuple[int, int]]:
    """Byte ranges of the frames of a block whose payload begins at ``at``."""
    if not code:
        return [(at, end)]
    n = data[at] + 1
    at += 1
    sizes: list[int] = []
    if code == 2:
        if (end - at) % n:
            raise ValueError("frames of unequal size with fixed-size lacing")
        sizes = [(end - at) // n] * n
    else:
        for i in range(n - 1):
            if code == 1:
                size = 0
                while data[at] == 255:
                    size += 255
                    at += 1
                size += data[at]
                at += 1
            else:
                begin = at
                size, at = read_vint(data, at, False)
                if i:
                    size = sizes[-1] + size - ((1 << 7 * (at - begin) - 1) - 1)
            sizes.append(size)
        sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError("laced frames overrun their block")
    out = []
    for size in sizes:
        out.append((at, at + size))
        at += size
    return out


def packets(data: bytes) -> tuple[list[tuple[int, int, int, int]], list[tuple[int, int, int]]]:
    """Packet table (track, timestamp, first byte, end) in file order, and cues (time, track, cluster's byte)."""
    table: list[tuple[int, int, int, int]] = []
    cues: list[tuple[int, int, int]] = []
    base = cue_time = track = segment = 0
    at, ends = 0, [len(data)]
    while at < len(data):
        while len(ends) > 1 and at >= ends[-1]:
            ends.pop()
        kind, body = read_vint(data, at, True)
        width_at = body
        size, body = read_vint(data, body, False)
        unknown = size == (1 << 7 * (body - width_at)) - 1
        end = ends[-1] if unknown else body + size
        if end > ends[-1]:
            raise ValueError(f"element {kind:x} overruns its parent")
        if kind in MASTER:
            if kind == SEGMENT:
                segment = body
            ends.append(end)
            at = body
            continue
        if kind == TIMESTAMP:
            base = int.from_bytes(data[body:end], "big")
        elif kind in (SIMPLE_BLOCK, BLOCK):
            number_, p = read_vint(data, body, False)
            rel, flags = struct.unpack_from(">hB", data, p)
            for a, z in laces(data, p + 3, end, flags >> 1 & 3):
                table.append((number_, base + rel, a, z))
        elif kind == CUE_TIME:
            cue_time = int.from_bytes(data[body:end], "big")
        elif kind == CUE_TRACK:
            track = int.from_bytes(data[body:end], "big")
        elif kind == CUE_CLUSTER:
            cues.append((cue_time, track, segment + int.from_bytes(data[body:end], "big")))
        at = end
    return table, cues


def padded(text: bytes) -> bytes:
    """The text and bytes 255 up to a positive multiple of 576."""
    return text + b"\xff" * (-len(text) % FRAME or (0 if text else FRAME))


def features(samples: np.ndarray, table: list, cues: list) -> str:
    """Packets, cues, duration in ms, and mean, deviation and sign changes of the samples."""
    x = samples.astype(np.int64) - 128
    changes = int(np.count_nonzero((x[1:] < 0) != (x[:-1] < 0)))
    return f"packets={len(table)};cues={len(cues)};ms={len(x) * 1000 // RATE};mean={x.mean():.6f};std={x.std():.6f};changes={changes}"


def media(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, media): each text as a Matroska file in a binary column."""
    field = docs.schema[id_col]

    def run(batches):
        for batch, texts in text_slices(batches, text_col):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array([encode(padded(t)) for t in texts], pa.binary())], names=[field.name, "n_bytes", "media"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{field.name}` {field.dataType.simpleString()}, n_bytes bigint, media binary")


def packet_table(files: DataFrame, *, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row per packet: id, number, track, timestamp in ms, first byte and end."""
    field = files.schema[id_col]

    def run(batches):
        for batch in batches:
            for key, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                table, _ = packets(data or b"")
                cols = list(zip(*table)) or [[]] * 4
                yield pa.RecordBatch.from_arrays([pa.array([key] * len(table), batch.schema.field(0).type), pa.array(range(len(table)), pa.int32()), pa.array(cols[0], pa.int32()), *(pa.array(c, pa.int64()) for c in cols[1:])], names=[field.name, "packet", "track", "timestamp_ms", "first_byte", "end_byte"])

    return files.select(id_col, media_col).mapInArrow(run, f"`{field.name}` {field.dataType.simpleString()}, packet int, track int, timestamp_ms bigint, first_byte bigint, end_byte bigint")


def read_back(files: DataFrame, *, id_col: str = "doc_id") -> DataFrame:
    """Digests and features of the payload that the packets of each stored file hold."""
    field = files.schema[id_col]
    names = [field.name, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]

    def run(batches):
        for batch in batches:
            out = []
            for key, n, data in zip(*(c.to_pylist() for c in batch.columns)):
                table, cues = packets(data)
                got = b"".join([data[a:z] for _, _, a, z in table])
                out.append((key, n, len(got), hashlib.sha256(got).hexdigest(), zlib.crc32(got[-32:]), len(data), hashlib.sha256(data).hexdigest(), features(np.frombuffer(got, np.uint8), table, cues)))
            if out:
                kinds = [batch.schema.field(0).type, pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=names)

    return files.select(id_col, "n_bytes", "media").mapInArrow(run, f"`{field.name}` {field.dataType.simpleString()}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string")


def op7_matroska(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_back(media(spark.read.parquet(f"{sf_dir}/documents.parquet")))
