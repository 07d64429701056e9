"""Media columns: content-addressed payloads in tar shards.

A payload (bytes) is stored without loss as an 8-bit grey PNG whose samples are
the payload's bytes, in a tar shard whose members are named by the SHA-256 of
the payload.  Rows carry digest, shard, offset and length only; width, height
and depth are filled from range reads of the 33 header bytes; full reads decode
the samples and compute features.

Within a shard each distinct payload is stored once, so a hot group of copies
costs one member in each shard, and no shuffle.  A retried task writes a new shard of its own
name; rows name the shard that their own attempt wrote.

Null text: stored as the empty text.  Empty text: one unit of padding.
Repeated rows: each keeps its row.  Null ids are kept.  Empty table: no rows.
"""

from __future__ import annotations

import hashlib
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import saved, scratch

UNIT = 576  # bytes of a payload come in multiples of this; also the picture's width
FILL = b"\xff"  # occurs in no UTF-8 text
SHARD_BYTES = 256 << 20
HEADER_BYTES = 33
SIGNATURE = b"\x89PNG\r\n\x1a\n"

LOCATIONS = "doc_id long, digest string, shard string, offset long, media_bytes long"
HEADERS = LOCATIONS + ", width int, height int, bit_depth int, mime string"
FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width int, height int, bit_depth int, digest string, shard string, offset long"


def as_payload(text: str | None) -> bytes:
    raw = (text or "").encode("utf-8", "surrogatepass")
    short = -len(raw) % UNIT if raw else UNIT
    return raw + FILL * short


def chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes, level: int = 1) -> bytes:
    rows = np.frombuffer(payload, np.uint8).reshape(-1, UNIT)
    lines = np.zeros((len(rows), UNIT + 1), np.uint8)  # filter type 0 before each line
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", UNIT, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines.tobytes(), level)) + chunk(b"IEND", b"")


def png_header(data: bytes) -> tuple[int, int, int]:
    if data[:8] != SIGNATURE or data[12:16] != b"IHDR":
        raise ValueError("not a PNG header")
    width, height, depth = struct.unpack(">IIB", data[16:25])
    return width, height, depth


def from_png(data: bytes) -> bytes:
    """Samples of a PNG as to_png makes them (grey, 8 bits, filter type 0)."""
    width, height, _ = png_header(data)
    at, body = 8, b""
    while at < len(data):
        (size,) = struct.unpack(">I", data[at : at + 4])
        kind, part = data[at + 4 : at + 8], data[at + 8 : at + 8 + size]
        if zlib.crc32(kind + part) != struct.unpack(">I", data[at + 8 + size : at + 12 + size])[0]:
            raise ValueError("damaged chunk")
        body += part if kind == b"IDAT" else b""
        at += 12 + size
    lines = np.frombuffer(zlib.decompress(body), np.uint8).reshape(height, width + 1)
    if lines[:, 0].any():
        raise ValueError("unexpected line filter")
    return lines[:, 1:].tobytes()


def feature_of(samples: bytes) -> str:
    """Mean, deviation and entropy of the samples, and a 64-bit average hash of 64 equal spans."""
    x = np.frombuffer(samples, np.uint8)
    counts = np.bincount(x, minlength=256)
    share = counts[counts > 0] / len(x)
    values = np.arange(256)
    mean = float((counts * values).sum() / len(x))
    var = float((counts * (values - mean) ** 2).sum() / len(x))
    spans = np.add.reduceat(x.astype(np.int64), np.arange(64) * len(x) // 64)
    bits = "".join("1" if 64 * s >= mean * len(x) else "0" for s in spans.tolist())
    return f"mean={mean:.4f};std={var ** 0.5:.4f};entropy={float(-(share * np.log2(share)).sum()) + 0.0:.4f};ahash={int(bits, 2):016x}"


class ShardWriter:
    """Appends members to tar shards on any file system that pyarrow opens."""

    def __init__(self, folder: str, limit: int = SHARD_BYTES):
        self.fs, self.root = pafs.FileSystem.from_uri(folder)
        self.fs.create_dir(self.root, recursive=True)
        self.folder, self.limit, self.out = folder, limit, None

    def roll(self) -> None:
        self.close()
        self.name = f"shard-{uuid.uuid4().hex}.tar"
        self.out, self.at, self.seen = self.fs.open_output_stream(f"{self.root}/{self.name}"), 0, {}

    def add(self, digest: str, payload: bytes) -> tuple[str, int, int]:
        if self.out is None or self.at >= self.limit:
            self.roll()
        if digest not in self.seen:
            data = to_png(payload)
            info = tarfile.TarInfo(f"{digest}.png")
            info.size = len(data)
            head = info.tobuf(tarfile.GNU_FORMAT)
            self.out.write(head + data + b"\0" * (-len(data) % 512))
            self.seen[digest] = (self.at + len(head), len(data))
            self.at += len(head) + len(data) + -len(data) % 512
        return (f"{self.folder}/{self.name}", *self.seen[digest])

    def close(self) -> None:
        if self.out is not None:
            self.out.write(b"\0" * 1024)
            self.out.close()
            self.out = None


class ShardReader:
    """Range reads; keeps the last shard open."""

    def __init__(self):
        self.name, self.file = None, None

    def read(self, shard: str, offset: int, size: int) -> bytes:
        if shard != self.name:
            if self.file is not None:
                self.file.close()
            fs, path = pafs.FileSystem.from_uri(shard)
            self.name, self.file = shard, fs.open_input_file(path)
        return self.file.read_at(size, offset)


def store_payloads(docs: DataFrame, folder: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Writes every text's payload into shards below folder; returns LOCATIONS."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = ShardWriter(folder)
        for b in batches:
            ids, rows = b.column(0), []
            for text in b.column(1):
                payload = as_payload(text.as_py())
                digest = hashlib.sha256(payload).hexdigest()
                rows.append((digest, *out.add(digest, payload)))
            cols = list(zip(*rows, strict=True)) or [(), (), (), ()]
            yield pa.RecordBatch.from_arrays([ids, pa.array(cols[0], pa.string()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64())], ["doc_id", "digest", "shard", "offset", "media_bytes"])
        out.close()

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(write, LOCATIONS)


def read_headers(locations: DataFrame) -> DataFrame:
    """Metadata columns from range reads of the header bytes alone."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shards = ShardReader()
        for b in batches:
            heads = [png_header(shards.read(s, o, HEADER_BYTES)) for s, o in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)]
            cols = [pa.array([h[i] for h in heads], pa.int32()) for i in range(3)]
            yield pa.RecordBatch.from_arrays([*b.columns, *cols, pa.array(["image/png"] * len(heads), pa.string())], [*b.schema.names, "width", "height", "bit_depth", "mime"])

    return locations.select("doc_id", "digest", "shard", "offset", "media_bytes").mapInArrow(read, HEADERS)


def read_features(headed: DataFrame) -> DataFrame:
    """Reads the stored bytes of read_headers' rows back, decodes the samples and computes FEATURES; the metadata and the place (digest, shard, offset) are carried over."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shards = ShardReader()
        for b in batches:
            rows = []
            for doc_id, digest, shard, offset, size, *head in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data = shards.read(shard, offset, size)
                payload = from_png(data)
                sha = hashlib.sha256(payload).hexdigest()
                if sha != digest:
                    raise ValueError(f"{shard} at {offset}: stored bytes do not match their address")
                rows.append((doc_id, len(payload.rstrip(FILL)), len(payload), sha, zlib.crc32(payload[-32:]), size, hashlib.sha256(data).hexdigest(), feature_of(payload), *head, digest, shard, offset))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.string(), pa.string(), pa.int64()]
            cols = list(zip(*rows, strict=True)) or [()] * len(kinds)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [x.split()[0] for x in FEATURES.split(", ")])

    return headed.select("doc_id", "digest", "shard", "offset", "media_bytes", "width", "height", "bit_depth").mapInArrow(read, FEATURES)


def media_features(docs: DataFrame) -> DataFrame:
    """Stores all payloads, fills the metadata from their headers alone, then reads them back."""
    folder = scratch(docs.sparkSession, "shards")
    return read_features(read_headers(saved(store_payloads(docs, folder), "locations")))
