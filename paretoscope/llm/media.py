"""Media columns: content-addressed payloads in tar shards, with rows that carry digest, offset and length.

Every text becomes an 8-bit grey image (PNG, lossless) of a fixed width, stored under the digest of its samples. Header-only
range reads of the first bytes fill the metadata columns; a range read of the whole member gives the samples back, whose
digest is verified and whose features are computed from what was read.

A task stores equal payloads once; equal payloads of several tasks are stored by each, and all rows refer to the first by
shard and offset, so no payload is shuffled.

Defined cases: a null text is an empty one, stored as one row of padding; equal texts get equal values; repeated rows are
returned each; an empty table gives no shard and no row; texts of any length are stored whole; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import io
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import files
from .session import lean, materialize, scratch_path, table

WIDTH = 576
PAD = 255
SHARD_BYTES = 64 << 20
#: Fixed values of the image format: signature, and the length of the signature and header chunk.
PNG, HEADER_BYTES = b"\x89PNG\r\n\x1a\n", 33
#: Digests a task remembers to store payloads once.
REMEMBERED = 200_000


def payload_of(text: str | None, width: int = WIDTH) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw + bytes([PAD]) * (max(1, -(-len(raw) // width)) * width - len(raw))


def encode(payload: bytes, width: int = WIDTH) -> bytes:
    rows = np.zeros((len(payload) // width, width + 1), np.uint8)
    rows[:, 1:] = np.frombuffer(payload, np.uint8).reshape(-1, width)
    chunk = lambda kind, x: struct.pack(">I", len(x)) + kind + x + struct.pack(">I", zlib.crc32(kind + x))
    head = struct.pack(">IIBBBBB", width, len(rows), 8, 0, 0, 0, 0)
    return PNG + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(rows.tobytes(), 1)) + chunk(b"IEND", b"")


def header(first: bytes) -> tuple[int, int, int]:
    """Width, height and bit depth from the first HEADER_BYTES bytes."""
    if first[:8] != PNG or first[12:16] != b"IHDR":
        raise ValueError("not an image of this store")
    return struct.unpack(">IIB", first[16:25])


def decode(data: bytes) -> bytes:
    width, height, depth = header(data)
    at, packed = 8, []
    while at < len(data):
        (n,) = struct.unpack(">I", data[at : at + 4])
        kind, body, crc = data[at + 4 : at + 8], data[at + 8 : at + 8 + n], data[at + 8 + n : at + 12 + n]
        if zlib.crc32(kind + body) != struct.unpack(">I", crc)[0]:
            raise ValueError("damaged chunk")
        packed += [body] if kind == b"IDAT" else []
        at += 12 + n
    rows = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8).reshape(height, width + 1)
    if depth != 8 or rows[:, 0].any():
        raise ValueError("unexpected depth or filter")
    return rows[:, 1:].tobytes()


def feature(samples: bytes) -> str:
    """Average hash: of 64 equal runs of samples, which are lighter than the mean; then mean and deviation."""
    x = np.frombuffer(samples, np.uint8)
    runs = np.add.reduceat(x, np.arange(64) * len(x) // 64, dtype=np.int64) * 64
    bits = np.packbits(runs > int(x.sum(dtype=np.int64))).tobytes().hex()
    return f"{bits}-{int(x.mean() * 100)}-{int(x.std() * 100)}"


def store(docs: DataFrame, folder: str, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """Writes shards; returns doc_id, n_bytes, payload_sha256, shard, offset, length."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, tuple[str, int, int]] = {}
        rows = (r for b in batches for r in zip(b.column("doc_id"), b.column("text"), strict=True))
        row = next(rows, None)
        while row is not None:
            path, at, out_rows = f"{folder}/{uuid.uuid4().hex}.tar", 0, []
            with files.writing(path) as out:
                while row is not None and at < shard_bytes:
                    n, payload = payload_of(row[1].as_py())
                    digest = hashlib.sha256(payload)
                    place = seen.get(digest.digest())
                    if place is None:
                        media = encode(payload)
                        entry = tarfile.TarInfo(f"{digest.hexdigest()}.png")
                        entry.size = len(media)
                        out.write(entry.tobuf(tarfile.USTAR_FORMAT) + media + bytes(-len(media) % 512))
                        place = (path, at + 512, len(media))
                        at += 512 + len(media) + -len(media) % 512
                        if len(seen) >= REMEMBERED:
                            seen.clear()
                        seen[digest.digest()] = place
                    out_rows.append((row[0].as_py(), n, digest.hexdigest(), *place))
                    row = next(rows, None)
                out.write(bytes(1024))
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out_rows, strict=True), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "n_bytes", "payload_sha256", "shard", "offset", "length"])

    kinds = "doc_id long, n_bytes long, payload_sha256 string, shard string, offset long, length long"
    return materialize(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(write), kinds), "media-rows")


def read_back(places: DataFrame) -> DataFrame:
    """places with metadata of each payload's header, digests and feature of its samples, from range reads."""
    names = ["payload_sha256", "shard", "offset", "length", "payload_bytes", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height", "bit_depth"]
    kinds = (pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32(), pa.int32())

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, at, source = [], None, None
            for shard, offset, length, digest in zip(*(batch.column(c).to_pylist() for c in ("shard", "offset", "length", "payload_sha256")), strict=True):
                if shard != at:
                    if source:
                        source.__exit__(None, None, None)
                    at, source = shard, files.reading(shard)
                    opened = source.__enter__()
                meta = header(opened.read_at(HEADER_BYTES, offset))
                media = opened.read_at(length, offset)
                samples = decode(media)
                if hashlib.sha256(samples).hexdigest() != digest:
                    raise ValueError(f"digest mismatch in {shard} at {offset}")
                rows.append((digest, shard, offset, length, len(samples), zlib.crc32(samples[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature(samples), *meta))
            if source:
                source.__exit__(None, None, None)
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    spark = places.sparkSession
    dealt = places.repartitionByRange(int(spark.conf.get("spark.sql.shuffle.partitions")), "shard", "offset").sortWithinPartitions("shard", "offset")
    return dealt.mapInArrow(lean(read), "payload_sha256 string, shard string, offset long, length long, payload_bytes long, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width int, height int, bit_depth int")


def media_columns(docs: DataFrame, folder: str) -> DataFrame:
    rows = store(docs, folder)
    first = rows.groupBy("payload_sha256").agg(F.min(F.struct("shard", "offset", "length")).alias("__at"))
    places = materialize(first.select("payload_sha256", "__at.*"), "media-places")
    filled = materialize(read_back(places), "media-features")
    # one join with plain exchanges: a payload that many rows share is read by many tasks
    return rows.select("doc_id", "n_bytes", "payload_sha256").join(filled, "payload_sha256")


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = media_columns(docs, scratch_path(spark, "media"))
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height")


def members(shard: str) -> list[tuple[str, int]]:
    """Names and sizes in a shard, by the standard library's reader."""
    with files.reading(shard) as source, tarfile.open(fileobj=io.BytesIO(source.read())) as tar:
        return [(x.name, x.size) for x in tar]
