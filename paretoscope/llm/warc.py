"""WARC archives: a writer of one gzip member per record, and a sequential reader.

The writer stores each distinct payload once: of records with equal payloads of at least `MIN_REVISIT` bytes, that with the
smallest page id is a response and the others are revisit records that refer to it. The reader walks through a file,
decompresses member by member in small steps, frames records by their Content-Length and verifies payload digests.

Defined cases: a null page is an empty payload; equal payloads below the limit are all responses; rows repeated with the
same page id are all responses; a null url is written as an empty target; an empty table gives no archive and no row; other
columns are ignored; payloads of any length are written whole.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from typing import BinaryIO

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import files
from .session import lean, materialize, scratch_path, table

MIN_REVISIT = 100
#: Bytes of an archive read at once, and of records in one archive before the next begins.
STEP, ARCHIVE_BYTES = 1 << 16, 256 << 20
LINE = b"\r\n"
#: Fixed values of the format.
VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"
NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")


def record_id(page_id: int) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMESPACE, f'page:{page_id}')}>"


def write_record(out: BinaryIO, page_id: int, url: str, payload: bytes, digest: str, refers_to: int | None) -> int:
    """Appends one gzip member; returns its length."""
    head = {
        "WARC-Type": "response" if refers_to is None else "revisit", "WARC-Record-ID": record_id(page_id), "WARC-Date": DATE,
        "WARC-Target-URI": "".join(url.split()), "WARC-Payload-Digest": f"sha256:{digest}", "Page-ID": str(page_id), "Payload-Length": str(len(payload)),
    }
    if refers_to is not None:
        head |= {"WARC-Refers-To": record_id(refers_to), "WARC-Profile": REVISIT_PROFILE, "Refers-To-Page-ID": str(refers_to)}
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + (payload if refers_to is None else b"")
    head |= {"Content-Type": "application/http; msgtype=response", "Content-Length": str(len(block))}
    raw = VERSION + LINE + b"".join(f"{k}: {v}\r\n".encode() for k, v in head.items()) + LINE + block + LINE + LINE
    packed = zlib.compressobj(6, zlib.DEFLATED, 31)
    member = packed.compress(raw) + packed.flush()
    out.write(member)
    return len(member)


def members(source: BinaryIO) -> Iterator[bytes]:
    """The members of a gzip file, each decompressed step by step."""
    inflate, parts, data = zlib.decompressobj(31), [], b""
    while data or (data := source.read(STEP)):
        parts.append(inflate.decompress(data))
        data = b""
        if inflate.eof:
            yield b"".join(parts)
            data, inflate, parts = inflate.unused_data, zlib.decompressobj(31), []
    if any(parts):
        raise ValueError("the archive ends within a record")


def records(source: BinaryIO) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields and block of each record."""
    for raw in members(source):
        head, found, rest = raw.partition(LINE + LINE)
        first, *fields = head.split(LINE)
        if not found or not first.startswith(b"WARC/"):
            raise ValueError("not a WARC record")
        named = dict(x.decode().split(": ", 1) for x in fields)
        length = int(named["Content-Length"])
        if rest[length:] != LINE + LINE:
            raise ValueError("Content-Length does not frame the record")
        yield named, rest[:length]


def payload_of(fields: dict[str, str], block: bytes) -> bytes:
    payload = block.partition(LINE + LINE)[2]
    if fields["WARC-Type"] == "response" and f"sha256:{hashlib.sha256(payload).hexdigest()}" != fields["WARC-Payload-Digest"]:
        raise ValueError(f"digest mismatch in page {fields['Page-ID']}")
    return payload


def revisits(pages: DataFrame, least: int = MIN_REVISIT) -> DataFrame:
    """page_id and refers_to of the pages that revisit another. Only digests are shuffled."""
    payload = F.coalesce(F.col("html"), F.lit(""))
    seen = materialize(pages.select("page_id", F.unhex(F.sha2(payload, 256)).alias("digest")).where(F.octet_length(payload) >= least), "digests")
    first = seen.groupBy("digest").agg(F.min("page_id").alias("refers_to"), F.max("page_id").alias("__last")).where("refers_to < __last").drop("__last")
    # written, so that the join has plain exchanges on both sides and a digest that many pages share is read by many tasks
    first = materialize(first, "first-pages")
    return seen.join(first, "digest").where("page_id <> refers_to").select("page_id", "refers_to").distinct()


def write_archives(pages: DataFrame, folder: str, least: int = MIN_REVISIT) -> DataFrame:
    """Writes pages (page_id, url, html) as archives in a folder all executors share; returns one row an archive."""
    # written first, so that its size is known: Spark broadcasts it below its threshold and shuffles otherwise
    known = materialize(revisits(pages, least), "revisits").withColumnRenamed("page_id", "__page")
    joined = pages.select("page_id", "url", "html").join(known, F.col("page_id") == F.col("__page"), "left").drop("__page")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (r for b in batches for r in zip(*(b.column(c) for c in ("page_id", "url", "html", "refers_to")), strict=True))
        row = next(rows, None)
        while row is not None:
            path, n, size = f"{folder}/{uuid.uuid4().hex}.warc.gz", 0, 0
            with files.writing(path) as out:
                while row is not None and size < ARCHIVE_BYTES:
                    page, url, html, to = (x.as_py() for x in row)
                    payload = (html or "").encode()
                    size += write_record(out, page, url or "", payload, hashlib.sha256(payload).hexdigest(), to)
                    n, row = n + 1, next(rows, None)
            yield pa.RecordBatch.from_pydict({"path": [path], "records": [n], "bytes": [size]})

    return materialize(joined.mapInArrow(lean(write), "path string, records long, bytes long"), "archives")


def read_archives(archives: DataFrame) -> DataFrame:
    """A row a record: page_id, url, payload, payload_bytes, payload_digest, record_type, refers_to."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path in batch.column("path").to_pylist():
                with files.reading(path) as source:
                    kept, size = [], 0
                    for fields, block in records(source):
                        payload = payload_of(fields, block)
                        to = fields.get("Refers-To-Page-ID")
                        whole = fields["WARC-Type"] == "response"
                        length = len(payload) if whole else int(fields["Payload-Length"])
                        kept.append((int(fields["Page-ID"]), fields["WARC-Target-URI"], payload if whole else None, length, fields["WARC-Payload-Digest"].removeprefix("sha256:"), fields["WARC-Type"], to and int(to)))
                        if (size := size + len(payload)) > 8 << 20 or len(kept) >= 5000:
                            yield _batch(kept)
                            kept, size = [], 0
                    if kept:
                        yield _batch(kept)

    n = max(1, archives.count())
    return archives.select("path").repartition(n).mapInArrow(lean(read), "page_id long, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to long")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"page_id": pa.int64(), "url": pa.string(), "payload": pa.binary(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "record_type": pa.string(), "refers_to": pa.int64()}
    return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds.values(), strict=True)], list(kinds))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    written = write_archives(pages, scratch_path(spark, "warc"))
    return read_archives(written).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
