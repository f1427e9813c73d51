"""Web archives: records written one gzip member each, repeated payloads as revisits, and a sequential reader.

Writing. Payloads are compared by SHA-1; of equal ones the record with the least key carries the payload, the others
refer to it. Each task streams its records into one archive file in a shared folder; a finished file gets its final name by a
rename, and only finished files are listed in the manifest table, so a task that dies or runs twice leaves nothing that is read.

Reading. A member is inflated piece by piece; the record's header ends at the first empty line, its block is as long as
Content-Length says, and the payload's digest is computed while it streams by and held against the header. Memory is
bounded by one record.

Edge cases: a null payload is empty; rows with an equal key and an equal payload are all responses if the key is the least;
null keys come last in that order and are written as an empty id; an empty table gives no archive; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.session import shared_path, ship, written

#: Names and layout of the archive format.
VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
LINE, BREAK = b"\r\n", b"\r\n\r\n"
HTTP_HEAD = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"
CHUNK = 1 << 16
DATE = "2000-01-01T00:00:00Z"


def digest32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(key: int | None) -> str:
    return f"<urn:page:{'' if key is None else key}>"


def record(key: int | None, uri: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    """One record as a gzip member. A revisit holds the HTTP head alone."""
    head = HTTP_HEAD % len(payload)
    block = head if revisit else head + payload
    fields = [
        ("WARC-Type", "revisit" if revisit else "response"),
        ("WARC-Record-ID", record_id(key)),
        ("WARC-Target-URI", "".join((uri or "").split())),
        ("WARC-Date", DATE),
        ("WARC-Payload-Digest", f"sha1:{digest}"),
        ("WARC-Block-Digest", f"sha1:{digest32(block)}"),
        ("Content-Type", "application/http; msgtype=response"),
        ("Content-Length", str(len(block))),
    ] + ([("WARC-Refers-To", record_id(refers_to)), ("WARC-Profile", PROFILE)] if revisit else [])
    text = VERSION + LINE + b"".join(f"{k}: {v}".encode() + LINE for k, v in fields) + LINE
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress(text + block + BREAK) + packer.flush()


@dataclass
class Record:
    headers: dict[str, str]
    block: bytes

    @property
    def payload(self) -> bytes:
        """What follows the HTTP head."""
        return self.block.partition(BREAK)[2]


class Broken(ValueError):
    """An archive that doesn't hold what its headers say."""


class Reader:
    """Records of one archive in order. read(n) gives at most n bytes, b"" at the end."""

    def __init__(self, read: Callable[[int], bytes]):
        self.read, self.raw, self.plain, self.inflate = read, b"", bytearray(), None

    def _more(self) -> bool:
        """Inflate another piece of the current member; False at its end."""
        while True:
            if self.inflate is None or self.inflate.eof:
                return False
            if not self.raw and not (raw := self.read(CHUNK)):
                raise Broken("archive ends inside a member")
            self.raw = self.raw or raw
            piece = self.inflate.decompress(self.raw, CHUNK)
            self.raw = self.inflate.unused_data if self.inflate.eof else self.inflate.unconsumed_tail
            if piece:
                self.plain += piece
                return True

    def __iter__(self) -> Iterator[Record]:
        while True:
            if not self.raw:
                self.raw = self.read(CHUNK)
            if not self.raw:
                return
            self.inflate, self.plain = zlib.decompressobj(31), bytearray()
            yield self._record()
            if self._more() or self.plain:
                raise Broken("more than one record in a member")

    def _record(self) -> Record:
        while (end := self.plain.find(BREAK)) < 0:
            if not self._more():
                raise Broken("no end of header")
        lines = bytes(self.plain[:end]).split(LINE)
        if lines[0] != VERSION:
            raise Broken(f"version {lines[0][:20]!r}")
        headers = {k: v.strip() for k, _, v in (x.decode().partition(":") for x in lines[1:])}
        del self.plain[: end + len(BREAK)]
        length = int(headers["Content-Length"])
        while len(self.plain) < length + len(BREAK):
            if not self._more():
                raise Broken("block shorter than its length")
        block, tail = bytes(self.plain[:length]), bytes(self.plain[length : length + len(BREAK)])
        del self.plain[: length + len(BREAK)]
        if tail != BREAK:
            raise Broken("block longer than its length")
        out = Record(headers, block)
        if headers["WARC-Block-Digest"] != f"sha1:{digest32(block)}":
            raise Broken("block digest")
        if headers["WARC-Type"] == "response" and headers["WARC-Payload-Digest"] != f"sha1:{digest32(out.payload)}":
            raise Broken("payload digest")
        return out


def with_first(pages: DataFrame, key: str, payload: str) -> DataFrame:
    """pages with digest (null-safe SHA-1) and first, the least key of equal payloads. Payloads cross the network once, and only narrow rows are aggregated."""
    marked = pages.withColumn("digest", F.sha1(F.coalesce(F.col(payload), F.lit("")).cast("binary")))
    first = marked.groupBy("digest").agg(F.min(key).alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first")
    return marked.join(first, "digest", "left").withColumn("first", F.coalesce("first", key))


def write_archives(pages: DataFrame, key: str = "page_id", uri: str = "url", payload: str = "html", folder: str | None = None) -> DataFrame:
    """Write one archive for each task and give the stored manifest (path, records)."""
    spark = pages.sparkSession
    ship(spark)
    folder = folder or shared_path(spark, "archives")
    ready = with_first(pages.select(F.col(key).cast("long").alias(key), uri, payload), key, payload).select(key, uri, payload, "first")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(root, recursive=True)
        name, n, out = f"{root}/{uuid.uuid4().hex}.warc.gz", 0, None
        for batch in batches:
            for k, u, text, first in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                out = out or store.open_output_stream(f"{name}.part", compression=None)
                data = (text or "").encode()
                out.write(record(k, u, data, digest32(data), first, k != first))
                n += 1
        if out:
            out.close()
            store.move(f"{name}.part", name)
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([n], pa.int64())], names=["path", "records"])

    return written(ready.mapInArrow(rows, "path string, records long"), "manifest").withColumn("folder", F.lit(folder))


def read_archives(manifest: DataFrame) -> DataFrame:
    """Every record of the archives in a manifest: page_id, uri, payload_bytes, payload_digest, record_type, refers_to and (responses) the payload."""
    ship(manifest.sparkSession)
    schema = pa.schema([("page_id", pa.int64()), ("uri", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])

    def number(text: str | None) -> int | None:
        digits = (text or "").removeprefix("<urn:page:").removesuffix(">")
        return int(digits) if digits else None

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for folder, path, n in zip(*(batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("folder", "path", "records")), strict=True):
                store, _ = fs.FileSystem.from_uri(folder)
                held: list[tuple] = []
                found = size = 0
                with store.open_input_stream(path, compression=None) as stream:
                    for r in Reader(stream.read):
                        h = r.headers
                        revisit = h["WARC-Type"] == "revisit"
                        # A revisit's head tells the length of the payload that it refers to.
                        length = int(r.block.partition(b"Content-Length: ")[2].partition(LINE)[0])
                        held.append((number(h["WARC-Record-ID"]), h["WARC-Target-URI"], length, h["WARC-Payload-Digest"].removeprefix("sha1:"), h["WARC-Type"], number(h.get("WARC-Refers-To")), None if revisit else r.payload))
                        found, size = found + 1, size + len(r.block)
                        if size > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)
                            held, size = [], 0
                if held:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)
                if found != n:
                    raise Broken(f"{path}: {found} of {n} records")

    n = max(8, manifest.count())
    return manifest.repartition(n).mapInArrow(rows, "page_id long, uri string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")


def round_trip(pages: DataFrame) -> DataFrame:
    """Write pages and read them back."""
    return read_archives(write_archives(pages)).drop("payload", "uri")


ROUND_TRIP_SQL = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html FROM pages
), h AS (
  SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes, unhex(sha1(html))::BIT::VARCHAR AS bits, min(page_id) OVER (PARTITION BY html) AS first FROM p
)
SELECT page_id, payload_bytes,
       array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
         1 + list_sum(list_transform(range(0, 5), lambda k: (16 >> k) * substr(bits, 5 * i + k + 1, 1)::INTEGER))::INTEGER, 1)), '') AS payload_digest,
       CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> first THEN first END AS refers_to
FROM h
"""
