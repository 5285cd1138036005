"""WARC archives as seekable Zstandard bundles.

Records are grouped into independent frames of about FRAME_BYTES; a bundle ends with the public seek table (a
skippable frame with each frame's sizes and checksum), and an index maps record ids to frame number and offset within the
frame, so that one record costs one frame to read.  Bundles are rows of a table: Spark's committer publishes
them once, whichever executor wrote them, and any store that Spark reads can hold them; export_files() lays them out as files.

Of the pages with one payload of at least MIN_SHARED bytes, the largest page_id holds it and the others revisit it.

Nulls: a null html is an empty payload, a null url is about:blank, a null page_id never holds a payload that a page with
an id has.  Repeated rows are records of their own, with ids of their own; of those with the largest page_id one is the response, and
the rest revisit it.  A record over the frame size has a frame of its own, whole.  An empty table gives no bundle.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lookup, need, text_of, written

FRAME_BYTES = 256 << 10
BUNDLE_BYTES = 8 << 20
MIN_SHARED = 1000
#: The records carry no crawl time, as the tables have none.
WARC_DATE = "1970-01-01T00:00:00Z"
#: Fixed values of the public seekable format and of the WARC revisit profile.
SKIPPABLE_MAGIC = 0x184D2A5E
SEEKABLE_MAGIC = 0x8F92EAB1
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_SPACE = uuid.UUID("6ba7b812-9dad-11d1-80b4-00c04fd430c8")

BUNDLES = "bundle_id string, archive binary, index array<struct<record_id: string, frame: int, offset: int, length: int>>"
RECORDS = "record_id string, page_id long, uri string, record_type string, refers_to long, payload_digest string, payload_bytes long, payload binary"


class BundleWriter:
    """Collects records into frames; finish() gives the archive's bytes and its index."""

    def __init__(self, level: int = 3, frame_bytes: int = FRAME_BYTES):
        self.zstd, self.frame_bytes = zstandard.ZstdCompressor(level=level), frame_bytes
        self.frames, self.table, self.index, self.open, self.size, self.total = [], [], [], [], 0, 0

    def add(self, record_id: str, record: bytes) -> None:
        if self.open and self.size + len(record) > self.frame_bytes:
            self._close()
        self.index.append((record_id, len(self.frames), self.size, len(record)))
        self.open.append(record)
        self.size += len(record)
        self.total += len(record)

    def _close(self) -> None:
        raw = b"".join(self.open)
        self.frames.append(self.zstd.compress(raw))
        self.table.append(struct.pack("<III", len(self.frames[-1]), len(raw), xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF))
        self.open, self.size = [], 0

    def finish(self) -> tuple[bytes, list[tuple[str, int, int, int]]]:
        if self.open:
            self._close()
        entries = b"".join(self.table) + struct.pack("<IBI", len(self.table), 0x80, SEEKABLE_MAGIC)
        return b"".join(self.frames) + struct.pack("<II", SKIPPABLE_MAGIC, len(entries)) + entries, self.index


class BundleReader:
    """Random access to the frames of an archive, by its seek table."""

    def __init__(self, archive: bytes):
        self.archive, self.zstd = archive, zstandard.ZstdDecompressor()
        n, flags, magic = struct.unpack("<IBI", archive[-9:])
        if magic != SEEKABLE_MAGIC:
            raise ValueError("not a seekable archive")
        width = 12 if flags & 0x80 else 8
        self.spans, at = [], 0
        for k in range(n):
            entry = archive[len(archive) - 9 - (n - k) * width :][:width]
            packed, raw = struct.unpack("<II", entry[:8])
            self.spans.append((at, packed, raw, struct.unpack("<I", entry[8:])[0] if width == 12 else None))
            at += packed

    def frame(self, k: int) -> bytes:
        at, packed, raw, check = self.spans[k]
        out = self.zstd.decompress(self.archive[at : at + packed], max_output_size=raw)
        if len(out) != raw or (check is not None and xxhash.xxh64_intdigest(out) & 0xFFFFFFFF != check):
            raise ValueError(f"frame {k} is damaged")
        return out


def record_id(page_id: int | None, digest: str, again: int | None = None) -> str:
    """The id of a page's record; `again` tells the records of pages with the same id and payload apart."""
    return f"<urn:uuid:{uuid.uuid5(_SPACE, f'{page_id}/{digest}' if again is None else f'{page_id}/{digest}/{again}')}>"


def build_record(page_id: int | None, url: str | None, payload: bytes, digest: str, size: int, again: int | None, refers_to: int | None, refers_again: int | None) -> tuple[str, bytes]:
    """The record's id and bytes; a revisit keeps the HTTP header, with the full length, and leaves the payload out."""
    uri = "".join(c if " " < c else f"%{ord(c):02X}" for c in url) if url else "about:blank"
    revisit = refers_to is not None
    block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode() + (b"" if revisit else payload)
    name = record_id(page_id, digest, again)
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {name}", f"WARC-Date: {WARC_DATE}", f"WARC-Target-URI: {uri}",
        "Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha1:{digest}", f"Content-Length: {len(block)}",
    ]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if revisit:
        head += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: {record_id(refers_to, digest, refers_again)}", f"X-Refers-To-Page-Id: {refers_to}"]
    return name, "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple:
    """A row of RECORDS; checks the payload of a response against its digest."""

    def fields(head: bytes) -> dict[str, str]:
        return dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])

    head, _, rest = raw.partition(b"\r\n\r\n")
    warc = fields(head)
    http, _, payload = rest[: int(warc["Content-Length"])].partition(b"\r\n\r\n")
    kind, digest, size = warc["WARC-Type"], warc["WARC-Payload-Digest"].removeprefix("sha1:"), int(fields(http)["Content-Length"])
    if kind == "response" and (len(payload) != size or hashlib.sha1(payload).hexdigest() != digest):
        raise ValueError(f"the payload of {warc['WARC-Record-ID']} is damaged")
    number = lambda k: int(warc[k]) if k in warc else None
    return warc["WARC-Record-ID"], number("X-Page-Id"), warc["WARC-Target-URI"], kind, number("X-Refers-To-Page-Id"), digest, size, payload if kind == "response" else None


def resolved(pages: DataFrame, min_shared: int = MIN_SHARED) -> DataFrame:
    """page_id, url, payload, payload_digest, payload_bytes, again, refers_to (null: the record is a response), refers_again.

    again numbers the rows of a page_id that has the same payload more than once, and is null for all others.
    """
    need(pages, "page_id", "url", "html")
    rows = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.encode(text_of("html"), "UTF-8").alias("payload")
    ).withColumns({"payload_digest": F.sha1("payload"), "payload_bytes": F.octet_length("payload").cast("long")})
    rows = written(rows.withColumn("row", F.monotonically_increasing_id()), "pages")  # so that a row's number is settled
    # a null page_id equals a null one here
    key = F.struct(F.coalesce("page_id", F.lit(-(2**63))).alias("id"), F.col("page_id").isNull().alias("none"))
    rows = rows.withColumn("_page", key)
    same = rows.groupBy("payload_digest", "_page").agg(F.min("row").alias("first"), F.count(F.lit(1)).alias("n"), F.max("payload_bytes").alias("bytes"))
    same = written(same, "payloads")
    # the response: the largest page_id, and its first row
    keep = F.max(F.when(~F.col("_page.none"), F.struct(F.col("_page.id").alias("page_id"), "first", "n")))
    shared = same.where(F.col("bytes") >= min_shared).groupBy("payload_digest").agg(keep.alias("keep"), F.sum("n").alias("_all")).where("_all > 1 and keep is not null")
    marked = same.select("payload_digest", "_page", "n").join(shared.select("payload_digest", "keep"), "payload_digest", "left").where("n > 1 or keep is not null")
    total = same.agg(F.sum("n")).first()[0] or 0
    found = lookup(rows, written(marked, "marked"), ["payload_digest", "_page"], "n", total, "left")
    revisit = F.col("keep").isNotNull() & (F.col("row") != F.col("keep.first"))
    return found.select(
        "page_id", "url", "payload", "payload_digest", "payload_bytes", F.when(F.col("n") > 1, F.col("row")).alias("again"),
        F.when(revisit, F.col("keep.page_id")).alias("refers_to"), F.when(revisit & (F.col("keep.n") > 1), F.col("keep.first")).alias("refers_again"),
    )


def bundles(records: DataFrame, level: int = 3, frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES) -> DataFrame:
    """Archives (BUNDLES) of the rows that resolved() gives."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = BundleWriter(level, frame_bytes)

        def flush() -> pa.RecordBatch:
            archive, index = w.finish()
            rows = [{"record_id": a, "frame": b, "offset": c, "length": d} for a, b, c, d in index]
            kind = pa.list_(pa.struct([("record_id", pa.string()), ("frame", pa.int32()), ("offset", pa.int32()), ("length", pa.int32())]))
            return pa.RecordBatch.from_arrays([pa.array([hashlib.sha1(archive).hexdigest()]), pa.array([archive], pa.binary()), pa.array([rows], kind)], names=["bundle_id", "archive", "index"])

        for batch in batches:
            cols = [batch.column(batch.schema.get_field_index(c)) for c in ("page_id", "url", "payload", "payload_digest", "payload_bytes", "again", "refers_to", "refers_again")]
            for row in zip(*cols, strict=True):
                w.add(*build_record(*(x.as_py() for x in row)))
                if w.total >= bundle_bytes:
                    yield flush()
                    w = BundleWriter(level, frame_bytes)
        if w.index:
            yield flush()

    return records.mapInArrow(pack, BUNDLES)


def _parsed(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.binary()]
    names = ["record_id", "page_id", "uri", "record_type", "refers_to", "payload_digest", "payload_bytes", "payload"]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=names)


def read_back(archives: DataFrame) -> DataFrame:
    """Every record (RECORDS) of every bundle, frame by frame."""

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for archive, index in zip(batch.column(0), batch.column(1), strict=True):
                reader, at, raw, rows = BundleReader(archive.as_py()), -1, b"", []
                for x in index.as_py():
                    if x["frame"] != at:
                        if rows:
                            yield _parsed(rows)
                        at, rows = x["frame"], []
                        raw = reader.frame(at)
                    rows.append(parse_record(raw[x["offset"] : x["offset"] + x["length"]]))
                if rows:
                    yield _parsed(rows)

    return archives.select("archive", "index").mapInArrow(unpack, RECORDS)


def fetch(archives: DataFrame, wanted: DataFrame) -> DataFrame:
    """The records whose record_id is in wanted, reading only the frames that hold them."""
    places = archives.select("bundle_id", F.inline("index")).join(wanted.select("record_id").distinct(), "record_id", "left_semi")
    by_bundle = places.groupBy("bundle_id").agg(F.array_sort(F.collect_list(F.struct("frame", "offset", "length", "record_id"))).alias("index"))
    return read_back(archives.select("bundle_id", "archive").join(by_bundle, "bundle_id"))


def export_files(archives: DataFrame, folder: str) -> DataFrame:
    """Lays the bundles out as <bundle_id>.warc.zst in a folder that all executors mount; a retry replaces whole files."""

    def save(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        for batch in batches:
            done = []
            for name, archive in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                part = f"{folder}/.{name}.{uuid.uuid4().hex}"
                with open(part, "wb") as f:
                    f.write(archive.as_buffer())
                os.replace(part, f"{folder}/{name}.warc.zst")
                done.append((f"{folder}/{name}.warc.zst", len(archive.as_buffer())))
            yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in done], pa.string()), pa.array([n for _, n in done], pa.int64())], names=["path", "bytes"])

    return archives.select("bundle_id", "archive").mapInArrow(save, "path string, bytes long")


def archived_pages(pages: DataFrame) -> DataFrame:
    stored = written(bundles(resolved(pages)), "warc")
    return read_back(stored).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "record_id", "uri")
