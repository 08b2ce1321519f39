"""Web archives in seekable Zstandard bundles.

Records are grouped into independent frames; a skippable frame at the end holds
the sizes of all frames (the public seekable format), so one record is read by
decompressing one frame.  An index maps each record to its bundle, frame and
offset within the decompressed frame.

Bundles are written straight to the shared folder, under a temporary name first
and then renamed.  Rows are sorted within a task, so a task that runs twice
writes the same bytes.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch

FRAME_BYTES = 256 << 10
BUNDLE_BYTES = 32 << 20
# Fixed values of the seekable format: magic of the skippable frame, and of the footer.
SKIPPABLE_MAGIC = 0x184D2A5E
FOOTER_MAGIC = 0x8F92EAB1
FOOTER_BYTES = 9
DATE = "1970-01-01T00:00:00Z"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def file_system(uri: str):
    """The file system and path of a shared folder; a path without scheme is local."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None) -> str:
    h = hashlib.md5(b"page:" + str(page_id).encode()).hexdigest()
    return f"<urn:uuid:{h[:8]}-{h[8:12]}-{h[12:16]}-{h[16:20]}-{h[20:]}>"


def make_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, date: str = DATE) -> bytes:
    """A response record, or a revisit of ``refers_to`` which leaves the payload out."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + payload if refers_to is None else http
    head = [("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", record_id(page_id)), ("WARC-Date", date)]
    if url is not None:
        head.append(("WARC-Target-URI", " ".join(url.split())))
    head += [("WARC-Payload-Digest", "sha1:" + payload_digest(payload)), ("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block))),
             ("Page-Id", "" if page_id is None else str(page_id)), ("Full-Payload-Length", str(len(payload)))]
    if refers_to is not None:
        head += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(refers_to)), ("Refers-To-Page-Id", str(refers_to))]
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n"


def read_records(frame: bytes) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(offset, length, headers, block) of each record in a decompressed frame."""
    at = 0
    while at < len(frame):
        if frame[at : at + 10] != b"WARC/1.1\r\n":
            raise ValueError(f"no record at offset {at}")
        stop = frame.index(b"\r\n\r\n", at)
        head = dict(x.split(": ", 1) for x in frame[at + 10 : stop].decode().split("\r\n"))
        body = stop + 4
        end = body + int(head["Content-Length"])
        if frame[end : end + 4] != b"\r\n\r\n":
            raise ValueError(f"record at offset {at} isn't closed")
        yield at, end + 4 - at, head, frame[body:end]
        at = end + 4


def payload_of(block: bytes) -> bytes:
    return block[block.index(b"\r\n\r\n") + 4 :]


class BundleWriter:
    """Collects records into frames and frames into one bundle."""

    def __init__(self, frame_bytes: int = FRAME_BYTES, level: int = 3):
        self.frame_bytes, self.codec = frame_bytes, zstandard.ZstdCompressor(level=level)
        self.out, self.sizes, self.held, self.size = [], [], [], 0
        self.written = 0

    def add(self, record: bytes) -> tuple[int, int]:
        """Frame and offset of the record."""
        place = len(self.sizes), self.size
        self.held.append(record)
        self.size += len(record)
        if self.size >= self.frame_bytes:
            self.close_frame()
        return place

    def close_frame(self) -> None:
        if self.held:
            packed = self.codec.compress(b"".join(self.held))
            self.out.append(packed)
            self.written += len(packed)
            self.sizes.append((len(packed), self.size))
            self.held, self.size = [], 0

    def finish(self) -> bytes:
        self.close_frame()
        table = b"".join(struct.pack("<II", *x) for x in self.sizes) + struct.pack("<IBI", len(self.sizes), 0, FOOTER_MAGIC)
        return b"".join(self.out) + struct.pack("<II", SKIPPABLE_MAGIC, len(table)) + table


def seek_table(bundle: bytes) -> list[tuple[int, int, int]]:
    """(start, compressed size, size) of each frame, from the footer alone."""
    count, flags, magic = struct.unpack("<IBI", bundle[-FOOTER_BYTES:])
    if magic != FOOTER_MAGIC or flags & 0x7C:
        raise ValueError("no seek table")
    width = 12 if flags & 0x80 else 8
    table = bundle[-FOOTER_BYTES - count * width : -FOOTER_BYTES]
    out, at = [], 0
    for i in range(count):
        packed, size = struct.unpack_from("<II", table, i * width)
        out.append((at, packed, size))
        at += packed
    return out


def read_frame(bundle: bytes, place: tuple[int, int, int]) -> bytes:
    at, packed, size = place
    return zstandard.ZstdDecompressor().decompress(bundle[at : at + packed], max_output_size=size)


def read_record(folder: str, bundle: str, frame: int, offset: int, length: int) -> tuple[dict[str, str], bytes]:
    """Headers and block of one record: reads the footer, then one frame."""
    system, path = file_system(folder)
    with system.open_input_file(f"{path}/{bundle}") as f:
        size = f.size()
        count = struct.unpack("<IBI", f.read_at(FOOTER_BYTES, size - FOOTER_BYTES))[0]
        tail = FOOTER_BYTES + 8 * count
        place = seek_table(f.read_at(tail, size - tail))[frame]
        raw = zstandard.ZstdDecompressor().decompress(f.read_at(place[1], place[0]), max_output_size=place[2])
    return next((h, b) for _, _, h, b in read_records(raw[offset : offset + length]))


_INDEX = "page_id long, record_id string, bundle string, frame int, offset long, length long"


def _writer(folder: str, frame_bytes: int, bundle_bytes: int):
    def write(batches):
        system, path = file_system(folder)
        task = TaskContext.get()
        part, attempt, number = task.partitionId(), task.taskAttemptId(), 0
        bundle, rows = BundleWriter(frame_bytes), []

        def close():
            nonlocal bundle, rows, number
            name = f"part-{part:06d}-{number:04d}.warc.zst"
            trial = f"{path}/_{name}.{attempt}"
            with system.open_output_stream(trial) as f:
                f.write(bundle.finish())
            system.move(trial, f"{path}/{name}")
            out = pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([record_id(r[0]) for r in rows]), pa.array([name] * len(rows)), pa.array([r[1] for r in rows], pa.int32()),
                                              pa.array([r[2] for r in rows], pa.int64()), pa.array([r[3] for r in rows], pa.int64())], names=["page_id", "record_id", "bundle", "frame", "offset", "length"])
            bundle, rows, number = BundleWriter(frame_bytes), [], number + 1
            return out

        for batch in batches:
            for page, url, html, refers in zip(*(batch.column(i) for i in range(4)), strict=True):
                page, html = page.as_py(), html.as_py()
                record = make_record(page, url.as_py(), (html or "").encode(), refers.as_py())
                frame, offset = bundle.add(record)
                rows.append((page, frame, offset, len(record)))
                if bundle.written >= bundle_bytes:
                    yield close()
        if rows:
            yield close()

    return write


def write_bundles(pages: DataFrame, folder: str, scratch: Scratch, least_bytes: int = 0, frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES) -> DataFrame:
    """Write ``pages`` (page_id, url, html) to bundles in ``folder``; returns the index of records.

    Of pages with equal payloads of at least ``least_bytes`` bytes, that with
    the smallest page_id is a response and the others revisit it; rows that
    share this page_id are responses too, as are pages without a page_id.
    A null html is an empty payload.
    """
    system, path = file_system(folder)
    system.create_dir(path, recursive=True)
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), html.alias("html"), F.sha1(html.cast("binary")).alias("sha"), F.octet_length(html).alias("size"))
    first = rows.where(F.col("size") >= least_bytes).groupBy("sha", "size").agg(F.min("page_id").alias("first"))
    linked = rows.join(first, ["sha", "size"], "left")
    linked = linked.select("page_id", "url", "html", F.when(F.col("first") < F.col("page_id"), F.col("first")).alias("refers_to")).sortWithinPartitions("page_id", "url", "html")
    return scratch.save(linked.mapInArrow(_writer(folder, frame_bytes, bundle_bytes), _INDEX), "index")


def _reader(batches):
    for batch in batches:
        for content in batch.column(0):
            bundle = content.as_buffer().to_pybytes()
            out = []
            for place in seek_table(bundle):
                for _, _, head, block in read_records(read_frame(bundle, place)):
                    kind, digest, payload = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:"), payload_of(block)
                    if kind == "response" and payload_digest(payload) != digest:
                        raise ValueError(f"the payload of {head['WARC-Record-ID']} doesn't match its digest")
                    page, refers = head["Page-Id"].strip(), head.get("Refers-To-Page-Id")
                    out.append((int(page) if page else None, int(head["Full-Payload-Length"]), digest, kind, int(refers) if refers else None, head.get("WARC-Target-URI"), payload.decode() if kind == "response" else None))
            for at in range(0, len(out), 500):
                columns = list(zip(*out[at : at + 500], strict=True))
                kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", "html"])


def read_bundles(spark: SparkSession, folder: str) -> DataFrame:
    """All records of the bundles in ``folder``: page_id, payload_bytes, payload_digest, record_type, refers_to, url, html (null for revisits)."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*.warc.zst").load(folder)
    return files.select("content").mapInArrow(_reader, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, html string")


def round_trip(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Write ``pages`` and read the archives back."""
    scratch = Scratch(pages.sparkSession, "warc")
    folder = f"{scratch.path}/bundles"
    write_bundles(pages, folder, scratch, least_bytes)
    return read_bundles(pages.sparkSession, folder)
