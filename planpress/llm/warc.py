"""WARC records in seekable Zstandard bundles.

A bundle is a plain .warc.zst file: it begins with a warcinfo record, records are grouped into frames that decompress on
their own, and a last, skippable frame lists the compressed and uncompressed size of each (the public seekable format). The index maps a
record identifier to its bundle, frame and the offset inside the frame, so one record costs one frame.

Files carry the attempt that wrote them and the index, committed by Spark, names only those of attempts that
succeeded; what a lost executor leaves behind is never read.

Records have the fields that the format wants of them: a response holds an HTTP response with the payload as its body, a
revisit names its profile and the response's identifier. Identifiers follow from page and payload, so a revisit can name
what another task writes.

Defined results: a null html is an empty payload; a null url becomes an empty target; line ends and other control
characters of a url are percent-encoded, the payload is kept byte by byte; a null page_id has no page header and is read back as null; rows
that repeat page and payload are written each time, under one identifier as the same record; an empty table gives no
bundle and an empty result; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct
import uuid
from datetime import UTC, datetime

import pyarrow as pa
import pyarrow.fs as pafs
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planpress.session import scratch, stage

FRAME_BYTES = 256 << 10
BUNDLE_BYTES = 64 << 20
SALTS = 32
#: Tasks that read bundles at most.
READERS = 100_000
# Fixed values of the seekable format: the skippable frame's magic, the footer's magic.
SKIPPABLE = 0x184D2A5E
SEEKABLE = 0x8F92EAB1
# Fixed value: the profile of a revisit whose payload is the same.
IDENTICAL = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

INDEX = "page_id long, bundle string, frame long, offset long, length long"
RECORD = pa.schema(
    [
        ("page_id", pa.int64()),
        ("payload_bytes", pa.int64()),
        ("payload_digest", pa.string()),
        ("record_type", pa.string()),
        ("refers_to", pa.int64()),
    ]
)


def open_store(path: str) -> tuple[pafs.FileSystem, str]:
    """The file system of a path with a scheme; one without is local, see `qualified`."""
    return pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)


def qualified(spark: SparkSession, path: str) -> str:
    """path with the scheme of the session's default file system, as Spark's own writers understand it."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    whole = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(hadoop).toString()
    return re.sub(r"^file:/+", "file:///", whole)


def digest_of(payload: bytes) -> str:
    """SHA-1 in upper-case base32, as WARC headers have it."""
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def identifier(page_id: int | None, digest: str) -> str:
    """The record identifier of a page with a payload."""
    return f"<{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{digest}').urn}>"


def _record(fields: list[tuple[str, str]], block: bytes) -> bytes:
    lines = ["WARC/1.1", *(f"{name}: {value}" for name, value in fields), f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def info_bytes(name: str, date: str) -> bytes:
    """The record that a bundle begins with."""
    block = b"format: WARC File Format 1.1\r\n"
    fields = [("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<{uuid.uuid5(uuid.NAMESPACE_URL, f'bundle:{name}').urn}>")]
    return _record([*fields, ("WARC-Date", date), ("WARC-Filename", name), ("Content-Type", "application/warc-fields")], block)


def record_bytes(page_id: int | None, url: str, payload: bytes, digest: str, refers_to: int | None, date: str) -> bytes:
    """A response with its payload, or a revisit that names the response."""
    target = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url)
    fields = [("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", identifier(page_id, digest))]
    fields += [("WARC-Date", date), ("WARC-Target-URI", target), ("WARC-Payload-Digest", f"sha1:{digest}")]
    if page_id is not None:
        fields.append(("X-Page-ID", str(page_id)))
    fields.append(("X-Payload-Length", str(len(payload))))
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    if refers_to is not None:
        # An identical payload has the digest of the response.
        fields += [("WARC-Refers-To", identifier(refers_to, digest)), ("X-Refers-To-Page", str(refers_to)), ("WARC-Profile", IDENTICAL)]
    return _record([*fields, ("Content-Type", "application/http;msgtype=response")], http + (payload if refers_to is None else b""))


def parse_record(data: memoryview | bytes, at: int) -> tuple[dict[str, str], bytes, int]:
    """Headers, body (of an HTTP block its payload) and the offset of the next record."""
    data = bytes(data) if not isinstance(data, bytes) else data
    end = data.index(b"\r\n\r\n", at)
    lines = data[at:end].decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"no WARC record at {at}")
    head = dict(x.split(": ", 1) for x in lines[1:])
    start = end + 4
    stop = start + int(head["Content-Length"])
    if head["Content-Type"].startswith("application/http"):
        start = data.index(b"\r\n\r\n", start, stop) + 4
    return head, data[start:stop], stop + 4


class BundleWriter:
    """Streams records into one bundle; holds a frame at most."""

    def __init__(self, store: pafs.FileSystem, path: str, frame_bytes: int = FRAME_BYTES):
        self.path, self.frame_bytes = path, frame_bytes
        self.out = store.open_output_stream(path, compression=None)  # the bytes are compressed already
        self.codec = zstandard.ZstdCompressor(level=3)
        self.frames: list[tuple[int, int]] = []
        self.held = bytearray()
        self.size = 0

    def add(self, record: bytes) -> tuple[int, int, int]:
        """Frame, offset in it, and length of the record just added."""
        place = (len(self.frames), len(self.held), len(record))
        self.held += record
        if len(self.held) >= self.frame_bytes:
            self._flush()
        return place

    def _flush(self) -> None:
        if self.held:
            packed = self.codec.compress(bytes(self.held))
            self.out.write(packed)
            self.frames.append((len(packed), len(self.held)))
            self.size += len(packed)
            self.held = bytearray()

    def close(self) -> None:
        self._flush()
        table = b"".join(struct.pack("<II", *x) for x in self.frames) + struct.pack("<IBI", len(self.frames), 0, SEEKABLE)
        self.out.write(struct.pack("<II", SKIPPABLE, len(table)) + table)
        self.out.close()


class BundleReader:
    """Random access to the frames of a bundle through its seek table."""

    def __init__(self, path: str):
        store, inner = open_store(path)
        self.file = store.open_input_file(inner)
        size = self.file.size()
        self.file.seek(size - 9)
        count, _, magic = struct.unpack("<IBI", self.file.read(9))
        if magic != SEEKABLE:
            raise ValueError(f"{path} has no seek table")
        self.file.seek(size - 9 - 8 * count)
        entries = struct.unpack(f"<{2 * count}I", self.file.read(8 * count))
        self.sizes = list(zip(entries[::2], entries[1::2], strict=True))
        self.starts = [0]
        for packed, _ in self.sizes:
            self.starts.append(self.starts[-1] + packed)
        self.codec = zstandard.ZstdDecompressor()

    def frame(self, n: int) -> bytes:
        self.file.seek(self.starts[n])
        packed, whole = self.sizes[n]
        return self.codec.decompress(self.file.read(packed), max_output_size=whole)

    def record(self, frame: int, offset: int) -> tuple[dict[str, str], bytes]:
        head, body, _ = parse_record(self.frame(frame), offset)
        return head, body

    def records(self):
        for n in range(len(self.sizes)):
            data, at = self.frame(n), 0
            while at < len(data):
                head, body, at = parse_record(data, at)
                yield head, body

    def close(self) -> None:
        self.file.close()


def linked(pages: DataFrame, least: int = 0) -> DataFrame:
    """page_id, url, payload and, for all but the first of equal payloads, the page_id of the first.

    Payloads meet by digest. Only digests that occur more than once are joined back, spread over salts, so a payload
    that a third of all pages share doesn't gather in one task.
    """
    payload = F.encode(F.coalesce(F.col("html"), F.lit("")), "UTF-8")
    rows = pages.select("page_id", F.coalesce(F.col("url"), F.lit("")).alias("url"), payload.alias("payload")).select(
        "page_id", "url", "payload", F.sha1("payload").alias("sha"), F.pmod(F.coalesce("page_id", F.lit(0)), F.lit(SALTS)).alias("salt")
    )
    shared = (
        rows.where(F.octet_length("payload") >= least)
        .groupBy("sha")
        .agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
        .where(F.col("n") > 1)
        .select("sha", "first", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))).alias("salt"))
    )
    return rows.join(shared, ["sha", "salt"], "left").select(
        "page_id",
        "url",
        "payload",
        F.when(F.col("page_id") != F.col("first"), F.col("first")).alias("refers_to"),
    )


def write_bundles(rows: DataFrame, folder: str, frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES) -> DataFrame:
    """Write the bundles and return the staged index."""
    date = datetime.now(UTC).strftime("%Y-%m-%dT%H:%M:%SZ")

    def write(batches):
        from pyspark import TaskContext

        task = TaskContext.get()
        store, root = open_store(folder)
        store.create_dir(root, recursive=True)
        stem = f"part-{task.partitionId():06d}-{task.taskAttemptId()}-{uuid.uuid4().hex[:8]}"
        writer, made = None, 0
        for batch in batches:
            out = []
            for page_id, url, payload, refers_to in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                if writer is None:
                    name = f"{stem}-{made:04d}.warc.zst"
                    writer, made = BundleWriter(store, f"{root}/{name}", frame_bytes), made + 1
                    writer.add(info_bytes(name, date))
                record = record_bytes(page_id, url, payload, digest_of(payload), refers_to, date)
                out.append((page_id, name, *writer.add(record)))
                if writer.size >= bundle_bytes:
                    writer.close()
                    writer = None
            if out:
                columns = list(zip(*out, strict=True))
                kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64())
                names = ("page_id", "bundle", "frame", "offset", "length")
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=names)
        if writer is not None:
            writer.close()

    return stage(rows.mapInArrow(write, INDEX), "warc_index")


def read_bundles(spark: SparkSession, bundles: DataFrame, folder: str) -> DataFrame:
    """All records of the named bundles, parsed from the files; digests are checked against the payloads."""

    def read(batches):
        for batch in batches:
            for name in batch.column(0).to_pylist():
                reader, out = BundleReader(f"{folder}/{name}"), []
                for head, body in reader.records():
                    if head["WARC-Type"] == "warcinfo":
                        continue
                    page = head.get("X-Page-ID")
                    kind, digest = head["WARC-Type"], head["WARC-Payload-Digest"][5:]
                    if kind == "response" and (digest_of(body) != digest or len(body) != int(head["X-Payload-Length"])):
                        raise ValueError(f"{name}: the payload of page {page} is damaged")
                    refers = head.get("X-Refers-To-Page")
                    out.append((int(page) if page else None, int(head["X-Payload-Length"]), digest, kind, int(refers) if refers else None))
                    if len(out) >= 4096:
                        yield pa.RecordBatch.from_pylist([dict(zip(RECORD.names, x, strict=True)) for x in out], RECORD)
                        out = []
                if out:
                    yield pa.RecordBatch.from_pylist([dict(zip(RECORD.names, x, strict=True)) for x in out], RECORD)
                reader.close()

    kinds = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"
    return bundles.select("bundle").mapInArrow(read, kinds)


def archive(pages: DataFrame, folder: str | None = None, least: int = 0, bundle_bytes: int = BUNDLE_BYTES) -> tuple[DataFrame, DataFrame, str]:
    """Index, distinct bundles and the folder of the archives written from pages."""
    folder = qualified(pages.sparkSession, folder or scratch(pages.sparkSession, "warc"))
    index = write_bundles(linked(pages, least), folder, bundle_bytes=bundle_bytes)
    bundles = index.groupBy("bundle").agg(F.count(F.lit(1)).alias("records"))
    # Rows are dealt one by one: a task reads one bundle, or a few where there are very many.
    return index, bundles.repartition(max(1, min(bundles.count(), READERS))), folder


def fetch(index: DataFrame, folder: str, page_ids: list[int]) -> list[tuple[int, str, bytes]]:
    """Single records through the index: one frame is read for each."""
    out = []
    for r in index.where(F.col("page_id").isin(page_ids)).collect():
        reader = BundleReader(f"{folder}/{r.bundle}")
        head, body = reader.record(r.frame, r.offset)
        reader.close()
        out.append((r.page_id, head["WARC-Type"], body))
    return out


def round_trip(pages: DataFrame, least: int = 0) -> DataFrame:
    """Write pages as archives, then read every record back."""
    _, bundles, folder = archive(pages, least=least)
    return read_bundles(pages.sparkSession, bundles, folder)
