"""WARC records in seekable Zstandard bundles.

Payload digests are grouped first (partial minima, so a payload on a third of the pages arrives as one row
a partition): of records with equal payloads of at least ``least`` bytes, the one with the smallest page
id is a response and the others are revisits that refer to it. Every partition writes bundles of its own
into the shared folder: records are gathered into frames that decompress independently, and a bundle ends
with the seek table of the seekable format, a skippable frame. The index maps each record to bundle,
frame and offset inside the decompressed frame; reading opens the seek table, decompresses one frame and
parses the record there.

Null payloads are empty; null ids sort last; repeated rows are told apart by a row number, so one of them
is the response. Other columns are ignored. An empty table gives an empty result and no bundle.
A bundle's name is unique to the attempt that wrote it, and the index names only bundles of attempts that
succeeded, so a lost executor leaves at most files that nothing refers to.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import slices
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise, new_path

#: Bytes of records in a frame, and of a bundle, after which the next one begins.
FRAME_BYTES, BUNDLE_BYTES = 1 << 20, 256 << 20
#: Of the seekable format: magic numbers of the skippable frame and of its footer (fixed values).
SKIPPABLE_MAGIC, SEEKABLE_MAGIC = 0x184D2A5E, 0x8F92EAB1
#: WARC dates of records whose capture time is not known.
NO_DATE = "1970-01-01T00:00:00Z"


def file_system(uri: str):
    """pyarrow file system and path of a URI or an absolute path."""
    from pyarrow import fs

    if "://" not in uri and uri.startswith("file:"):
        uri = "file://" + uri[5:]
    return fs.FileSystem.from_uri(uri)


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None, rid: int) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}:{rid}>"


def record(page_id: int | None, rid: int, url: str | None, payload: bytes, head: tuple | None) -> bytes:
    """One record. ``head`` is (page id, row number) of the response that a revisit refers to."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if head else http + payload
    lines = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if head else 'response'}",
        f"WARC-Record-ID: {record_id(page_id, rid)}",
        f"WARC-Date: {NO_DATE}",
        f"WARC-Target-URI: {(url or '').replace(chr(13), '').replace(chr(10), '')}",
        f"WARC-Payload-Digest: sha1:{digest_of(payload)}",
    ]
    if head:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(*head)}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(lines).encode("utf-8", "surrogatepass") + block + b"\r\n\r\n"


def parse(data: memoryview | bytes) -> tuple[dict[str, str], bytes, bytes]:
    """Fields, HTTP header and payload of the record at the start of ``data``."""
    data = bytes(data)
    end = data.index(b"\r\n\r\n") + 4
    fields = dict(line.split(": ", 1) for line in data[:end].decode("utf-8", "surrogatepass").split("\r\n")[1:] if ": " in line)
    block = data[end : end + int(fields["Content-Length"])]
    if data[end + len(block) : end + len(block) + 4] != b"\r\n\r\n":
        raise ValueError("record is cut")
    cut = block.index(b"\r\n\r\n") + 4
    return fields, block[:cut], block[cut:]


class BundleWriter:
    """Writes one bundle: frames, then the seek table."""

    def __init__(self, folder: str, frame_bytes: int = FRAME_BYTES):
        self.fs, root = file_system(folder)
        self.fs.create_dir(root, recursive=True)
        self.name = f"{uuid.uuid4().hex}.warc.zst"
        self.out = self.fs.open_output_stream(f"{root}/{self.name}", compression=None)
        self.frame_bytes = frame_bytes
        self.coder = zstandard.ZstdCompressor(level=6)
        self.table: list[tuple[int, int]] = []
        self.held: list[bytes] = []
        self.size = self.written = 0

    def add(self, data: bytes) -> tuple[int, int]:
        """Frame and offset inside it of a record."""
        if self.held and self.size + len(data) > self.frame_bytes:
            self.flush()
        at = len(self.table), self.size
        self.held.append(data)
        self.size += len(data)
        return at

    def flush(self) -> None:
        if self.held:
            frame = self.coder.compress(b"".join(self.held))
            self.out.write(frame)
            self.table.append((len(frame), self.size))
            self.written += len(frame)
            self.held, self.size = [], 0

    def close(self) -> None:
        self.flush()
        body = b"".join(struct.pack("<II", *x) for x in self.table) + struct.pack("<IBI", len(self.table), 0, SEEKABLE_MAGIC)
        self.out.write(struct.pack("<II", SKIPPABLE_MAGIC, len(body)) + body)
        self.out.close()


class BundleReader:
    """Random access to the frames of a bundle."""

    def __init__(self, folder: str, name: str):
        fs, root = file_system(folder)
        self.file = fs.open_input_file(f"{root}/{name}")
        size = self.file.size()
        frames, _, magic = struct.unpack("<IBI", self.file.read_at(9, size - 9))
        if magic != SEEKABLE_MAGIC:
            raise ValueError(f"{name} has no seek table")
        entries = struct.iter_unpack("<II", self.file.read_at(8 * frames, size - 9 - 8 * frames))
        self.frames, at = [], 0
        for packed, plain in entries:
            self.frames.append((at, packed, plain))
            at += packed
        self.number, self.plain = -1, b""

    def record(self, frame: int, offset: int) -> bytes:
        """From a record's first byte to the end of its frame."""
        if frame != self.number:
            at, packed, plain = self.frames[frame]
            self.number, self.plain = frame, zstandard.decompress(self.file.read_at(packed, at), max_output_size=plain)
        return self.plain[offset:]

    def close(self) -> None:
        self.file.close()


INDEX_SQL = "page_id long, rid long, bundle string, frame int, offset long, length long"


def written(pages: DataFrame, folder: str, least: int = 0, page_id: str = "page_id", url: str = "url", html: str = "html", frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES) -> DataFrame:
    """Write a record for each page into ``folder`` and return the index: page_id, rid, bundle, frame, offset, length."""
    ship(pages.sparkSession)
    narrow = pages.select(F.col(page_id).cast("long").alias("page_id"), F.monotonically_increasing_id().alias("rid"), F.col(url).cast("string").alias("url"), F.coalesce(F.col(html), F.lit("")).alias("text"))
    narrow = materialise(narrow, "pages")
    keyed = narrow.select("page_id", "rid", F.unhex(F.sha1(F.col("text").cast("binary"))).alias("digest"), F.octet_length("text").alias("bytes")).where(F.col("bytes") >= least)
    keyed = materialise(keyed, "page_digests")
    head = F.min(F.struct(F.col("page_id").isNull().alias("none"), "page_id", "rid")).alias("head")
    heads = materialise(keyed.groupBy("digest", "bytes").agg(head, F.count("*").alias("n")).where("n > 1").drop("n"), "page_heads")
    again = keyed.join(heads, ["digest", "bytes"]).where("rid <> head.rid").select("rid", F.col("head.page_id").alias("to_page"), F.col("head.rid").alias("to_rid"))
    rows = narrow.join(materialise(again, "revisits"), "rid", "left").select("text", "page_id", "rid", "url", "to_page", "to_rid")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bundle = None
        for batch, texts in slices(batches):
            out = []
            for text, *row in zip(texts, *(batch.column(i).to_pylist() for i in range(1, 6)), strict=True):
                page, rid, link, to_page, to_rid = row
                bundle = bundle or BundleWriter(folder, frame_bytes)
                data = record(page, rid, link, text.encode("utf-8", "surrogatepass"), None if to_rid is None else (to_page, to_rid))
                out.append((page, rid, bundle.name, *bundle.add(data), len(data)))
                if bundle.written > bundle_bytes:
                    bundle.close()
                    bundle = None
            types = (pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=["page_id", "rid", "bundle", "frame", "offset", "length"])
        if bundle:
            bundle.close()

    return materialise(rows.mapInArrow(run, INDEX_SQL), "warc_index")


_READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, bundle string, frame int, offset long"


def read(index: DataFrame, folder: str) -> DataFrame:
    """Every record of an index, read from the bundles: its type, digest, payload size and what it refers to."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, name = None, None
        for batch in batches:
            out = []
            for page, bundle, frame, offset, length in zip(*(batch.column(c).to_pylist() for c in ("page_id", "bundle", "frame", "offset", "length")), strict=True):
                if bundle != name:
                    if reader:
                        reader.close()
                    reader, name = BundleReader(folder, bundle), bundle
                fields, http, payload = parse(reader.record(frame, offset)[:length])
                kind, digest = fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha1:")
                size = int(next(x for x in http.decode().split("\r\n") if x.startswith("Content-Length: "))[16:])
                if kind == "response" and (len(payload) != size or digest_of(payload) != digest):
                    raise ValueError(f"payload of page {page} differs from its digest")
                to = fields.get("WARC-Refers-To", "").removeprefix("<urn:page:").split(":")[0]
                own = fields["WARC-Record-ID"].removeprefix("<urn:page:").split(":")[0]
                out.append((None if own == "none" else int(own), size, digest, kind, int(to) if to and to != "none" else None, bundle, frame, offset))
            types = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int32(), pa.int64())
            names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "bundle", "frame", "offset"]
            columns = list(zip(*out, strict=True)) or [()] * len(types)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)
        if reader:
            reader.close()

    return index.mapInArrow(run, _READ)


def archived(pages: DataFrame, least: int = 0) -> DataFrame:
    """Write all pages into bundles of a new folder and read them back."""
    folder = new_path(pages.sparkSession, "warc")
    return read(written(pages, folder, least), folder)
