"""Dictionary-compressed WARC archives: writing, and reading them back.

Each archive is one file: a skippable frame that holds a Zstandard dictionary, then one frame per record, so that any
record can be read by its offset. The dictionary is trained on the first records of the archive itself, up to
``SAMPLE_BYTES``; with too few of them the frame is left out. Of records with equal payloads the one with the smallest page id
is written as response, the others as revisit records that name it. Archives go through the file system of
the output URI and are written under their final name only when complete. A task writes its records in the order of page id, URL and
digest, whatever the order in which a shuffle delivers them, so a task that runs twice leaves the same files.

Cases: a null payload is empty; a null URL is an empty target URI, and control characters and blanks in URLs are percent-encoded;
payloads of any size are one record; those smaller than ``revisit_from`` bytes are all responses; rows that repeat the page id of the response are responses
too; a null page id is never a response that others revisit, unless all rows with that payload have none; an empty table
gives no archives and no rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct
import uuid

import pyarrow as pa
import pyarrow.fs as pafs
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import scratch_dir, stored

# The magic numbers of the dictionary's skippable frame and of a bare Zstandard dictionary.
DICTIONARY_MAGIC = 0x184D2A5D
DICTIONARY_BYTES = 64 << 10
SAMPLE_BYTES = 4 << 20
SAMPLE_RECORD = 64 << 10
LEVEL = 6
ARCHIVE_BYTES = 64 << 20
DATE = "2024-01-01T00:00:00Z"
_UNSAFE = re.compile(r"[\x00-\x20\x7f-\x9f]")


def _open(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (pafs.LocalFileSystem(), uri)


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None, salt: str = "") -> str:
    """A UUID that holds the page id in its last 64 bits (variant bits moved into the first half); a null id gets one of its salt."""
    if page_id is None:
        return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, salt)}>"
    low = page_id & ((1 << 64) - 1)
    text = f"{0xA0000000 | (low >> 62):08x}-0000-8000-{0x8000 | (low >> 48 & 0x3FFF):04x}-{low & ((1 << 48) - 1):012x}"
    return f"<urn:uuid:{text}>"


def page_of(value: str) -> int | None:
    """The page id in a record id, null if it holds none."""
    m = re.fullmatch(r"<urn:uuid:a000000([0-3])-0000-8000-([0-9a-f]{4})-([0-9a-f]{12})>", value)
    if not m:
        return None
    low = int(m[1]) << 62 | (int(m[2], 16) & 0x3FFF) << 48 | int(m[3], 16)
    return low - (1 << 64) if low >> 63 else low


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    target = _UNSAFE.sub(lambda m: "".join(f"%{b:02X}" for b in m[0].encode("utf-8", "surrogatepass")), url or "")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_id(page_id, digest + target)}", f"WARC-Date: {DATE}", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{digest}"]
    if revisit:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(refers_to, digest)}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(lines).encode() + block + b"\r\n\r\n"


class ArchiveWriter:
    """One archive file. Records wait until the dictionary's sample is full; ``close`` moves the file to its name."""

    def __init__(self, folder: str, name: str):
        self.fs, root = _open(folder)
        self.path, self.part = f"{root}/{name}", f"{root}/.{name}.{uuid.uuid4().hex}"
        self.out = self.fs.open_output_stream(self.part, compression=None)
        self.waiting, self.sampled, self.squeeze = [], 0, None
        self.bytes = self.raw = self.records = 0

    def _begin(self) -> None:
        samples = [r[:SAMPLE_RECORD] for r in self.waiting]
        trained = None
        if len(samples) >= 8 and sum(map(len, samples)) >= 8 * DICTIONARY_BYTES // 4:
            try:
                trained = zstandard.train_dictionary(min(DICTIONARY_BYTES, sum(map(len, samples)) // 8), samples, level=LEVEL)
            except zstandard.ZstdError:  # samples too much alike to train on
                trained = None
        if trained is not None:
            raw = trained.as_bytes()
            self._put(struct.pack("<II", DICTIONARY_MAGIC, len(raw)) + raw)
        self.squeeze = zstandard.ZstdCompressor(level=LEVEL, dict_data=trained, write_content_size=True, write_checksum=True)
        for r in self.waiting:
            self._put(self.squeeze.compress(r))
        self.waiting = []

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.bytes += len(data)

    def add(self, data: bytes) -> None:
        self.records += 1
        self.raw += len(data)
        if self.squeeze:
            self._put(self.squeeze.compress(data))
            return
        self.waiting.append(data)
        self.sampled += len(data)
        if self.sampled >= SAMPLE_BYTES:
            self._begin()

    def close(self) -> None:
        if not self.squeeze:
            self._begin()
        self.out.close()
        self.fs.move(self.part, self.path)


def read_archive(uri: str, chunk: int = 1 << 20):
    """Yields (offset, headers, block) of each record; the file is streamed, one record in memory at a time."""
    fs, path = _open(uri)
    with fs.open_input_stream(path, compression=None) as raw:
        held, at, ended = raw.read(chunk), 0, False

        def more() -> bool:
            nonlocal held, ended
            got = b"" if ended else raw.read(chunk)
            ended = not got
            held += got
            return bool(got)

        trained = None
        while len(held) < 8 and more():
            pass
        if len(held) >= 8 and struct.unpack("<I", held[:4])[0] == DICTIONARY_MAGIC:
            size = struct.unpack("<I", held[4:8])[0]
            while len(held) < 8 + size and more():
                pass
            body = held[8 : 8 + size]
            if body[:4] == b"\x28\xb5\x2f\xfd":  # the dictionary may itself be a frame
                body = zstandard.ZstdDecompressor().decompress(body)
            trained, held, at = zstandard.ZstdCompressionDict(body), held[8 + size :], 8 + size
        open_frame = zstandard.ZstdDecompressor(dict_data=trained)
        while held or more():
            frame, parts, fed = open_frame.decompressobj(), [], 0
            while not frame.eof:
                if not held and not more():
                    raise ValueError(f"{uri}: a record ends early")
                parts.append(frame.decompress(held))
                fed += len(held)
                held = b""
            held = frame.unused_data
            fed -= len(held)
            data = b"".join(parts)
            head, _, rest = data.partition(b"\r\n\r\n")
            fields = dict(line.split(": ", 1) for line in head.decode("utf-8", "replace").split("\r\n")[1:])
            yield at, fields, rest[: int(fields["Content-Length"])]
            at += fed


def roles(pages: DataFrame, revisit_from: int = 0) -> DataFrame:
    """(page_id, url, html, digest, refers_to): refers_to is the response's page id where the row is a revisit."""

    def add(batches):
        for batch in batches:
            payloads = [(h or "").encode("utf-8", "surrogatepass") for h in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([digest_of(p) for p in payloads]), pa.array([len(p) for p in payloads], pa.int64())], ["page_id", "url", "html", "digest", "size"])

    told = stored(pages.mapInArrow(add, "page_id long, url string, html string, digest string, size long"), "told")  # each payload is hashed once
    least = stored(told.select("digest", "size", "page_id").groupBy("digest", "size").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where(F.col("n") > 1), "first")
    least = least.where(F.col("size") >= revisit_from).select(F.col("digest").alias("d"), "first")
    return told.join(least, F.col("digest") == F.col("d"), "left").select("page_id", "url", "html", "digest", F.when(~F.col("page_id").eqNullSafe(F.col("first")), F.col("first")).alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, revisit_from: int = 0, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Writes ``pages`` (page_id, url, html) under ``folder`` and returns its archives: (path, records, raw_bytes, bytes)."""
    rows = roles(pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string")), revisit_from)

    def write(batches):
        part, no, out, done = TaskContext.get().partitionId(), 0, None, []

        def close():
            nonlocal out, no
            out.close()
            done.append((f"{folder}/{name}", out.records, out.raw, out.bytes))
            out, no = None, no + 1

        for batch in batches:
            for page, url, html, digest, refers in zip(*(c.to_pylist() for c in batch.columns)):
                if out is None:
                    name = f"part-{part:05d}-{no:04d}.warc.zst"
                    out = ArchiveWriter(folder, name)
                out.add(record(page, url, (html or "").encode("utf-8", "surrogatepass"), digest, refers, refers is not None))
                if out.raw >= archive_bytes:
                    close()
        if out is not None:
            close()
        cols = list(zip(*done)) if done else [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.int64(), pa.int64(), pa.int64()))], ["path", "records", "raw_bytes", "bytes"])

    fs, root = _open(folder)
    fs.create_dir(root, recursive=True)
    rows = rows.sortWithinPartitions("page_id", "url", "digest")  # a second attempt at a task writes the same files
    return stored(rows.mapInArrow(write, "path string, records long, raw_bytes long, bytes long"), "archives")


def read_archives(archives: DataFrame) -> DataFrame:
    """(page_id, url, payload_bytes, payload_digest, record_type, refers_to, offset, path, intact): one row per record of the files named in ``path``.

    ``intact``: a response's payload has the digest and size that its headers say.
    """
    many = max(1, min(archives.count(), 10_000))

    def read(batches):
        for batch in batches:
            for path in batch.column(0).to_pylist():
                rows = []
                for at, head, block in read_archive(path):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    said = int(re.search(rb"(?im)^content-length: *(\d+)", http)[1])
                    digest, kind = head["WARC-Payload-Digest"].removeprefix("sha1:"), head["WARC-Type"]
                    intact = len(payload) == said and digest_of(payload) == digest if kind == "response" else not payload
                    refers = page_of(head["WARC-Refers-To"]) if kind == "revisit" else None
                    rows.append((page_of(head["WARC-Record-ID"]), head["WARC-Target-URI"], said, digest, kind, refers, at, path, intact))
                cols = list(zip(*rows)) if rows else [()] * 9
                kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.bool_())
                names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "offset", "path", "intact"]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names)

    schema = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, offset long, path string, intact boolean"
    return archives.select("path").repartition(many).mapInArrow(read, schema)


def op6_warc(spark, sf_dir: str) -> DataFrame:
    folder = f"{scratch_dir(spark)}/segspark-warc-{uuid.uuid4().hex}"
    archives = write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet"), folder)
    found = read_archives(archives)
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "intact")
