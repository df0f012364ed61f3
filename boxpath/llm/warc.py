"""Seekable Zstandard bundles of WARC records.

Records are grouped into independent frames; a skippable frame at the end of
each bundle holds the seek table (compressed and raw size of every frame), and
an index maps a record's id to (frame, offset within the frame), so one record
is read by decompressing one frame. Payloads that occur again become revisit
records of the one with the smallest id.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, open_store, shared_dir, tidy, write_file

#: Fixed values of the seekable format: skippable frame, footer mark.
SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
FRAME_BYTES = 256 * 1024
BUNDLE_BYTES = 32 * 1024 * 1024
LEAST_REVISIT = 100


def record(kind: str, record_id: str, uri: str, digest: str, payload: bytes, refers_to: str | None = None) -> bytes:
    """One WARC 1.1 record; a revisit keeps the HTTP head (with the full length) and leaves the payload out."""
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    if kind == "response":
        block += payload
    head = [("WARC-Type", kind), ("WARC-Record-ID", f"<urn:record:{record_id}>"), ("WARC-Date", "1970-01-01T00:00:00Z"), ("WARC-Target-URI", uri), ("WARC-Payload-Digest", f"sha256:{digest}")]
    if refers_to is not None:
        head += [("WARC-Profile", PROFILE), ("WARC-Refers-To", f"<urn:record:{refers_to}>")]
    head += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n"


@dataclass
class Record:
    headers: dict[str, str]
    http: dict[str, str]
    payload: bytes


def parse_record(data: bytes, at: int = 0) -> tuple[Record, int]:
    """The record that begins at a byte, and where the next one begins."""
    end = data.index(b"\r\n\r\n", at)
    lines = data[at:end].decode().split("\r\n")
    if lines[0] != "WARC/1.1":
        raise ValueError("no record here")
    headers = dict(x.split(": ", 1) for x in lines[1:])
    block = data[end + 4 : end + 4 + int(headers["Content-Length"])]
    split = block.index(b"\r\n\r\n")
    http = dict(x.split(": ", 1) for x in block[:split].decode().split("\r\n")[1:])
    return Record(headers, http, block[split + 4 :]), end + 4 + len(block) + 4


class BundleWriter:
    """Frames, seek table and index of one bundle."""

    def __init__(self, level: int = 3, frame_bytes: int = FRAME_BYTES):
        import zstandard

        self.compressor = zstandard.ZstdCompressor(level=level, write_checksum=True)
        self.frame_bytes, self.out, self.table, self.index, self.open = frame_bytes, bytearray(), [], [], bytearray()

    def add(self, record_id: int, data: bytes) -> None:
        if self.open and len(self.open) + len(data) > self.frame_bytes:
            self._close()
        self.index.append((record_id, len(self.table), len(self.open)))
        self.open += data

    def _close(self) -> None:
        if self.open:
            frame = self.compressor.compress(bytes(self.open))
            self.out += frame
            self.table.append((len(frame), len(self.open)))
            self.open = bytearray()

    def finish(self) -> tuple[bytes, list[tuple[int, int, int]]]:
        self._close()
        body = b"".join(struct.pack("<II", *x) for x in self.table) + struct.pack("<IBI", len(self.table), 0, SEEKABLE)
        return bytes(self.out + struct.pack("<II", SKIPPABLE, len(body)) + body), self.index


class Bundle:
    """Random access to one bundle by way of its seek table: only the table and the frames asked for are read."""

    def __init__(self, read, size: int):
        """read(offset, size) -> bytes of the file."""
        frames, descriptor, mark = struct.unpack("<IBI", read(size - 9, 9))
        if mark != SEEKABLE or descriptor:
            raise ValueError("no seek table")
        at = size - 9 - 8 * frames
        foot = read(at - 8, 8 + 8 * frames)
        if struct.unpack_from("<II", foot) != (SKIPPABLE, 8 * frames + 9):
            raise ValueError("broken seek table")
        self.read, self.frames, start = read, [], 0
        for k in range(frames):
            packed, raw = struct.unpack_from("<II", foot, 8 + 8 * k)
            self.frames.append((start, packed, raw))
            start += packed

    @classmethod
    def of(cls, data: bytes):
        return cls(lambda offset, size: data[offset : offset + size], len(data))

    @classmethod
    def open(cls, uri: str):
        store, path = open_store(uri)
        file = store.open_input_file(path)
        return cls(lambda offset, size: file.read_at(size, offset), file.size())

    def frame(self, k: int) -> bytes:
        import zstandard

        start, packed, raw = self.frames[k]
        return zstandard.ZstdDecompressor().decompress(self.read(start, packed), max_output_size=raw)

    def record(self, frame: int, offset: int) -> Record:
        return parse_record(self.frame(frame), offset)[0]


BUNDLES = "path string, frames int, records long, n_bytes long, ids array<long>, frame array<int>, offset array<int>"


def write_bundles(pages: DataFrame) -> DataFrame:
    """Write bundles, files in the shared folder, and return their table (one row each, with its index) of page_id, url, html; null html counts as empty."""
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    own = own.withColumn("digest", F.when(F.octet_length("html") >= LEAST_REVISIT, F.sha2(F.col("html").cast("binary"), 256)))
    long_ = own.where("digest is not null").select("page_id", "digest")
    first = long_.groupBy("digest").agg(F.min("page_id").alias("refers_to"), F.max("page_id").alias("last")).where("last > refers_to")
    again = long_.join(first, "digest").where("page_id > refers_to").select("page_id", "digest", "refers_to").distinct()
    rows = own.join(again, ["page_id", "digest"], "left").drop("digest")
    folder = shared_dir(pages.sparkSession) + "/warc"

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        part, number = TaskContext.get().partitionId(), 0
        writer, held = BundleWriter(), 0

        def out():
            data, index = writer.finish()
            ids, frames, offsets = zip(*index)
            path = f"{folder}/pages-{part:06d}-{number:05d}-{uuid.uuid4().hex}.warc.zst"
            write_file(path, data)
            return pa.RecordBatch.from_arrays(
                [pa.array([path]), pa.array([len(writer.table)], pa.int32()), pa.array([len(ids)], pa.int64()), pa.array([len(data)], pa.int64()), pa.array([list(ids)], pa.list_(pa.int64())), pa.array([list(frames)], pa.list_(pa.int32())), pa.array([list(offsets)], pa.list_(pa.int32()))],
                names=["path", "frames", "records", "n_bytes", "ids", "frame", "offset"],
            )

        for batch in batches:
            for page_id, url, html, refers in zip(batch["page_id"].to_pylist(), batch["url"].to_pylist(), batch["html"], batch["refers_to"].to_pylist()):
                payload = html.as_py().encode()
                uri = "".join(c for c in (url or "urn:unknown") if c.isprintable() and c != " ")
                data = record("response" if refers is None else "revisit", "null" if page_id is None else str(page_id), uri, hashlib.sha256(payload).hexdigest(), payload, None if refers is None else str(refers))
                writer.add(page_id, data)
                held += len(data)
                if held >= BUNDLE_BYTES:
                    yield out()
                    number, held, writer = number + 1, 0, BundleWriter()
        if held:
            yield out()

    return materialise(rows.mapInArrow(tidy(run), BUNDLES), "bundles")


def read_bundles(bundles: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every record, found through index and seek table."""

    def number(x):
        x = x.strip("<>").removeprefix("urn:record:")
        return None if x == "null" else int(x)

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for path, frames, offsets in zip(batch["path"].to_pylist(), batch["frame"].to_pylist(), batch["offset"].to_pylist()):
                bundle, rows, at, raw = Bundle.open(path), [], -1, b""
                for frame, offset in zip(frames, offsets):
                    if frame != at:
                        at, raw = frame, bundle.frame(frame)
                    r, _ = parse_record(raw, offset)
                    digest, kind = r.headers["WARC-Payload-Digest"].removeprefix("sha256:"), r.headers["WARC-Type"]
                    if kind == "response" and hashlib.sha256(r.payload).hexdigest() != digest:
                        raise ValueError(f"digest of record {r.headers['WARC-Record-ID']}")
                    refers = r.headers.get("WARC-Refers-To")
                    rows.append((number(r.headers["WARC-Record-ID"]), int(r.http["Content-Length"]), digest, kind, None if refers is None else number(refers)))
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    return bundles.select("path", "frame", "offset").repartition(max(1, min(10_000, bundles.count())), "path").mapInArrow(tidy(run), "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def warc_bundles(pages: DataFrame) -> DataFrame:
    """Write the bundles and read them back. Repeated rows are records each; a null page_id is a response that nothing refers to."""
    return read_bundles(write_bundles(pages))
