"""Ogg columns: a writer and a verifying reader of the Ogg page format, over binary columns.

Reading checks every page's checksum, joins packets from lacing values,
separates interleaved logical streams and turns granule positions into
timestamps. The query stores each text as 8-bit PCM packets in one logical
stream beside a second stream of one-second marks, in a table of media files,
and reads that table back.
"""

from __future__ import annotations

import struct
import zlib
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from .common import materialise, texts, tidy

RATE = 8000  # samples (bytes) a second
PACKET = 4000  # samples in a packet
PAGE_SEGMENTS = 255  # lacing values that fit one page
HEADER = b"PCM8\x00\x00\x00\x01"
MARKS = b"MARK\x00\x00\x00\x01"

_FLIP = bytes(int(f"{b:08b}"[::-1], 2) for b in range(256))


def page_crc(page: bytes) -> int:
    """The container's checksum (polynomial 0x04c11db7, most significant bit first, start 0), by way of the reflected one."""
    reflected = zlib.crc32(page.translate(_FLIP), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(reflected.to_bytes(4, "little").translate(_FLIP), "big")


@dataclass
class _Out:
    serial: int
    pages: int = 0
    lacing: bytearray = field(default_factory=bytearray)
    body: bytearray = field(default_factory=bytearray)
    granule: int = -1
    open_packet: bool = False


class OggWriter:
    """Pages of several logical streams, interleaved in the order in which they fill."""

    def __init__(self):
        self.out, self.streams = bytearray(), {}

    def begin(self, serial: int, packet: bytes) -> None:
        self.streams[serial] = _Out(serial)
        self.packet(serial, packet, 0)
        self.flush(serial)

    def packet(self, serial: int, data: bytes, granule: int) -> None:
        s = self.streams[serial]
        sizes, at = [255] * (len(data) // 255) + [len(data) % 255], 0
        for k, size in enumerate(sizes):
            if len(s.lacing) == PAGE_SEGMENTS:
                self._page(s, started=k > 0)
            s.lacing.append(size)
            s.body += data[at : at + size]
            at += size
        s.granule = granule

    def _page(self, s: _Out, started: bool = False, last: bool = False) -> None:
        flags = (1 if s.open_packet else 0) | (2 if s.pages == 0 else 0) | (4 if last else 0)
        head = struct.pack("<4sBBqIII", b"OggS", 0, flags, s.granule, s.serial, s.pages, 0) + bytes([len(s.lacing)]) + s.lacing
        page = bytearray(head + s.body)
        page[22:26] = page_crc(bytes(page)).to_bytes(4, "little")
        self.out += page
        s.pages += 1
        s.open_packet = started
        s.lacing, s.body, s.granule = bytearray(), bytearray(), -1

    def flush(self, serial: int) -> None:
        if self.streams[serial].lacing:
            self._page(self.streams[serial])

    def finish(self) -> bytes:
        for s in self.streams.values():
            self._page(s, last=True)
        return bytes(self.out)


class OggError(ValueError):
    pass


@dataclass
class LogicalStream:
    serial: int
    packets: list = field(default_factory=list)
    granules: list = field(default_factory=list)  # of the packet that ends there last on its page, else -1
    pages: int = 0
    ended: bool = False
    pending: bytearray = field(default_factory=bytearray)
    broken: bool = False

    def timestamps(self, rate: int) -> list[float]:
        """Seconds at the end of every packet that a granule position marks."""
        return [g / rate for g in self.granules if g >= 0]


def read_ogg(data: bytes) -> dict[int, LogicalStream]:
    """Every logical stream; raises OggError on a bad checksum, a gap in page numbers or a cut page."""
    streams: dict[int, LogicalStream] = {}
    view, at = memoryview(data), 0
    while at < len(data):
        if len(data) - at < 27 or data[at : at + 4] != b"OggS":
            raise OggError(f"no page at byte {at}")
        _, version, flags, granule, serial, number, crc = struct.unpack_from("<4sBBqIII", data, at)
        n = data[at + 26]
        lacing = data[at + 27 : at + 27 + n]
        start = at + 27 + n
        end = start + sum(lacing)
        if version or len(lacing) < n or end > len(data):
            raise OggError(f"cut or unknown page at byte {at}")
        if page_crc(b"".join((view[at : at + 22], b"\0\0\0\0", view[at + 26 : end]))) != crc:
            raise OggError(f"checksum of the page at byte {at}")
        if flags & 2:
            if serial in streams:
                raise OggError(f"stream {serial} begins twice")
            streams[serial] = LogicalStream(serial)
        s = streams.get(serial)
        if s is None or number != s.pages:
            raise OggError(f"page {number} of stream {serial} out of order")
        if bool(flags & 1) != s.broken:
            raise OggError(f"packet continuation of stream {serial}")
        s.pages += 1
        s.ended = bool(flags & 4)
        done_before, run = len(s.packets), start
        for size in lacing:
            s.pending += view[run : run + size]
            run += size
            if size < 255:
                s.packets.append(bytes(s.pending))
                s.granules.append(-1)
                s.pending.clear()
        s.broken = bool(lacing) and lacing[-1] == 255
        if len(s.packets) > done_before:
            s.granules[-1] = granule
        at = end
    if any(s.broken or not s.ended for s in streams.values()):
        raise OggError("a stream has no end")
    return streams


def to_ogg(payload: bytes, rate: int = RATE, packet: int = PACKET) -> bytes:
    """8-bit samples as packets of one stream, with a second stream that marks every started second."""
    crc = zlib.crc32(payload)
    audio, marks = crc, crc ^ 1
    w = OggWriter()
    w.begin(audio, HEADER + struct.pack("<I", rate))
    w.begin(marks, MARKS)
    second = 0
    for at in range(0, len(payload), packet):
        part = payload[at : at + packet]
        w.packet(audio, part, at + len(part))
        while second * rate < at + len(part):
            w.packet(marks, struct.pack("<Q", second), second)
            second += 1
            if second % 64 == 0:
                w.flush(marks)
    return w.finish()


def from_ogg(media: bytes) -> tuple[bytes, dict]:
    """The samples read back and what the streams say about them."""
    audio = marks = None
    for s in read_ogg(media).values():
        if s.packets[0].startswith(HEADER):
            audio = s
        elif s.packets[0].startswith(MARKS):
            marks = s
    if audio is None:
        raise OggError("no sample stream")
    (rate,) = struct.unpack_from("<I", audio.packets[0], len(HEADER))
    times = audio.timestamps(rate)
    return b"".join(audio.packets[1:]), {"rate": rate, "pages": audio.pages, "packets": len(audio.packets) - 1, "duration": times[-1] if times else 0.0, "marks": len(marks.packets) - 1 if marks else 0}


def pad(data: bytes, unit: int = 64) -> bytes:
    return data + bytes(-len(data) % unit or (unit if not data else 0))


MEDIA = "doc_id long, n_bytes long, media binary"
COLUMNS = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, duration_s double, peak int, mean double"


def write_media(docs: DataFrame) -> DataFrame:
    """Table (doc_id, n_bytes of the text, media) in the shared folder: every text stored as an Ogg file in a binary column."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            ids, sizes, media, held = [], [], [], 0
            out = lambda: pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])  # noqa: E731, B023
            for doc_id, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                raw = (text.as_py() or "").encode()
                ids.append(doc_id)
                sizes.append(len(raw))
                media.append(to_ogg(pad(raw)))
                held += len(media[-1])
                if held > 1 << 24:
                    yield out()
                    ids, sizes, media, held = [], [], [], 0
            yield out()

    return materialise(texts(docs).mapInArrow(tidy(run), MEDIA), "media", compression="zstd")


def read_media(media: DataFrame) -> DataFrame:
    """COLUMNS of every row of a media table: what the stored bytes hold, pages and checksums verified."""

    def run(batches):
        import hashlib

        import numpy as np
        import pyarrow as pa

        for batch in batches:
            rows = []
            for doc_id, n_bytes, data in zip(batch["doc_id"].to_pylist(), batch["n_bytes"].to_pylist(), batch["media"]):
                data = data.as_py()
                back, info = from_ogg(data)
                samples = np.frombuffer(back, dtype=np.uint8)
                peak, mean = int(samples.max()), float(samples.mean())
                feature = f"rate={info['rate']};pages={info['pages']};packets={info['packets']};marks={info['marks']};duration={info['duration']:.6f};peak={peak};mean={mean:.6f}"
                rows.append((doc_id, n_bytes, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-64:]), len(data), hashlib.sha256(data).hexdigest(), feature, info["duration"], peak, mean))
            names = [c.split()[0] for c in COLUMNS.split(", ")]
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.float64(), pa.int32(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [()] * len(kinds), kinds)], names=names)

    return media.mapInArrow(tidy(run), COLUMNS)


def ogg_media(docs: DataFrame) -> DataFrame:
    """Write the media column, read it back: one row per row of docs.

    Null text counts as empty; an empty payload is 64 zero bytes; repeated rows repeat; a null doc_id stays null.
    """
    return read_media(write_media(docs))
