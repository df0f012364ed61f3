"""Token-id files of directly addressable codes.

An id is cut into chunks of fixed widths, lowest first. Level 0 holds the
first chunk of every id, level k the k-th chunk of the ids that need it. A
bitmap on each level says which ids go on; a rank directory (ones before every
512th bit) turns a position on one level into that on the next, so any token is
reached in a few steps with no block to decode. Widths (multiples of four bits) are chosen per file from
its own histogram of bit lengths.

File layout (little endian): magic DAC1, counts, level table, document table
(ids and starts), then per level the packed chunks, bitmap and rank directory.
Files stand in the shared folder; a table of their names says which belong.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_level_encoder, materialise, open_store, shared_dir, texts, tidy, tokenizer_path, write_file

MAGIC = b"DAC1"
RANK_BITS = 512
FILE_IDS = 2_000_000


def best_widths(ids: np.ndarray, most_levels: int = 3) -> list[int]:
    """Widths of least total size (chunks and continuation bits) for these ids."""
    lengths, low = np.zeros(33, dtype=np.int64), 0
    for bits in range(1, 33):  # ids below 2**bits that were not below the power before
        if low == len(ids):
            break
        below = int((ids < (1 << bits)).sum()) if bits < 32 else len(ids)
        lengths[bits], low = below - low, below
    top = -(-max(1, int(np.max(np.nonzero(lengths)[0], initial=1))) // 4) * 4
    lengths = np.concatenate((lengths, np.zeros(8, dtype=np.int64)))
    longer = lengths[::-1].cumsum()[::-1]  # longer[b]: ids of at least b bits
    best = None
    for levels in range(1, most_levels + 1):
        for cut in product(range(4, top + 1, 4), repeat=levels - 1):
            widths = [*cut, top - sum(cut)]  # multiples of four bits
            if widths[-1] < 1:
                continue
            cost, at = 0, 0
            for k, w in enumerate(widths):
                cost += int(longer[at + 1]) * (w + (k < levels - 1))
                at += w
            if best is None or cost < best[0]:
                best = (cost, widths)
    return best[1]


def _pack(values: np.ndarray, width: int) -> bytes:
    """Values of width bits (a multiple of four) one after the other, lowest four bits first."""
    n, each = len(values), width // 4
    fours = np.zeros(n * each + (n * each) % 2, dtype=np.uint8)
    for k in range(each):
        fours[k : n * each : each] = (values >> np.uint32(4 * k)) & np.uint32(15)
    return (fours[0::2] | (fours[1::2] << 4)).tobytes()


def _unpack(raw: np.ndarray, width: int, odd: int, count: int) -> np.ndarray:
    """count values of width bits from the first byte on, or from its upper half if odd."""
    if count <= 0:
        return np.zeros(0, dtype=np.uint32)
    each = width // 4
    fours = np.empty(2 * len(raw), dtype=np.uint8)
    fours[0::2], fours[1::2] = raw & 15, raw >> 4
    fours = fours[odd : odd + count * each]
    out = fours[0::each].astype(np.uint32)
    for k in range(1, each):
        out |= fours[k::each].astype(np.uint32) << np.uint32(4 * k)
    return out


def encode_file(doc_ids: list, lengths: list, ids: np.ndarray) -> bytes:
    """One file of whole documents. A null doc_id is stored as the least 64-bit value."""
    ids = ids.astype(np.uint32)
    widths = best_widths(ids)
    levels, rest = [], ids
    for k, w in enumerate(widths):
        chunk, rest_all = rest & np.uint32((1 << w) - 1), rest >> np.uint32(w)
        last = k == len(widths) - 1
        more = rest_all > 0
        bitmap = b"" if last else np.packbits(more, bitorder="little").tobytes()
        ones = np.zeros(0, dtype="<u4") if last else np.concatenate(([0], np.add.reduceat(more, np.arange(0, len(more), RANK_BITS)).cumsum()))[: -(-len(more) // RANK_BITS)].astype("<u4") if len(more) else np.zeros(0, dtype="<u4")
        levels.append((w, len(rest), _pack(chunk, w), bitmap, ones.tobytes()))
        rest = rest_all[more]
    keys = np.array([-(1 << 63) if d is None else d for d in doc_ids], dtype="<i8")
    starts = np.concatenate(([0], np.cumsum(lengths))).astype("<u8")
    head = struct.pack("<4sQQI", MAGIC, len(ids), len(doc_ids), len(levels))
    table = b"".join(struct.pack("<IQQQQ", w, n, len(c), len(b), len(r)) for w, n, c, b, r in levels)
    return head + table + keys.tobytes() + starts.tobytes() + b"".join(c + b + r for _, _, c, b, r in levels)


class AddressableFile:
    """Random access to the ids of one file: only the bytes that a request touches are read."""

    def __init__(self, read):
        """read(offset, size) -> bytes of the file."""
        self.read = read
        magic, self.n_ids, self.n_docs, levels = struct.unpack("<4sQQI", read(0, 24))
        if magic != MAGIC:
            raise ValueError("not a token-id file")
        table = read(24, 36 * levels)
        self.keys_at = 24 + 36 * levels
        self.starts_at = self.keys_at + 8 * self.n_docs
        at, self.levels = self.starts_at + 8 * (self.n_docs + 1), []
        for k in range(levels):
            w, n, c, b, r = struct.unpack_from("<IQQQQ", table, 36 * k)
            self.levels.append((w, n, at, at + c, at + c + b))  # width, ids, and where chunks, bitmap and ranks begin
            at += c + b + r

    @classmethod
    def of(cls, data: bytes):
        return cls(lambda offset, size: data[offset : offset + size])

    @classmethod
    def open(cls, uri: str):
        store, path = open_store(uri)
        file = store.open_input_file(path)
        return cls(lambda offset, size: file.read_at(size, offset))

    @property
    def doc_ids(self) -> np.ndarray:
        return np.frombuffer(self.read(self.keys_at, 8 * self.n_docs), dtype="<i8")

    @property
    def starts(self) -> np.ndarray:
        return np.frombuffer(self.read(self.starts_at, 8 * (self.n_docs + 1)), dtype="<u8")

    def _bits(self, level: int, first: int, last: int) -> np.ndarray:
        at = self.levels[level][3]
        raw = np.frombuffer(self.read(at + first // 8, (last + 7) // 8 - first // 8), dtype=np.uint8)
        return np.unpackbits(raw, bitorder="little")[first % 8 : first % 8 + last - first]

    def _rank(self, level: int, position: int) -> int:
        """Ones of the level's bitmap before position: a directory entry and the bits after it."""
        _, n, _, _, ranks = self.levels[level]
        if not n:
            return 0
        block = min(position, n - 1) // RANK_BITS
        (ones,) = struct.unpack("<I", self.read(ranks + 4 * block, 4))
        return ones + int(self._bits(level, block * RANK_BITS, position).sum())

    def slice(self, first: int, last: int) -> np.ndarray:
        """Ids of positions first..last-1; on each level these lie together."""
        spans, count = [], last - first
        for level, (w, _, chunks, _, _) in enumerate(self.levels):
            final = level == len(self.levels) - 1
            low, high = first * (w // 4) // 2, ((first + count) * (w // 4) + 1) // 2
            part = _unpack(np.frombuffer(self.read(chunks + low, high - low), dtype=np.uint8), w, first * (w // 4) % 2, count)
            more = None if final or not count else self._bits(level, first, first + count).astype(bool)
            spans.append((part, more, w))
            if final or not count:
                break
            first, count = self._rank(level, first), int(more.sum())
        value = np.zeros(0, dtype=np.uint32)
        for part, more, w in reversed(spans):
            if more is not None:
                part[more] |= value << np.uint32(w)
            value = part
        return value

    def __getitem__(self, position: int) -> int:
        return int(self.slice(position, position + 1)[0])

    def document(self, k: int) -> np.ndarray:
        first, last = struct.unpack("<QQ", self.read(self.starts_at + 8 * k, 16))
        return self.slice(first, last)

    def documents(self, ids_at_once: int = 1 << 21):
        """Ids of every document in turn, whole stretches of documents read together."""
        starts = self.starts.astype(np.int64)
        k = 0
        while k < self.n_docs:
            end = max(k + 1, int(np.searchsorted(starts, starts[k] + ids_at_once, side="right")) - 1)
            ids = self.slice(int(starts[k]), int(starts[end]))
            for d in range(k, end):
                yield ids[starts[d] - starts[k] : starts[d + 1] - starts[k]]
            k = end


FILES = "part int, path string, local_start long, n_ids long, n_docs long, n_bytes long"


def write_token_files(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", end_id: int = 0, file_ids: int = FILE_IDS) -> DataFrame:
    """Write files of whole documents in ascending doc_id order, nulls first, into the shared folder; the table of files."""
    path = tokenizer_path(tokenizer)
    folder = shared_dir(docs.sparkSession) + "/tokens"

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        part, encoder = TaskContext.get().partitionId(), byte_level_encoder(path)
        doc_ids, lengths, ids, held, done, number = [], [], [], 0, 0, 0

        def out():
            data = encode_file(doc_ids, lengths, np.concatenate(ids))
            name = f"{folder}/part-{part:06d}-{number:06d}-{uuid.uuid4().hex}.dac"
            write_file(name, data)
            return pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "path": [name], "local_start": pa.array([done], pa.int64()), "n_ids": pa.array([held], pa.int64()), "n_docs": pa.array([len(doc_ids)], pa.int64()), "n_bytes": pa.array([len(data)], pa.int64())})

        end = np.array([end_id], dtype=encoder.kind)
        for batch in batches:
            for doc_id, own in zip(batch["doc_id"].to_pylist(), encoder.encode_all(t.as_py() for t in batch["text"])):
                doc_ids.append(doc_id)
                ids += [own, end]
                lengths.append(len(own) + 1)
                held += len(own) + 1
                if held >= file_ids:
                    yield out()
                    done, number = done + held, number + 1
                    doc_ids, lengths, ids, held = [], [], [], 0
        if doc_ids:
            yield out()

    ordered = texts(docs).repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.col("text").asc_nulls_first())
    return materialise(ordered.mapInArrow(tidy(run), FILES), "token_files")


def read_token_files(files: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document of the files."""
    totals = {r["part"]: (r["n"], r["files"]) for r in files.groupBy("part").agg(F.sum("n_ids").alias("n"), F.count("*").alias("files")).collect()}  # a row per range partition
    base, before = {}, 0
    for part in sorted(totals):
        base[part], before = before, before + totals[part][0]

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for part, local, path in zip(batch["part"].to_pylist(), batch["local_start"].to_pylist(), batch["path"].to_pylist()):
                f = AddressableFile.open(path)
                crc = [zlib.crc32(ids.astype("<u4").tobytes()) for ids in f.documents()]
                starts, doc_ids = f.starts.astype(np.int64), f.doc_ids
                keys = pa.array(doc_ids.astype(np.int64), pa.int64(), mask=doc_ids == -(1 << 63))
                yield pa.RecordBatch.from_arrays([keys, pa.array(starts[:-1] + local + base[part]), pa.array(np.diff(starts)), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    spread = max(1, min(10_000, sum(n for _, n in totals.values())))
    return files.repartition(spread, "path").mapInArrow(tidy(run), "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_files(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json") -> DataFrame:
    """Write the files, read them back; null text counts as empty (its end id alone), repeated rows repeat.

    A null doc_id is stored as the least 64-bit value and comes back as null; that least value, as a doc_id, does too.
    """
    return read_token_files(write_token_files(docs, tokenizer))
