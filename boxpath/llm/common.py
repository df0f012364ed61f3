"""What the operators of this subpackage share: shared storage, worker state, hashing and tokenizers."""

from __future__ import annotations

import contextlib
import re
import sys
import tempfile
import threading
import time
import types
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

M64 = (1 << 64) - 1


def shared_dir(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir; a local one where that setting is absent and Spark runs in one process (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = tempfile.gettempdir() + "/boxpath-shared"
    return f"{base.rstrip('/')}/boxpath-{uuid.uuid4().hex}"


#: A setting of SQL (not one fixed at start) by which Spark deletes a query's shuffle files when the query has ended.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


#: Seconds between two collections on the executors.
SETTLE_S = 12
_settled: dict = {}


def settle(spark: SparkSession, every: float = SETTLE_S) -> None:
    """Executors collect their garbage, if the last time is some seconds ago, and so give heap and unused generated classes back.

    A heap grows to its limit as long as the code of many short jobs leaves garbage, while direct buffers, classes and
    compiled code come on top of it; a long job of many rounds goes beyond the memory of its container so.
    """
    app, now = spark.sparkContext.applicationId, time.monotonic()
    if now - _settled.setdefault(app, now) < every:
        return
    n = 2 * spark.sparkContext.defaultParallelism  # more tasks than cores: each executor gets some
    spark.range(0, n, 1, n).select(F.reflect(F.lit("java.lang.System"), F.lit("gc")).alias("done")).write.format("noop").mode("overwrite").save()
    _settled[app] = time.monotonic()


def materialise(df: DataFrame, name: str, compression: str = "snappy") -> DataFrame:
    """Write df as a table in the shared folder and read it again: cuts lineage, survives lost executors, and frees the shuffle files behind it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}"
    small_batches(spark)
    settle(spark)
    if (held := _scratch.get(threading.get_ident())) is not None:
        held.append(path)
    with cleanup(spark):
        df.write.parquet(path, compression=compression)
    return spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def cleanup(spark: SparkSession):
    """Queries that end inside leave no shuffle files."""
    before = spark.conf.get(CLEANUP)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)


#: Thread -> paths that its innermost open scratch() has so far.
_scratch: dict = {}


@contextlib.contextmanager
def scratch(spark: SparkSession):
    """Tables that materialise writes inside are deleted at the end. Yields a function that writes a table which stays."""
    me, paths = threading.get_ident(), []
    around = _scratch.get(me)

    def keep(df: DataFrame, name: str) -> DataFrame:
        _scratch[me] = around
        try:
            return materialise(df, name)
        finally:
            _scratch[me] = paths

    _scratch[me] = paths
    try:
        yield keep
    finally:
        _scratch[me] = around
        for path in paths:
            _delete(spark, path)


def _delete(spark: SparkSession, path: str) -> None:
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def discard(*tables: DataFrame) -> None:
    """Delete tables that materialise wrote, once nothing reads them any more."""
    for t in tables:
        if files := t.inputFiles():
            _delete(t.sparkSession, files[0].rpartition("/")[0])


def open_store(uri: str):
    """File system and path of a folder or file in the shared store (a local path, or any scheme that pyarrow.fs knows)."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def write_file(uri: str, data: bytes) -> None:
    """One whole file. Each try of a task writes under a name of its own; only names that a committed table holds count."""
    store, path = open_store(uri)
    store.create_dir(path.rpartition("/")[0], recursive=True)
    with store.open_output_stream(path, compression=None) as out:
        out.write(data)


#: Rows of an Arrow batch between Spark and its workers: texts are long, and a batch stands in memory several times.
BATCH_ROWS = 2000


def small_batches(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def texts(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Only the two columns that the operators read, under fixed names, whatever else the table holds."""
    small_batches(docs.sparkSession)
    return docs.select(F.col(f"`{key}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text"))


STATE = "_boxpath_worker_state"


def worker_state(name: str, make):
    """State of one Python worker process that outlives a task (tokenizers, caches), until a task of another operator begins there."""
    holder = sys.modules.setdefault(STATE, types.ModuleType(STATE))
    if name not in holder.__dict__:
        holder.__dict__[name] = make()
    return holder.__dict__[name]


def give_back() -> None:
    """This process's free memory goes back to the system."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(run):
    """run, in a process that keeps no state of other operators' tasks and gives its free memory back when a task ends: workers stay, and their memory counts."""
    owner = run.__module__

    def wrapped(batches):
        import gc

        if worker_state("owner", lambda: owner) != owner:
            sys.modules.pop(STATE)
            gc.collect()
            give_back()
            worker_state("owner", lambda: owner)
        yield from run(batches)
        give_back()

    return wrapped


# ---------------------------------------------------------------- hashing


class WordHashes(dict):
    """bytes of a word -> 64-bit hash, remembered; emptied when full, so its memory is bounded."""

    def __init__(self, capacity: int = 400_000):
        super().__init__()
        self.capacity = capacity

    def __missing__(self, word):
        import xxhash

        if len(self) >= self.capacity:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value

    def of(self, words) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), dtype=np.uint64, count=len(words))


def mix64(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every bit of a 64-bit value."""
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0x9E3779B97F4A7C15)
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def _powers(base: int, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64, up to a length; kept by the worker and grown when needed."""
    kept = worker_state(f"powers of {base}", dict)
    if len(kept.get("up", ())) < length:
        n = 1 << max(16, (length - 1).bit_length())
        for name, b in (("up", base), ("down", pow(base, -1, 1 << 64))):
            p = np.full(n, b, dtype=np.uint64)
            p[0] = 1
            kept[name] = np.cumprod(p, dtype=np.uint64)
    return kept["up"][:length], kept["down"][:length]


def _spans(values: np.ndarray, first: np.ndarray, end: np.ndarray, base: int) -> np.ndarray:
    """Polynomial hash of every span values[first:end], from one running sum (arithmetic modulo 2**64)."""
    up, down = _powers(base, len(values) + 1)
    total = np.zeros(len(values) + 1, dtype=np.uint64)
    np.cumsum(values * up[: len(values)], out=total[1:])
    return mix64((total[end] - total[first]) * down[first])


def word_hashes(data: bytes, slab: int = 1 << 22) -> np.ndarray:
    """A 64-bit hash of every word of UTF-8 text: runs of bytes other than blank and 9 to 13. Long texts are read in slabs cut at white space."""
    tables = worker_state("byte tables", dict)
    if not tables:
        tables["value"] = np.random.default_rng(20).integers(1, 1 << 63, 256, dtype=np.uint64)
        tables["blank"] = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
    out, at = [], 0
    while at < len(data):
        end = min(len(data), at + slab)
        if end < len(data):
            cut = max(data.rfind(c, at, end) for c in (b" ", b"\n", b"\t", b"\r", b"\x0b", b"\x0c"))
            while cut <= at and end < len(data):  # a word longer than the slab
                end = min(len(data), end + slab)
                cut = max(data.rfind(c, at, end) for c in (b" ", b"\n", b"\t", b"\r", b"\x0b", b"\x0c"))
            end = end if end == len(data) else cut + 1
        b = np.frombuffer(data, dtype=np.uint8, count=end - at, offset=at)
        blank = np.ones(len(b) + 2, dtype=bool)
        blank[1:-1] = tables["blank"][b]
        edges = np.flatnonzero(blank[1:] != blank[:-1])
        out.append(_spans(tables["value"][b], edges[0::2], edges[1::2], 0xD1342543DE82EF95))
        at = end
    return out[0] if len(out) == 1 else np.concatenate(out) if out else np.zeros(0, dtype=np.uint64)


def window_hashes(words: np.ndarray, width: int) -> np.ndarray:
    """A 64-bit hash of every run of width word hashes; the whole sequence as one where it is shorter."""
    n = len(words)
    if n == 0:
        return np.zeros(0, dtype=np.uint64)
    width = min(width, n)
    first = np.arange(n - width + 1)
    return _spans(words, first, first + width, 0x9E3779B97F4A7C15) + np.uint64(width)


def signed(h: np.ndarray) -> np.ndarray:
    return h.astype(np.uint64).view(np.int64)


def grouped(batches, key: str):
    """Arrow tables made of whole groups of equal neighbours in a column, from batches that may cut groups; holds one group and one batch."""
    import pyarrow as pa

    held: list = []
    for batch in batches:
        if not batch.num_rows:
            continue
        k = batch[key].to_numpy()
        cut = int(np.argmax(k[::-1] != k[-1])) if k[0] != k[-1] else batch.num_rows  # rows of the last group
        first = batch.num_rows - cut
        if held and held[-1][key][held[-1].num_rows - 1].as_py() != k[0]:
            yield pa.Table.from_batches(held)
            held = []
        if first:
            yield pa.Table.from_batches([*held, batch.slice(0, first)])
            held = []
        held.append(batch.slice(first))
    if held:
        yield pa.Table.from_batches(held)


class BitFilter:
    """Membership bitmap of hashed values, of a fixed size; answers "maybe" or "no"."""

    def __init__(self, bits: np.ndarray):
        self.bits, self.mask = bits, np.uint64(len(bits) * 64 - 1)

    def maybe(self, h: np.ndarray) -> np.ndarray:
        slot = h.astype(np.uint64) & self.mask
        return (self.bits[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63))) & np.uint64(1) != 0


def bit_filter(hashes: DataFrame, column: str, log2_bits: int = 27) -> np.ndarray:
    """Bitmap (2**log2_bits bits: the bound of what reaches the driver and the workers) of a column of 64-bit hashes."""
    slot = F.col(column).bitwiseAND(F.lit((1 << log2_bits) - 1))
    words = hashes.select(F.shiftright(slot, 6).cast("int").alias("w"), F.expr(f"shiftleft(1L, cast({column} & 63 as int))").alias("b")).groupBy("w")
    with cleanup(hashes.sparkSession):
        rows = words.agg(F.bit_or("b").alias("b")).toArrow()
    bits = np.zeros(1 << (log2_bits - 6), dtype=np.uint64)
    bits[rows["w"].to_numpy()] = rows["b"].to_numpy().view(np.uint64)
    return bits


# ---------------------------------------------------------------- tokenizers


def tokenizer_path(name: str) -> str:
    from boxpath import _tokenizer_assets

    return _tokenizer_assets.path(name)


def open_tokenizer(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return worker_state(f"tokenizer:{path}", lambda: Tokenizer.from_file(path))


class ByteLevelEncoder:
    """Whole-text ids of a byte-level BPE file, equal to the library's encode().

    The pre-tokenizer never joins across a single blank or line feed that has
    no other white space beside it, so a text is cut there and every distinct
    chunk is encoded by the library once per worker (two generations of known
    chunks bound the memory). Texts with runs of white space, and texts that
    hold an added token's string, go to the library whole.
    """

    RUNS = re.compile(r"\s[ \n]|[ \n]\s")

    def __init__(self, path: str, capacity: int = 400_000):
        self.tokenizer = open_tokenizer(path)
        self.kind = "<u2" if self.tokenizer.get_vocab_size() <= 65_536 else "<u4"
        self.feed = self.tokenizer.encode("\n", add_special_tokens=False).ids[0]
        self.specials = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.capacity, self.young, self.old = capacity, {}, {}
        self.marks = {c: self._whole(c) for c in ".,;:!?"}

    def _bytes(self, ids) -> bytes:
        return np.array(ids, dtype=self.kind).tobytes()

    def _whole(self, text: str) -> bytes:
        return self._bytes(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def _learn(self, chunks: set) -> None:
        """Make every chunk, none of which young has, known to it. A chunk follows a blank, or holds the line feed it begins with."""
        plain, lines, ended, old, young = set(), [], [], self.old.get, self.young
        for c in chunks:
            if (v := old(c)) is not None:
                young[c] = v
            elif c[:1] == "\n":
                lines.append(c)
            elif c[-1:] in self.marks and c[:-1].isalpha():  # letters, then a mark: always pieces of their own
                ended.append(c)
                if c[:-1] not in young:
                    plain.add(c[:-1])
            else:
                plain.add(c)
        plain = [c for c in plain if not self._aged(c)]
        for k in range(0, len(plain), 400):
            self._encode_plain(plain[k : k + 400])
        for c in ended:
            self.young[c] = self.young[c[:-1]] + self.marks[c[-1]]
        for c, e in zip(lines, self.tokenizer.encode_batch_fast(lines, add_special_tokens=False)):
            self.young[c] = self._bytes(e.ids)

    def _aged(self, chunk: str) -> bool:
        """Take a chunk over from the older generation, if it is there."""
        if (v := self.old.get(chunk)) is not None:
            self.young[chunk] = v
        return v is not None

    def _encode_plain(self, chunks: list) -> None:
        width, text = int(self.kind[2]), " " + "\n ".join(chunks)
        if len(text.split()) == len(chunks):  # no white space inside: the feeds between them stay single ids
            ids = np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype=self.kind)
            cuts = np.nonzero(ids == self.feed)[0]
            if len(cuts) == len(chunks) - 1:
                raw, at = ids.tobytes(), 0
                for c, cut in zip(chunks, [*cuts.tolist(), len(ids)]):
                    self.young[c] = raw[width * at : width * cut]
                    at = cut + 1
                return
        for c, e in zip(chunks, self.tokenizer.encode_batch_fast([" " + c for c in chunks], add_special_tokens=False)):
            self.young[c] = self._bytes(e.ids)

    def encode(self, text: str | None) -> np.ndarray:
        return next(self.encode_all([text]))

    def encode_all(self, texts, group_chars: int = 1 << 20):
        """Ids of each text in turn; null counts as empty."""
        group, size = [], 0
        for text in texts:
            group.append(text or "")
            size += len(group[-1])
            if size > group_chars:
                yield from self._group(group)
                group, size = [], 0
        yield from self._group(group)

    def _joins(self, text: str, chunks: list) -> bool:
        """Whether white space stands beside a cut; the costly search is only made where plain tests can't tell."""
        if "  " in text or "\n\n" in text or "\n " in text or " \n" in text:
            return True
        return (len(text.split()) != len(chunks) or text[-1:].isspace() or text[:1].isspace()) and self.RUNS.search(text) is not None

    def _group(self, group: list):
        if len(self.young) > self.capacity:
            self.young, self.old = {}, self.young
        known, cut, unknown = self.young.get, [], set()
        for text in group:
            chunks = text.replace("\n", " \n").split(" ")
            if self._joins(text, chunks) or any(s in text for s in self.specials):
                cut.append(None)
                continue
            head = chunks[0]
            parts = list(map(known, chunks))
            parts[0] = b"" if not head else self._whole(head) if head[0] != "\n" else parts[0]
            missing = [(i, chunks[i]) for i, part in enumerate(parts) if part is None]
            unknown.update([c for _, c in missing])
            cut.append((parts, missing))
        self._learn(unknown)
        for text, pieces in zip(group, cut):
            if pieces is None:
                data = self._whole(text)
            else:
                parts, missing = pieces
                for i, c in missing:
                    parts[i] = known(c)
                data = b"".join(parts)
            yield np.frombuffer(data, dtype=self.kind)


def byte_level_encoder(path: str) -> ByteLevelEncoder:
    return worker_state(f"encoder:{path}", lambda: ByteLevelEncoder(path))
