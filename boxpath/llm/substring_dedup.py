"""Removal of passages that an earlier document holds, by sharded repeated-phrase automata.

A window is `width` consecutive words. Three steps:

1. Confirm: every window has an anchor, the smallest hash among its 4-word
   grams. Anchors that stand in two documents or more are marked in a bitmap of
   fixed size; only windows with a marked anchor are counted, and a recurring
   window's first document is its source.
2. Compile: sources are dealt to shards of about equal numbers of recurring
   windows. A source's recurring windows form passages. Of each window the 7
   words that the fewest of the shard's passages have (the smallest hash among
   equals, so that neighbours agree) are its seed; seeds enter the shard's
   Aho-Corasick automaton (pyahocorasick), spelled with a few letters for each word.
3. Stream: a document goes to every shard that holds a source of one of its
   windows; the automaton locates the seeds, and each is compared with its
   passage, word hash by word hash along their common diagonal. Runs of `width`
   equal words and more are occurrences. A hot shard is copied to several tasks
   and its documents dealt among them.

Occurrences of windows of a smaller doc_id are removed.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BitFilter, bit_filter, discard, materialise, mix64, signed, texts, tidy, window_hashes, word_hashes

GRAM = 4


def words_of(text: str | None) -> list[bytes]:
    """Words of a whole text: runs of anything but blank and the controls 9 to 13."""
    return (text or "").encode("utf-8", "surrogatepass").split()


def hashes_of(text: str | None) -> np.ndarray:
    return word_hashes((text or "").encode("utf-8", "surrogatepass"))


def anchors(hashes: np.ndarray, width: int) -> np.ndarray:
    """The anchor of every window: least 4-gram hash inside it."""
    grams = window_hashes(hashes, GRAM)
    n, span = len(hashes) - width + 1, width - GRAM + 1
    least, reach = grams, 1
    while reach * 2 <= span:  # minima over doubling spans
        least = np.minimum(least[:-reach], least[reach:])
        reach *= 2
    return np.minimum(least[:n], least[span - reach : span - reach + n])


def _anchor_rows(docs: DataFrame, width: int) -> DataFrame:
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            found, owner = [], []
            for doc_id, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                h = hashes_of(text.as_py())
                if doc_id is not None and len(h) >= width:
                    a = np.unique(anchors(h, width))
                    found.append(signed(a))
                    owner.append(np.full(len(a), doc_id, dtype=np.int64))
            empty = np.zeros(0, dtype=np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found) if found else empty), pa.array(np.concatenate(owner) if owner else empty)], names=["anchor", "doc_id"])

    return docs.mapInArrow(tidy(run), "anchor long, doc_id long")


def _window_rows(docs: DataFrame, width: int, bits) -> DataFrame:
    """(window, doc_id), distinct within a document, of windows whose anchor may recur."""

    def run(batches):
        import pyarrow as pa

        maybe = BitFilter(bits.value)
        for batch in batches:
            found, owner = [], []
            for doc_id, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                h = hashes_of(text.as_py())
                if doc_id is not None and len(h) >= width:
                    w = np.unique(window_hashes(h, width)[maybe.maybe(anchors(h, width))])
                    found.append(signed(w))
                    owner.append(np.full(len(w), doc_id, dtype=np.int64))
            empty = np.zeros(0, dtype=np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found) if found else empty), pa.array(np.concatenate(owner) if owner else empty)], names=["window", "doc_id"])

    return docs.mapInArrow(tidy(run), "window long, doc_id long")


FAN = 32  # letters of a word's place each: a node of the automaton looks through its branches one by one, so they are kept few


class PhraseAutomaton:
    """Passages of sources, found by an Aho-Corasick automaton over their seeds and compared word hash by word hash."""

    def __init__(self, width: int):
        self.width, self.seed = width, (width + 1) // 2
        self.passages: list[np.ndarray] = []  # word hashes
        self.owners: list[int] = []
        self.seeds: list[tuple[np.ndarray, int, int]] = []  # word hashes, passage, place in it

    def add(self, hashes: np.ndarray, recurring: np.ndarray, source: int) -> None:
        """hashes of a source's words; recurring: first words of its recurring windows, ascending. A window that the source repeats is needed once."""
        if not len(recurring):
            return
        _, once = np.unique(window_hashes(hashes, self.width)[recurring], return_index=True)
        recurring = recurring[np.sort(once)]
        for run in np.split(recurring, np.flatnonzero(np.diff(recurring) > 1) + 1):
            self.passages.append(hashes[int(run[0]) : int(run[-1]) + self.width].copy())
            self.owners.append(source)

    def _choose(self) -> None:
        """The seed of every window: the rarest of the runs of `seed` words in it, so that what many passages share leads to few of them."""
        span = self.width - self.seed + 1
        grams = [window_hashes(p, self.seed) for p in self.passages]
        every, back, count = np.unique(np.concatenate(grams), return_inverse=True, return_counts=True)
        rank = np.empty(len(every), dtype=np.int64)
        rank[np.lexsort((every, count))] = np.arange(len(every))
        rank, at = rank[back], 0
        for k, g in enumerate(grams):
            own = np.lib.stride_tricks.sliding_window_view(rank[at : at + len(g)], span)
            at += len(g)
            places = np.unique(own.argmin(axis=1) + np.arange(len(own)))
            self.seeds += [(self.passages[k][i : i + self.seed], k, i) for i in places.tolist()]

    def compile(self) -> None:
        import ahocorasick

        if self.passages:
            self._choose()
        self.machine, self.places = ahocorasick.Automaton(), []
        self.words = np.unique(np.concatenate([w for w, _, _ in self.seeds])) if self.seeds else np.zeros(0, dtype=np.uint64)
        self.letters = 1
        while FAN**self.letters < len(self.words):
            self.letters += 1
        if not self.seeds:
            return
        whole = self.spell(np.concatenate([w for w, _, _ in self.seeds]))
        span, known = self.seed * self.letters, {}
        for k, (_, passage, at) in enumerate(self.seeds):
            known.setdefault(whole[k * span : (k + 1) * span], []).append((passage, at))
        for phrase, where in known.items():
            self.machine.add_word(phrase, len(self.places))
            self.places.append(np.array(where, dtype=np.int64))
        self.machine.make_automaton()
        self.seeds = []

    def spell(self, hashes: np.ndarray) -> str:
        """The digits of each word's number, first digits from another alphabet than second ones, so that phrases match at words only; letter 1 for words that no seed has."""
        at = np.minimum(np.searchsorted(self.words, hashes), max(0, len(self.words) - 1))
        code = np.ones((len(hashes), self.letters), dtype="<u4")
        if len(self.words):
            known = self.words[at] == hashes
            for k in range(self.letters):
                code[known, k] = 2 + FAN * k + (at[known] // FAN**k) % FAN
        return code.tobytes().decode("utf-32-le")

    def covered(self, hashes: np.ndarray, doc_id: int) -> np.ndarray:
        """Which words lie in an occurrence of a window of a smaller source."""
        edge = np.zeros(len(hashes) + 1, dtype=np.int64)
        ends, values = [], []
        if self.places and len(hashes) >= self.width:
            for end, value in self.machine.iter(self.spell(hashes)):
                ends.append(end)
                values.append(value)
        if not ends:
            return edge[:-1] > 0
        first = (np.array(ends, dtype=np.int64) + 1) // self.letters - self.seed
        where = [self.places[v] for v in values]
        first = np.repeat(first, [len(w) for w in where])
        passage, at = np.concatenate(where).T
        wide = 2 * len(hashes) + 2 * int(at.max()) + 2
        diagonal = np.unique(passage * wide + (first - at + wide // 2))  # a passage's word 0 stands at shift
        for k, shift in zip((diagonal // wide).tolist(), (diagonal % wide - wide // 2).tolist()):
            if self.owners[k] >= doc_id:
                continue
            own = self.passages[k]
            low, high = max(0, shift), min(len(hashes), shift + len(own))
            same = np.concatenate(([False], hashes[low:high] == own[low - shift : high - shift], [False]))
            turns = np.flatnonzero(same[1:] != same[:-1])
            begins, stops = turns[0::2], turns[1::2]
            long = stops - begins >= self.width
            edge[low + begins[long]] += 1
            edge[low + stops[long]] -= 1
        return np.cumsum(edge)[:-1] > 0


def spans_of(mask: np.ndarray) -> list[dict]:
    change = np.diff(np.concatenate(([0], mask.astype(np.int8), [0])))
    return [{"first": int(a), "end": int(b)} for a, b in zip(np.nonzero(change == 1)[0], np.nonzero(change == -1)[0])]


def _key(text: str | None) -> int:
    import xxhash

    return xxhash.xxh3_64_intdigest((text or "").encode("utf-8", "surrogatepass")) - 2**63


def _hash_ids(ids: list) -> np.ndarray:
    """Well-spread hashes of doc_ids for the bitmap; 0 stands for null."""
    return mix64(np.array([0 if i is None else i for i in ids], dtype=np.int64).view(np.uint64))


def repeated_spans(docs: DataFrame, width: int = 13, shard_windows: int = 120_000, shard_documents: int = 4_000):
    """Rows (doc_id, key of the text, spans of words to remove)."""
    spark = docs.sparkSession
    seen = _anchor_rows(docs, width).groupBy("anchor").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("anchor")
    marked = spark.sparkContext.broadcast(bit_filter(seen, "anchor"))
    rows = materialise(_window_rows(docs, width, marked), "windows")
    sources = materialise(rows.groupBy("window").agg(F.min("doc_id").alias("source"), F.max("doc_id").alias("high")).where("source < high").select("window", "source"), "sources")
    shards = max(1, -(-sources.count() // shard_windows))
    shard = F.pmod(F.xxhash64("source"), F.lit(shards)).cast("int").alias("shard")
    route = materialise(rows.join(sources, "window").where("doc_id > source").select("doc_id", shard).distinct(), "route")
    discard(rows)
    load = route.groupBy("shard").agg((F.count("*") / shard_documents).cast("int").alias("more"))
    own = sources.groupBy("source", shard).agg(F.collect_list("window").alias("windows"))  # at most the windows of one document
    # a source is compiled in every copy of its shard; a document is searched in one
    compiled = own.join(load, "shard").select(F.col("source").alias("doc_id"), "shard", F.explode(F.sequence(F.lit(0), F.col("more"))).alias("salt"), F.lit(0).alias("role"), "windows")
    salt = F.pmod(F.xxhash64("doc_id", F.lit("deal")), F.col("more") + 1).cast("int").alias("salt")
    searched = route.join(load, "shard").select("doc_id", "shard", salt, F.lit(1).alias("role"), F.lit(None).cast("array<long>").alias("windows"))
    hashed = route.select("doc_id").unionByName(sources.select(F.col("source").alias("doc_id"))).distinct().mapInArrow(_ids_for_bits, "h long")
    bits = spark.sparkContext.broadcast(bit_filter(hashed, "h", 26))

    def chosen(batches):
        import pyarrow as pa

        maybe = BitFilter(bits.value)
        for batch in batches:
            ids = batch["doc_id"].to_pylist()
            keep = maybe.maybe(_hash_ids(ids)) & np.array([i is not None for i in ids], dtype=bool)
            yield batch.filter(pa.array(keep))

    texts_ = docs.mapInArrow(tidy(chosen), "doc_id long, text string")
    stream = texts_.join(compiled.unionByName(searched), "doc_id").repartition("shard", "salt").sortWithinPartitions("shard", "salt", "role")

    def search(batches):
        import pyarrow as pa

        at, machine, ready = None, None, False
        for batch in batches:
            out = []
            for s, salt, role, doc_id, windows, text in zip(*(batch[c].to_pylist() for c in ("shard", "salt", "role", "doc_id")), batch["windows"], batch["text"]):
                if at != (s, salt):
                    at, machine, ready = (s, salt), PhraseAutomaton(width), False
                text = text.as_py()
                h = hashes_of(text)
                if len(h) < width:
                    continue
                if role == 0:
                    machine.add(h, np.flatnonzero(np.isin(signed(window_hashes(h, width)), windows.values.to_numpy())), doc_id)
                    continue
                if not ready:
                    machine.compile()
                    ready = True
                mask = machine.covered(h, doc_id)
                if mask.any():
                    out.append((doc_id, _key(text), spans_of(mask)))
            kind = pa.list_(pa.struct([("first", pa.int32()), ("end", pa.int32())]))
            ids, keys, spans = zip(*out) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(keys, pa.int64()), pa.array(spans, kind)], names=["doc_id", "key", "spans"])

    schema = "doc_id long, key long, spans array<struct<first: int, end: int>>"
    found = stream.select("shard", "salt", "role", "doc_id", "windows", "text").mapInArrow(tidy(search), schema)
    # a document meets few shards: its lists are put together
    spans = found.groupBy("doc_id", "key").agg(F.array_distinct(F.flatten(F.collect_list("spans"))).alias("spans"))
    spans = materialise(spans, "spans")
    discard(sources, route)
    return spans


def _ids_for_bits(batches):
    import pyarrow as pa

    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array(signed(_hash_ids(batch["doc_id"].to_pylist())))], names=["h"])


def kept_words(text: str | None, spans) -> tuple[list[bytes], int]:
    """The words that stay, and how many go."""
    words = words_of(text)
    if not spans:
        return words, 0
    keep = np.ones(len(words), dtype=bool)
    for s in spans:
        keep[s["first"] : s["end"]] = False
    return [w for w, k in zip(words, keep) if k], int((~keep).sum())


def with_spans(docs: DataFrame, spans: DataFrame, finish, schema: str) -> DataFrame:
    """finish(columns of a batch, spans) over every row of docs; only rows that may have spans are shuffled to them."""
    spark = docs.sparkSession
    bits = spark.sparkContext.broadcast(bit_filter(spans.select("doc_id").distinct().mapInArrow(_ids_for_bits, "h long"), "h", 26))

    def part(hit: bool):
        def run(batches):
            import pyarrow as pa

            maybe = BitFilter(bits.value)
            for batch in batches:
                ids = batch["doc_id"].to_pylist()
                keep = maybe.maybe(_hash_ids(ids)) & np.array([i is not None for i in ids], dtype=bool)
                own = batch.filter(pa.array(keep if hit else ~keep))
                if hit:
                    yield pa.RecordBatch.from_arrays([*own.columns, pa.array([_key(t.as_py()) for t in own["text"]], pa.int64())], names=[*own.schema.names, "span_key"])
                else:
                    yield finish(own, [None] * own.num_rows)

        return run

    names = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    plain = docs.mapInArrow(tidy(part(False)), schema)
    found = spans.select("doc_id", F.col("key").alias("span_key"), F.col("spans").alias("span_list"))
    joined = docs.mapInArrow(tidy(part(True)), names + ", span_key long").join(found, ["doc_id", "span_key"], "left")

    def finish_joined(batches):
        for batch in batches:
            yield finish(batch, batch["span_list"].to_pylist())

    return plain.unionByName(joined.mapInArrow(tidy(finish_joined), schema))


def substring_dedup(docs: DataFrame, width: int = 13) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for every row; null text has no words.

    A null doc_id is compared with nothing. Rows that share a doc_id are not earlier than each other and keep what
    only they share.
    """
    docs = texts(docs)
    spans = repeated_spans(docs, width)

    def finish(batch, found):
        import pyarrow as pa

        total, gone, sha = [], [], []
        for text, s in zip(batch["text"], found):
            kept, n = kept_words(text.as_py(), s)
            total.append(len(kept) + n)
            gone.append(n)
            sha.append(hashlib.sha256(b" ".join(kept)).hexdigest())
        return pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return with_spans(docs, spans, finish, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def remove_repeats(docs: DataFrame, width: int = 13) -> DataFrame:
    """docs with the repeated words taken out of text (kept words joined by one blank) where there are any; n_chars follows if present."""
    names = [f.name for f in docs.schema]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    spans = repeated_spans(texts(docs), width)

    def finish(batch, found):
        import pyarrow as pa

        out = [t.as_py() if not s else b" ".join(kept_words(t.as_py(), s)[0]).decode("utf-8", "surrogatepass") for t, s in zip(batch["text"], found)]
        columns = {c: batch[c] for c in names} | {"text": pa.array(out, pa.string())}
        if "n_chars" in columns:
            size = [n if not s else len(t or "") for n, t, s in zip(batch["n_chars"].to_pylist(), out, found)]
            columns["n_chars"] = pa.array(size, batch.schema.field("n_chars").type)
        return pa.RecordBatch.from_arrays([columns[c] for c in names], names=names)

    return with_spans(docs, spans, finish, schema)
