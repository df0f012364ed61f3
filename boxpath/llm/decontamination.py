"""Benchmark decontamination by greedy string tiling.

Documents that share a run of `least` words with a benchmark item (the seed
join) are tiled against it: the longest common runs of unmarked words are found
by Karp-Rabin hashing at falling lengths and marked, longest first, so every
word is in one tile at most and passages count in whatever order they stand. A
document is contaminated by an item when tiles cover `coverage` of the item.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHashes, texts, tidy, window_hashes, worker_state


class PlainWords(WordHashes):
    """Hash of a word's letters and digits in lower case; 0 for a word without any."""

    def __missing__(self, word):
        plain = "".join(filter(str.isalnum, word)).lower()
        if not plain:
            value = 0
        else:
            import xxhash

            value = xxhash.xxh3_64_intdigest(plain) or 1
        if len(self) >= self.capacity:
            self.clear()
        self[word] = value
        return value


def plain_words(text: str | None, known: PlainWords) -> np.ndarray:
    h = known.of((text or "").split())
    return h[h != 0]


def _open_runs(marked: np.ndarray, width: int) -> np.ndarray:
    """Positions where a run of width unmarked words begins."""
    if len(marked) < width:
        return np.zeros(0, dtype=np.int64)
    taken = np.concatenate(([0], np.cumsum(marked)))
    return np.nonzero(taken[width:] == taken[:-width])[0]


def tiles(item: np.ndarray, doc: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Greedy tiling of two sequences of word hashes: (position in item, position in doc, length), no word twice.

    A zero in doc matches nothing. Ties of length go to the earlier place in the item, then in the document.
    """
    marked_i, marked_d, out = np.zeros(len(item), dtype=bool), doc == 0, []
    width = max(least, min(32, len(item)))
    while len(item) >= least:
        found = _maximal(item, doc, marked_i, marked_d, width)
        longest = max((n for n, _, _ in found), default=0)
        if longest >= 2 * width and longest > width and width < len(item):
            width = longest  # nothing longer exists: begin again at the top
            continue
        for _, i, d in sorted(f for f in found if f[0] == longest):  # only the longest; what is left is looked for anew
            if not marked_i[i : i + longest].any() and not marked_d[d : d + longest].any():
                marked_i[i : i + longest] = marked_d[d : d + longest] = True
                out.append((i, d, longest))
        if not found:
            if width <= least:
                break
            width = max(least, width // 2)
    return out


def _maximal(item: np.ndarray, doc: np.ndarray, marked_i: np.ndarray, marked_d: np.ndarray, width: int, pairs: int = 1 << 20) -> list[tuple[int, int, int]]:
    """(length, position in item, position in doc) of the common runs of unmarked words, width and longer, that no word can be added to."""
    hashes_i, hashes_d = window_hashes(item, width), window_hashes(doc, width)
    open_i, open_d = _open_runs(marked_i, width), _open_runs(marked_d, width)
    if not len(open_i) or not len(open_d):
        return []
    order = open_i[np.argsort(hashes_i[open_i], kind="stable")]
    known = hashes_i[order]
    first, end = np.searchsorted(known, hashes_d[open_d]), np.searchsorted(known, hashes_d[open_d], side="right")
    hit = end > first
    open_d, first, count = open_d[hit], first[hit], (end - first)[hit]
    found, at = [], 0
    while at < len(open_d):  # so many pairs at a time
        stop = max(at + 1, int(np.searchsorted(np.cumsum(count[at:]), pairs, side="right")) + at)
        n = count[at:stop]
        d = np.repeat(open_d[at:stop], n)
        i = order[np.repeat(first[at:stop], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        before = (i > 0) & (d > 0) & ~marked_i[i - 1] & ~marked_d[d - 1] & (item[i - 1] == doc[d - 1])
        for x, y in zip(i[~before].tolist(), d[~before].tolist()):  # the others are parts of longer ones
            most = min(len(item) - x, len(doc) - y)
            differ = (item[x : x + most] != doc[y : y + most]) | marked_i[x : x + most] | marked_d[y : y + most]
            k = int(differ.argmax())
            size = k if differ[k] else most
            if size >= width:
                found.append((size, x, y))
        at = stop
    return found


def _around(doc: np.ndarray, at: np.ndarray, width: int) -> np.ndarray:
    """The parts of doc that the seeds at positions `at` cover, a zero between parts."""
    cover = np.zeros(len(doc) + 1, dtype=np.int64)
    np.add.at(cover, at, 1)
    np.add.at(cover, at + width, -1)
    inside = np.cumsum(cover)[:-1] > 0
    edge = np.concatenate(([False], inside[:-1] & ~inside[1:]))
    return np.where(inside, doc, np.uint64(0))[inside | edge]


class Items:
    """One block of benchmark items, with the seeds that lead to them."""

    def __init__(self, rows: list[tuple[int, str | None]], least: int):
        known, self.items, seeds = PlainWords(), [], defaultdict(lambda: defaultdict(set))
        for item_id, text in rows:
            words = plain_words(text, known)
            if len(words):
                width = min(least, len(words))
                for h in np.unique(window_hashes(words, width)).tolist():
                    seeds[width][h].add(len(self.items))
                self.items.append((item_id, words, width))
        self.seeds = {w: (np.array(sorted(s), dtype=np.uint64), {h: tuple(sorted(k)) for h, k in s.items()}) for w, s in seeds.items()}

    def matches(self, doc: np.ndarray):
        """(item_id, words of the item, words in tiles, tiles) of every item that shares a seed."""
        for width, (known, owners) in self.seeds.items():
            if len(doc) < width:
                continue
            h = window_hashes(doc, width)
            hit = np.nonzero(known[np.minimum(np.searchsorted(known, h), len(known) - 1)] == h)[0]
            places = defaultdict(list)
            for p in hit.tolist():
                for k in owners[int(h[p])]:
                    places[k].append(p)
            for k in sorted(places):
                item_id, words, _ = self.items[k]
                found = tiles(words, _around(doc, np.array(places[k]), width), width)
                yield item_id, len(words), sum(n for _, _, n in found), len(found)


def contamination(docs: DataFrame, benchmark: DataFrame, least: int = 5, coverage: float = 0.8, block_words: int = 2_000_000) -> DataFrame:
    """doc_id, item_id, item_words, matched_words, n_tiles, coverage of every contaminated pair.

    The benchmark is the query set: it goes to the workers in blocks of about block_words words, each against all
    documents, so what is sent is bounded whatever its size. Null and wordless texts match nothing; items shorter than
    `least` words must occur whole; repeated rows give one row each for equal ids and results.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    words = items.agg(F.sum(F.size(F.split("text", r"\s+")))).first()[0] or 0
    blocks = max(1, -(-words // block_words))
    docs = texts(docs)
    out = None
    for b in range(blocks):
        part = items if blocks == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b)
        sent = spark.sparkContext.broadcast([(r["item_id"], r["text"]) for r in part.collect()])

        def run(batches, sent=sent):
            import pyarrow as pa

            block, known = Items(sent.value, least), worker_state("plain words", PlainWords)
            names = ["doc_id", "item_id", "item_words", "matched_words", "n_tiles", "coverage"]
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64()]
            for batch in batches:
                rows = []
                for doc_id, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                    for item_id, size, matched, n in block.matches(plain_words(text.as_py(), known)):
                        if matched >= coverage * size:
                            rows.append((doc_id, item_id, size, matched, n, matched / size))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 6, kinds)], names=names)

        found = docs.mapInArrow(tidy(run), "doc_id long, item_id long, item_words long, matched_words long, n_tiles long, coverage double")
        out = found if out is None else out.unionByName(found)
    return out.distinct()
