"""Best-fit packing by linear grouping.

Lengths are small integers, so everything that is decided on the driver is
decided on the histogram of lengths (at most one entry per possible length)
and a plan made of runs: the same pattern repeated many times. The plan:

1. large lengths are sorted and cut into groups of equal cardinality, each
   rounded up to its longest member;
2. the few-size problem is solved by column generation (configuration linear
   programme, knapsack pricing, begun from the patterns that best-fit
   decreasing makes of the rounded sizes) and rounded down;
3. the slots of each configuration receive the actual lengths of their group;
4. what is left over, then the small lengths, go best-fit decreasing into the
   room that rounding left, or into new sequences.

Documents then look up their place by their rank among the documents of equal
length, which is computed without bringing a length's documents together.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import byte_level_encoder, materialise, texts, tidy, tokenizer_path

CAPACITY = 1024


def groups_of(counts: dict[int, int], k: int) -> list[tuple[int, dict[int, int]]]:
    """Groups of at least a k-th of the documents, longest first: (rounded-up size, counts by actual length).

    A length is never parted: cutting it in two would round none of its documents less. So lengths that are frequent
    enough are groups of their own, and only rare ones are rounded up.
    """
    each, groups, own = -(-sum(counts.values()) // max(1, k)), [], {}
    for length in sorted(counts, reverse=True):
        own[length] = counts[length]
        if sum(own.values()) >= each:
            groups.append((max(own), own))
            own = {}
    if own:
        groups.append((max(own), own))
    return groups


def _knapsack(sizes: np.ndarray, values: np.ndarray, capacity: int):
    """Configuration of the greatest value that fits; sizes ascend."""
    if 3 * sizes[0] > capacity:  # two at most: each with the best that fits beside it
        best = np.maximum.accumulate(values)
        room = np.searchsorted(sizes, capacity - sizes, side="right") - 1
        gain = np.maximum(values + np.where(room >= 0, np.maximum(best[np.maximum(room, 0)], 0), 0), 0)
        i, pattern = int(gain.argmax()), np.zeros(len(sizes), dtype=np.int64)
        pattern[i] += 1
        if room[i] >= 0 and best[room[i]] > 0:
            pattern[int(values[: room[i] + 1].argmax())] += 1
        return float(gain[i]), pattern
    best = np.zeros(capacity + 1)
    choice = np.full(capacity + 1, -1, dtype=np.int64)
    use = np.nonzero(values > 1e-12)[0]
    if not len(use):
        return 0.0, np.zeros(len(sizes), dtype=np.int64)
    s, v = sizes[use], values[use]
    for room in range(int(s[0]), capacity + 1):
        n = np.searchsorted(s, room, side="right")
        gain = best[room - s[:n]] + v[:n]
        j = int(gain.argmax())
        if gain[j] > best[room - 1] + 1e-12:
            best[room], choice[room] = gain[j], use[j]
        else:
            best[room], choice[room] = best[room - 1], -1
    pattern, room = np.zeros(len(sizes), dtype=np.int64), capacity
    while room > 0:
        if choice[room] < 0:
            room -= 1
        else:
            pattern[choice[room]] += 1
            room -= int(sizes[choice[room]])
    return float(best[capacity]), pattern


def _first_basis(sizes: np.ndarray, demand: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Patterns of best-fit decreasing on fractions: each uses one size up, so they form a basis; sizes ascend."""
    k, left = len(sizes), demand.astype(float).copy()
    basis, x, open_ = np.zeros((k, k)), np.zeros(k), list(range(k))
    for step in range(k):
        pattern, room = np.zeros(k), capacity
        for j in reversed(open_):
            if sizes[j] <= room:
                n = room // sizes[j]
                if left[j] < n:  # less than once a pattern is left of it: once at most
                    n = 1
                pattern[j] = n
                room -= int(n * sizes[j])
        used = np.nonzero(pattern)[0]
        ratio = left[used] / pattern[used]
        out = int(used[ratio.argmin()])
        x[step], basis[:, step] = max(0.0, float(ratio.min())), pattern
        left = np.maximum(left - x[step] * pattern, 0)
        open_.remove(out)
    return basis, x


def _inverse(matrix: np.ndarray) -> np.ndarray:
    """Gauss-Jordan with row pivots: a few hundred rows at most, and no threads of a linear-algebra library."""
    n = len(matrix)
    both = np.hstack([matrix, np.eye(n)])
    for j in range(n):
        p = j + int(np.abs(both[j:, j]).argmax())
        both[[j, p]] = both[[p, j]]
        both[j] /= both[j, j]
        factor = both[:, j].copy()
        factor[j] = 0
        both -= factor[:, None] * both[j]
    return both[:, n:]


def configurations(sizes: list[int], demand: list[int], capacity: int, rounds: int = 3000) -> list[tuple[np.ndarray, float]]:
    """Basic solution of the configuration programme: (pattern, times); revised simplex with generated columns. Sizes differ."""
    order = np.argsort(sizes)
    s, d = np.array(sizes, dtype=np.int64)[order], np.array(demand, dtype=float)[order]
    k = len(s)
    basis, x = _first_basis(s, d, capacity)
    inverse = _inverse(basis)
    for step in range(rounds):
        value, pattern = _knapsack(s, inverse.sum(axis=0), capacity)
        if value <= 1 + 1e-7:
            break
        used = np.nonzero(pattern)[0]
        column = inverse[:, used] @ pattern[used].astype(float)
        up = column > 1e-9
        ratio = np.where(up, x / np.where(up, column, 1), np.inf)
        out = int(ratio.argmin())
        t = ratio[out]
        x = np.maximum(x - t * column, 0)
        x[out] = t
        basis[:, out] = pattern
        if step % 100 == 99:
            inverse = _inverse(basis)
            x = np.maximum(inverse @ d, 0)
        else:
            row = inverse[out] / column[out]
            inverse -= np.outer(column, row)
            inverse[out] = row
    back = np.argsort(order)
    return [(basis[back, j].astype(np.int64), float(x[j])) for j in range(k)]


class _Plan:
    """Runs of equal sequences and the places given out in them."""

    def __init__(self, capacity: int):
        self.capacity, self.sequences, self.configured = capacity, 0, 0
        self.rank: dict[int, int] = defaultdict(int)
        self.places: list[tuple[int, int, int, int, int]] = []  # length, rank from, count, sequence from, offset
        self.rooms: list[int] = []  # sorted free room values
        self.runs: dict[int, list[tuple[int, int]]] = {}  # room -> (sequence from, count)

    def place(self, length: int, count: int, sequence: int, offset: int) -> None:
        self.places.append((length, self.rank[length], count, sequence, offset))
        self.rank[length] += count

    def leave(self, room: int, sequence: int, count: int) -> None:
        if room > 0 and count > 0:
            if room not in self.runs:
                insort(self.rooms, room)
            self.runs.setdefault(room, []).append((sequence, count))

    def best_fit(self, length: int, count: int) -> None:
        while count:
            at = bisect_left(self.rooms, length)
            if at == len(self.rooms):
                new = -(-count // (self.capacity // length))
                self.leave(self.capacity, self.sequences, new)
                self.sequences += new
                continue
            room = self.rooms[at]
            sequence, n = self.runs[room].pop()
            if not self.runs[room]:
                del self.runs[room]
                self.rooms.pop(at)
            take = min(n, count)
            self.place(length, take, sequence, self.capacity - room)
            self.leave(room - length, sequence, take)
            self.leave(room, sequence + take, n - take)
            count -= take


def best_fit_decreasing(histogram: dict[int, int], capacity: int = CAPACITY) -> _Plan:
    plan = _Plan(capacity)
    for length in sorted(histogram, reverse=True):
        plan.best_fit(length, histogram[length])
    return plan


def pack_lengths(histogram: dict[int, int], capacity: int = CAPACITY, small: int | None = None, groups: int = 1024) -> _Plan:
    """Plan for all lengths of a histogram (length -> count; 1..capacity).

    small: up to this length documents only fill room (default a third of the capacity). groups: at most so many
    sizes. plan.configured counts the large documents that configurations placed.
    """
    plan = _Plan(capacity)
    small = capacity // 3 if small is None else small
    counts = {n: c for n, c in histogram.items() if c > 0}
    if full := counts.pop(capacity, 0):
        plan.place(capacity, full, 0, 0)
        plan.sequences = full
    rest = {n: c for n, c in counts.items() if n <= small}
    large = {n: c for n, c in counts.items() if n > small}
    grouped = groups_of(large, groups)
    waiting = [sorted(own.items(), reverse=True) for _, own in grouped]  # of each group, longest first
    solved = configurations([size for size, _ in grouped], [sum(own.values()) for _, own in grouped], capacity) if grouped else []
    for pattern, times in sorted(solved, key=lambda p: -p[1]):
        n = int(times + 1e-9)
        slots = [g for g in np.nonzero(pattern)[0] for _ in range(int(pattern[g]))]
        for g in set(slots):  # never more slots than members
            n = min(n, sum(c for _, c in waiting[g]) // slots.count(g))
        if n <= 0 or not slots:
            continue
        columns = []
        for g in slots:
            need, own = n, []
            while need:
                length, c = waiting[g][0]
                take = min(c, need)
                own.append((length, take))
                need -= take
                if take == c:
                    waiting[g].pop(0)
                else:
                    waiting[g][0] = (length, c - take)
            columns.append(own)
        plan.configured += n * len(slots)
        done = 0
        while done < n:  # stretches of copies in which every slot keeps its length
            step, offset = min(own[0][1] for own in columns), 0
            for own in columns:
                length, c = own[0]
                plan.place(length, step, plan.sequences, offset)
                offset += length
                if c == step:
                    own.pop(0)
                else:
                    own[0] = (length, c - step)
            plan.leave(capacity - offset, plan.sequences, step)
            plan.sequences += step
            done += step
    for own in waiting:
        for length, c in own:
            rest[length] = rest.get(length, 0) + c
    for length in sorted(rest, reverse=True):
        plan.best_fit(length, rest[length])
    return plan


PIECES = "doc_id long, piece int, start long, length int, ids_crc32 long, part int, local_rank long"


def pieces(docs: DataFrame, tokenizer: str, end_id: int, capacity: int) -> DataFrame:
    """Pieces of all documents with their rank among equal lengths of their task. The odd piece comes first."""
    path = tokenizer_path(tokenizer)

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        part, encoder, ranks = TaskContext.get().partitionId(), byte_level_encoder(path), defaultdict(int)
        for batch in batches:
            rows = []
            for doc_id, own in zip(batch["doc_id"].to_pylist(), encoder.encode_all(t.as_py() for t in batch["text"])):
                ids = np.append(own.astype("<u4"), np.uint32(end_id)).astype("<u4")
                at, k, size = 0, 0, len(ids) % capacity or capacity
                while at < len(ids):
                    rows.append((doc_id, k, at, size, zlib.crc32(ids[at : at + size].tobytes()), part, ranks[size]))
                    ranks[size] += 1
                    at, k, size = at + size, k + 1, capacity
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64()]
            names = [c.split()[0] for c in PIECES.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 7, kinds)], names=names)

    return texts(docs).mapInArrow(tidy(run), PIECES)


def pack_documents(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", end_id: int = 2, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for every piece of every row of docs.

    Null text counts as empty: one piece that holds only the end id. Repeated rows are packed each.
    """
    cut = materialise(pieces(docs, tokenizer, end_id, capacity), "pieces")
    by_part = cut.groupBy("part", "length").agg(F.count("*").alias("n"))
    base = by_part.withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    histogram = {r["length"]: r["n"] for r in by_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most capacity rows
    places = np.array(sorted(pack_lengths(histogram, capacity).places) or np.zeros((0, 5)), dtype=np.int64).reshape(-1, 5)
    span = int(places[:, 1].max(initial=0) + places[:, 2].max(initial=0)) + 1
    keys = places[:, 0] * span + places[:, 1]

    def put(batches):
        import pyarrow as pa

        for batch in batches:
            length, rank = batch["length"].to_numpy().astype(np.int64), batch["rank"].to_numpy()
            at = np.searchsorted(keys, length * span + rank, side="right") - 1
            sequence, offset = places[at, 3] + rank - places[at, 1], places[at, 4]
            yield pa.RecordBatch.from_arrays([batch[c] for c in ("doc_id", "piece", "start")] + [pa.array(length), batch["ids_crc32"], pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    ranked = cut.join(base.select("part", "length", "before"), ["part", "length"]).withColumn("rank", F.col("local_rank") + F.col("before")).drop("part", "local_rank", "before")
    return ranked.mapInArrow(tidy(put), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
