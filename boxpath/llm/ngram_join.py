"""Exact Jaccard self-join of word-shingle sets in metric space, and the classes it connects.

Jaccard distance is a metric, so Voronoi regions around pivots, with windows from the triangle inequality, part the join.
Unrelated documents are all at distance 1 from any pivot, which would put every document into every window; so regions are
made in two metrics, after a first level that brings together what can be near at all:

1. Neighbourhoods. Documents that link share one of the first n - ceil(t n) + 1 shingles of any common order (rarest
   classes first here). A neighbourhood is a shingle's documents, in runs of sizes without a gap of more than t.
2. Voronoi regions of counts. A set's counts in buckets, under the sum of absolute differences, are at a distance that
   bounds the symmetric difference from below. Larger sets have more buckets, or all of them would look alike: a
   neighbourhood is dealt by levels of size, and sets just above a level are in it too, with their buckets put together.
   Neighbourhoods are cut around pivots, boundary documents replicated by windows, and regions joined recursively. What
   this connects are clusters: no link leaves a cluster.
3. Voronoi regions of sets. Each cluster's whole sets, sent once, are joined in the same way under the Jaccard distance.

Equal sets are collapsed first; a set goes by its 64-bit hash. Regions too large for one task are cut on the cluster
(regions.split).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import regions
from .common import BitFilter, bit_filter, cleanup, discard, grouped, materialise, scratch, mix64, signed, texts, tidy, window_hashes, word_hashes

CELLS = 1 << 18  # of the frequency sketch that orders shingles
BUCKETS = 256  # of the counts that bound distances, for the smallest sets
WIDEST = 4096  # buckets for the largest
LOAD = 12  # shingles a bucket up to which a level goes: two unrelated sets differ enough below some 25
HOT = 6  # frequency class (64 times the mean) from which a shingle counts as shared without a look
REGION_POINTS = 20_000  # points of a neighbourhood in one task
CLUSTER_SHINGLES = 8_000_000  # shingles of a cluster in one task


def shingles(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct hashes of the width-word shingles of a text, A-Z lower-cased; empty for no words."""
    return np.unique(window_hashes(word_hashes((text or "").encode("utf-8", "surrogatepass").lower()), width))  # lower() of bytes changes A-Z only


def _key(s: np.ndarray) -> int:
    import xxhash

    return xxhash.xxh3_64_intdigest(s.tobytes()) - 2**63


class Levels:
    """Sizes of sets by the buckets they are counted in. Sets of two levels that may link are of neighbouring ones."""

    def __init__(self, percent: int):
        self.percent, self.step = percent, 2
        while self.step * percent < 100:
            self.step *= 2
        self.buckets = [BUCKETS]
        while self.buckets[-1] * self.step <= WIDEST:
            self.buckets.append(self.buckets[-1] * self.step)
        self.most = LOAD * np.array(self.buckets[:-1], dtype=np.int64)  # the last level has no end

    def of(self, n: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.most, n)

    def border(self, n: np.ndarray) -> np.ndarray:
        """Which sets may link with one of the level below."""
        level = self.of(n)
        below = np.append(self.most, 0)[np.maximum(level, 1) - 1]
        return (level > 0) & (n * self.percent <= below * 100)

    def counts(self, s: np.ndarray) -> tuple[bytes, bytes | None]:
        """Counts of a set at its level, and at the level below if it may link there."""
        n = np.array([len(s)])
        buckets = self.buckets[int(self.of(n)[0])]
        counts = np.bincount((s >> np.uint64(65 - buckets.bit_length())).astype(np.int64), minlength=buckets)
        less = counts.reshape(-1, self.step).sum(axis=1) if self.border(n)[0] else None
        pack = lambda c: c.clip(max=255).astype(np.uint8).tobytes()
        return pack(counts), None if less is None else pack(less)


def _scan(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """A row for every document (kind 0: size, hash of its set, bucket counts, those of the level below) and the task's sketch counts (kind 1: cell, count)."""
    levels = Levels(percent)

    def run(batches):
        import pyarrow as pa

        names = ["kind", "doc_id", "n", "node", "counts", "less"]
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()]
        cells, held, size = np.zeros(CELLS, dtype=np.int64), [], 0

        def add():
            return np.bincount(np.concatenate(held).view(np.int64) & (CELLS - 1), minlength=CELLS) if held else 0

        for batch in batches:
            rows = []
            for doc_id, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                s = shingles(text.as_py(), width)
                held.append(s)
                size += len(s)
                if size > 1 << 20:
                    cells += add()
                    held, size = [], 0
                rows.append((0, doc_id, len(s), _key(s), *levels.counts(s)))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 6, kinds)], names=names)
        cells += add()
        at = np.nonzero(cells)[0]
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(at), dtype=np.int32)), pa.nulls(len(at), pa.int64()), pa.array(cells[at]), pa.array(at), *[pa.nulls(len(at), pa.binary())] * 2], names=names)

    return docs.mapInArrow(tidy(run), "kind int, doc_id long, n long, node long, counts binary, less binary")


def _ranks(scan: DataFrame) -> np.ndarray:
    """Frequency class of every sketch cell: 0 up to twice the mean, one more for every doubling."""
    with cleanup(scan.sparkSession):
        rows = scan.where("kind = 1").groupBy("node").agg(F.sum("n").alias("n")).toArrow()  # at most CELLS rows
    counts = np.zeros(CELLS)
    counts[rows["node"].to_numpy()] = rows["n"].to_numpy()
    level = np.log2(np.maximum(counts / max(1e-9, counts.mean()), 1e-9))
    return np.clip(np.floor(level), 0, 31).astype(np.uint64)


def prefix_length(n: int, percent: int) -> int:
    """Shingles in order of which a partner of similarity percent/100 or more must share one."""
    return n - -(-n * percent // 100) + 1


def _prefixes(docs: DataFrame, width: int, percent: int, ranks) -> DataFrame:
    """(shingle, n, node, hot): the neighbourhoods that each document's set reaches; equal sets give equal rows."""

    def run(batches):
        import pyarrow as pa

        order, seen = ranks.value, set()
        for batch in batches:
            out, owner, sizes, hot = [], [], [], []
            for text in batch["text"]:
                s = shingles(text.as_py(), width)
                own = _key(s)
                if len(s) and own not in seen:  # copies within a task are sent once
                    if len(seen) < 500_000:
                        seen.add(own)
                    rank = order[s.view(np.int64) & (CELLS - 1)]
                    by = (rank << np.uint64(58)) | (s >> np.uint64(6))
                    k = prefix_length(len(s), percent)
                    first = np.argpartition(by, k - 1)[:k] if k < len(s) else np.arange(len(s))
                    out.append(signed(s[first]))
                    hot.append(rank[first] >= HOT)
                    owner.append(np.full(k, own, dtype=np.int64))
                    sizes.append(np.full(k, len(s), dtype=np.int32))
            join = lambda parts, kind: pa.array(np.concatenate(parts) if parts else np.zeros(0, dtype=kind))
            yield pa.RecordBatch.from_arrays([join(out, np.int64), join(sizes, np.int32), join(owner, np.int64), join(hot, bool)], names=["shingle", "n", "node", "hot"])

    return docs.mapInArrow(tidy(run), "shingle long, n int, node long, hot boolean")


def _neighbourhoods(prefixes: DataFrame, percent: int) -> DataFrame:
    """Distinct (region, node, n, border): rows of prefixes that have a neighbour of a possible size at their shingle.

    One shuffle, a sort by shingle and size, and a scan that holds one row. Rows of hot shingles are dealt by node too
    and kept without a look. A region is of one level; sets of the next one that may link there are at its border.
    """
    levels = Levels(percent)

    def run(batches):
        import pyarrow as pa

        def by_level(region, node, n):
            level, border = levels.of(n), levels.border(n)
            level = np.append(level, level[border] - 1)
            region, node, n, border = (np.append(x, y) for x, y in ((region, region[border]), (node, node[border]), (n, n[border]), (np.zeros(len(n), dtype=bool), border[border])))
            region = np.where(level > 0, mix64(region.view(np.uint64) + level.astype(np.uint64)).view(np.int64), region)
            return pa.RecordBatch.from_arrays([pa.array(region), pa.array(node), pa.array(n), pa.array(border)], names=["region", "node", "n", "border"])

        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            s, n, h, hot = (batch[c].to_numpy(zero_copy_only=False) for c in ("shingle", "n", "node", "hot"))
            n, first, before = n.astype(np.int64), None, False
            if last is not None:
                s, n, h, hot = np.append(last[0], s), np.append(last[1], n), np.append(last[2], h), np.append(last[3], hot)
                first, before = last[4], last[5]
            new = np.append(True, (s[1:] != s[:-1]) | (h[1:] != h[:-1]) | (n[1:] != n[:-1]))
            s, n, h, hot = s[new], n[new], h[new], hot[new]
            near = (s[1:] == s[:-1]) & (n[:-1] * 100 >= n[1:] * percent)
            start = np.maximum.accumulate(np.where(np.append(True, ~near), np.arange(len(s)), 0))
            low = n[start]
            if first is not None:
                low = np.where(start == 0, first, low)  # the run of the row held over began before
            alive = hot | np.append(before, near) | np.append(near, False)
            region = np.where(hot, s, mix64(s.view(np.uint64) ^ (low.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))).view(np.int64))
            last = (s[-1], n[-1], h[-1], hot[-1], low[-1], bool(alive[-1]))
            keep = alive[:-1]
            yield by_level(region[:-1][keep], h[:-1][keep], n[:-1][keep])
        if last is not None and last[5]:
            region = last[0] if last[3] else mix64(np.array([last[0]]).view(np.uint64) ^ (np.array([last[4]]).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))).view(np.int64)[0]
            yield by_level(*(np.array([x], dtype=np.int64) for x in (region, last[2], last[1])))

    salt = F.when(F.col("hot"), F.pmod(F.col("node"), F.lit(1 << 20))).otherwise(F.lit(0))
    dealt = prefixes.repartition("shingle", salt).sortWithinPartitions("shingle", "n", "node")
    return dealt.mapInArrow(tidy(run), "region long, node long, n long, border boolean")


def _distinct_regions(members: DataFrame) -> DataFrame:
    """members without the regions whose nodes are all those of another region, or all at the border."""
    sign = lambda k: F.sum(F.xxhash64("node", F.lit(k)).bitwiseAND(0xFFFFFFFFFF)).alias(f"s{k}")
    signs = members.groupBy("region").agg(F.count("*").alias("m"), sign(0), sign(1), F.min("border").alias("outside")).where("m > 1 and not outside")
    return members.join(signs.groupBy("m", "s0", "s1").agg(F.min("region").alias("region")).select("region"), "region")


def _connected(rows: DataFrame, space, percent: int, key: str) -> DataFrame:
    """(key, a, b, home): a spanning set of the links inside each region; every point but one of each class (b) has a row."""

    def small(k, node, n, data, home, m):
        """Regions of m points each, compared in full together."""
        i, j = np.triu_indices(m, 1)
        a, b = ((np.arange(len(node) // m)[:, None] * m + x[None, :]).ravel() for x in (i, j))
        ok = (np.minimum(n[a], n[b]) * 100 >= np.maximum(n[a], n[b]) * percent) & (home[a] | home[b]) & (node[a] != node[b])
        a, b = a[ok], b[ok]
        if len(a):
            step = (1 << 21) // data.shape[1]
            near = np.concatenate([np.abs(data[a[x : x + step]].astype(np.int16) - data[b[x : x + step]]).sum(axis=1, dtype=np.int64) for x in range(0, len(a), step)])
            ok = near * (100 + percent) <= (n[a] + n[b]) * (100 - percent)
            a, b = a[ok], b[ok]
        return k[a], node[a], node[b]

    counts_only = space is regions.CountSpace

    def run(batches):
        import pyarrow as pa

        for table in grouped(batches, key):
            k, node, n, home = (table[c].to_numpy() for c in (key, "node", "n", "home"))
            starts = np.flatnonzero(np.append(True, k[1:] != k[:-1]))
            sizes = np.diff(np.append(starts, len(k)))
            blobs, out = table["data"].to_pylist(), []
            if counts_only:
                wide = np.array([len(blobs[i]) for i in starts.tolist()])  # of all rows of a region
                for m, w in np.unique(np.stack([sizes, wide])[:, (sizes > 1) & (sizes <= regions.LEAF)], axis=1).T.tolist():
                    at = (starts[(sizes == m) & (wide == w)][:, None] + np.arange(m)).ravel()
                    counts = np.frombuffer(b"".join([blobs[i] for i in at.tolist()]), dtype=np.uint8).reshape(len(at), w)
                    out.append(small(k[at], node[at], n[at], counts, home[at], m))
            for a, m in zip(starts.tolist(), sizes.tolist()):
                if m > (regions.LEAF if counts_only else 1):
                    here = space.of(n[a : a + m], blobs[a : a + m], percent)
                    label = regions.join(here, home[a : a + m])
                    own = node[a : a + m]
                    other = own[label]
                    differ = np.flatnonzero(own != other)
                    out.append((np.full(len(differ), k[a]), own[differ], other[differ]))
            k, a, b = (np.concatenate(c) for c in zip(*out)) if out else [np.zeros(0, dtype=np.int64)] * 3
            yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in (k, a, b)], names=[key, "a", "b"])

    return rows.repartition(key).sortWithinPartitions(key).select(key, "node", "n", "data", "home").mapInArrow(tidy(run), f"{key} long, a long, b long")


def _sets(docs: DataFrame, width: int, wanted: DataFrame) -> DataFrame:
    """wanted (node, doc_id, region, n) with the whole set of each; only the wanted documents are read into shingles."""
    bits = docs.sparkSession.sparkContext.broadcast(bit_filter(wanted.select(F.xxhash64("doc_id").alias("h")), "h", 26))

    def run(batches):
        import pyarrow as pa

        maybe = BitFilter(bits.value)
        for batch in batches:
            rows = []
            part = batch.filter(pa.array(maybe.maybe(batch["h"].to_numpy())))
            for doc_id, text in zip(part["doc_id"].to_pylist(), part["text"]):
                s = shingles(text.as_py(), width)
                if len(s):
                    rows.append((doc_id, _key(s), s.tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 3, [pa.int64(), pa.int64(), pa.binary()])], names=["doc_id", "node", "data"])

    found = docs.where("doc_id is not null").withColumn("h", F.xxhash64("doc_id")).mapInArrow(tidy(run), "doc_id long, node long, data binary")
    return found.join(wanted, ["doc_id", "node"]).select("region", "node", "n", "data", F.lit(True).alias("home"))


def components(edges: DataFrame) -> DataFrame:
    """(node, root): the smallest node that each node of undirected edges (a, b) reaches, by alternating star contractions.

    Each round is an aggregation and a join on the table of edges, which is written to the shared folder in place of the last one.
    """
    edges = materialise(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    last = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.where("m < a").select("a", F.col("m").alias("b"))).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b"))).distinct()
        before, edges = edges, materialise(small.where("a <> b"), "edges")
        discard(before)
        state = tuple(edges.agg(F.count("*"), *(F.sum(F.xxhash64("a", "b", F.lit(k)).bitwiseAND(0xFFFFFFFF)) for k in (0, 1))).first())
        if state == last:
            return edges.groupBy("a").agg(F.min("b").alias("root")).select(F.col("a").alias("node"), "root")
        last = state


def classes(docs: DataFrame, width: int, percent: int, scan: DataFrame) -> DataFrame:
    """(node, root): the sets that links connect with others, each with one set of its class (itself for that one)."""
    spark = docs.sparkSession
    ranks = spark.sparkContext.broadcast(_ranks(scan))
    sets = scan.where("kind = 0 and n > 0 and doc_id is not null").groupBy("node").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n"), F.first("counts").alias("counts"), F.first("less").alias("less"))
    members = materialise(_neighbourhoods(_prefixes(docs, width, percent, ranks), percent), "members")
    members_once = materialise(_distinct_regions(members), "neighbourhoods")
    discard(members)
    data = F.when(F.col("border"), F.col("less")).otherwise(F.col("counts")).alias("data")
    counted = lambda part: part.join(sets.select("node", "counts", "less"), "node").select("region", "node", "n", data, (~F.col("border")).alias("home"))
    with scratch(spark) as keep:
        weight = f"greatest(1, n / {LOAD * BUCKETS})"  # about its buckets, in those of a small set
        points = regions.split(members_once, counted, regions.CountSpace, percent, REGION_POINTS, weight)
        near = keep(_connected(points, regions.CountSpace, percent, "region").select("a", "b").distinct(), "near")
    discard(members_once)
    clusters = components(near)
    clusters = clusters.unionByName(clusters.select(F.col("root").alias("node"), "root").distinct())
    wanted = materialise(clusters.join(sets.select("node", "doc_id", "n"), "node").withColumnRenamed("root", "region"), "clusters")
    with scratch(spark) as keep:
        whole = regions.split(wanted, lambda part: _sets(docs, width, part), regions.JaccardSpace, percent, CLUSTER_SHINGLES, "n")
        joined = keep(_connected(whole, regions.JaccardSpace, percent, "region"), "joined")
    single = joined.join(wanted.select(F.col("region").alias("cluster")).distinct(), F.col("region") == F.col("cluster"), "left_semi")
    pieces = joined.join(wanted.select(F.col("region").alias("cluster")).distinct(), F.col("region") == F.col("cluster"), "left_anti")
    roots = single.select(F.col("a").alias("node"), F.col("b").alias("root"))  # a region in one piece has stars
    if not pieces.isEmpty():
        roots = roots.unionByName(components(pieces.select("a", "b")))
    return roots.unionByName(roots.select(F.col("root").alias("node"), "root")).distinct()


def ngram_join(docs: DataFrame, width: int = 4, percent: int = 85) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id that links reach).

    Documents link when 100 * |intersection| >= percent * |union| of their shingle sets. Documents without words are
    alone. Repeated rows repeat; rows that share a doc_id share nothing else. A null doc_id is linked with nothing and
    has a null component.
    """
    docs = texts(docs)
    with scratch(docs.sparkSession) as keep:
        scan = materialise(_scan(docs, width, percent), "scan")
        found = keep(classes(docs, width, percent, scan), "classes")
        own = keep(scan.where("kind = 0").select("doc_id", "node", "n"), "sets")
    named = own.join(found, "node", "left").withColumn("root", F.when(F.col("n") > 0, F.coalesce("root", "node")))
    lowest = named.where("root is not null").groupBy("root").agg(F.min("doc_id").alias("lowest"))
    component = F.when(F.col("doc_id").isNull(), F.lit(None)).otherwise(F.coalesce("lowest", "doc_id")).cast("long")
    return named.join(lowest, "root", "left").select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"))
