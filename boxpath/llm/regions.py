"""Recursive metric-space join: Voronoi regions around pivots, windows from the triangle inequality, small regions in full.

A space has points with a metric, a bound on the distance between a point and any partner it may link with, and an exact
rule for links. `join` works on points in memory; `split` cuts regions that are too large for one task into Voronoi regions
spread over the cluster. Neither lists the links: they return enough of them to connect all that links connect.
"""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, mix64, tidy

LEAF = 32  # points up to which a region is compared in full
PIVOTS = 12  # regions that a larger one is cut into
ROUNDS = 4  # distributed cuts before a region that windows keep together is dealt in blocks


class CountSpace:
    """Sets as counts of their elements in buckets, under the sum of absolute differences.

    That distance is never above the size of the symmetric difference, so every pair of sets of Jaccard similarity
    percent/100 or more is a link here too, and some others are.
    """

    def __init__(self, sizes: np.ndarray, counts: np.ndarray, percent: int):
        self.sizes, self.counts, self.percent = sizes.astype(np.int64), counts, percent

    @classmethod
    def of(cls, sizes, data: list, percent: int):
        return cls(sizes, np.frombuffer(b"".join(data), dtype=np.uint8).reshape(len(data), -1), percent)

    def distances(self, pivot: int, idx: np.ndarray) -> np.ndarray:
        out = np.empty(len(idx))
        own = self.counts[pivot].astype(np.int16)
        for at in range(0, len(idx), 4096):
            out[at : at + 4096] = np.abs(self.counts[idx[at : at + 4096]] - own).sum(axis=1, dtype=np.int64)
        return out

    def reach(self, idx: np.ndarray) -> np.ndarray:
        """A partner has at most 100/percent times the size; the symmetric difference is bounded by both sizes."""
        return self.sizes[idx] * ((100 - self.percent) / self.percent) + 1e-6

    def linked(self, pivot: int, idx: np.ndarray, distances: np.ndarray) -> np.ndarray:
        n, own = self.sizes[idx], self.sizes[pivot]
        similar = np.minimum(n, own) * 100 >= np.maximum(n, own) * self.percent
        return similar & (distances * (100 + self.percent) <= (n + own) * (100 - self.percent))


class JaccardSpace:
    """Sets as sorted arrays of 64-bit elements under the Jaccard distance."""

    def __init__(self, sets: list[np.ndarray], percent: int):
        self.sets, self.percent = sets, percent
        self.sizes = np.array([len(s) for s in sets], dtype=np.int64)

    @classmethod
    def of(cls, sizes, data: list, percent: int):
        return cls([np.frombuffer(d, dtype=np.uint64) for d in data], percent)

    def overlaps(self, pivot: int, idx: np.ndarray, elements: int = 1 << 21) -> np.ndarray:
        own, out, at = self.sets[pivot], np.zeros(len(idx), dtype=np.int64), 0
        ends = np.cumsum(self.sizes[idx])
        while at < len(idx):  # slices of about so many elements
            end = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + elements, side="right")))
            part = [self.sets[i] for i in idx[at:end]]
            if len(part) == 1 and len(part[0]) > len(own):
                found = np.searchsorted(part[0], own)
                out[at] = (part[0][np.minimum(found, len(part[0]) - 1)] == own).sum()
            else:
                both = np.concatenate(part)
                found = np.searchsorted(own, both)
                same = own[np.minimum(found, len(own) - 1)] == both
                out[at:end] = np.add.reduceat(same, np.concatenate(([0], np.cumsum([len(p) for p in part])[:-1])), dtype=np.int64)
            at = end
        return out

    def distances(self, pivot: int, idx: np.ndarray) -> np.ndarray:
        both = self.overlaps(pivot, idx)
        return 1 - both / (self.sizes[idx] + self.sizes[pivot] - both)

    def reach(self, idx: np.ndarray) -> np.ndarray:
        return np.full(len(idx), 1 - self.percent / 100 + 1e-9)

    def linked(self, pivot: int, idx: np.ndarray, distances: np.ndarray) -> np.ndarray:
        total = self.sizes[idx] + self.sizes[pivot]
        both = np.rint(total * (1 - distances) / (2 - distances)).astype(np.int64)  # d = 1 - both / (total - both)
        return both * 100 >= (total - both) * self.percent


def join(space, home: np.ndarray | None = None, leaf: int | None = None, tally: dict | None = None) -> np.ndarray:
    """Label of every point: points that links connect have the same. Links between two points that are not at home need not be found.

    tally, if given, counts the regions made, the points that windows replicated, and the distances computed.
    """
    m = len(space.sizes)
    label = np.arange(m)
    home = np.ones(m, dtype=bool) if home is None else home
    tally = {} if tally is None else tally
    _join(space, np.argsort(space.sizes, kind="stable"), home, label, LEAF if leaf is None else leaf, tally)
    return label


def _unite(label: np.ndarray, points: np.ndarray) -> None:
    own = np.unique(label[points])
    if len(own) > 1:
        label[np.isin(label, own)] = own[0]


def _add(tally: dict, key: str, n: int) -> None:
    tally[key] = tally.get(key, 0) + int(n)


def _join(space, idx: np.ndarray, home: np.ndarray, label: np.ndarray, leaf: int, tally: dict) -> None:
    """idx: points in order of size; home: by position in idx."""
    own = label[idx]
    if len(idx) < 2 or not home.any() or (own == own[0]).all():
        return
    if len(idx) <= leaf:
        _in_full(space, idx, home, label, tally)
        return
    pivots, table = [], np.empty((min(PIVOTS, max(2, len(idx) // leaf + 1)), len(idx)))
    nearest, at = np.full(len(idx), np.inf), len(idx) // 2
    for k in range(len(table)):  # each pivot is the point farthest from those before it
        pivots.append(at)
        table[k] = space.distances(idx[at], idx)
        _unite(label, np.append(idx[space.linked(idx[at], idx, table[k])], idx[at]))
        nearest = np.minimum(nearest, table[k])
        at = int(nearest.argmax())
        if nearest[at] <= 0:
            break
    table = table[: len(pivots)]
    _add(tally, "distances", table.size)
    cell = table.argmin(axis=0)
    # x of region i and y of region j link only if each lies within twice its reach of the other's border
    reach = space.reach(idx)
    stands = table <= nearest + 2 * reach
    # points that the windows would put almost everywhere are far from every pivot; they and what is nearly as far are a region too
    crowded = stands.sum(axis=0) * 2 > len(pivots)
    edge = nearest[crowded].min() if crowded.any() else np.inf
    cell = np.where(nearest >= edge, len(pivots), cell)
    stands = np.vstack([stands & (nearest < edge), nearest >= edge - reach])
    if len(pivots) < 2 or stands.sum(axis=1).max() > 0.8 * len(idx):  # the pivots do not part these points
        _in_full(space, idx, home, label, tally)
        return
    for k in range(len(stands)):
        inside = np.flatnonzero(stands[k])
        _add(tally, "regions", 1)
        _add(tally, "replicas", (cell[inside] != k).sum())
        _join(space, idx[inside], home[inside] & (cell[inside] == k), label, leaf, tally)


def _in_full(space, idx: np.ndarray, home: np.ndarray, label: np.ndarray, tally: dict) -> None:
    """Every point against the points after it that may be of its size, but for those it is connected with already."""
    sizes = space.sizes[idx]
    ends = np.searchsorted(sizes, sizes * 100 // space.percent, side="right")
    for i in range(len(idx) - 1):
        rest = np.arange(i + 1, ends[i])
        rest = rest[(label[idx[rest]] != label[idx[i]]) & (home[rest] | home[i])]
        if len(rest):
            points = idx[rest]
            _add(tally, "distances", len(points))
            hit = space.linked(idx[i], points, space.distances(idx[i], points))
            if hit.any():
                _unite(label, np.append(points[hit], idx[i]))


ROWS = "region long, node long, n long, data binary, home boolean"


def split(light: DataFrame, fill, space, percent: int, limit: int, weight: str = "1") -> DataFrame:
    """fill(light), which is ROWS with one for each region and point, with no region above limit in total weight, but for single points.

    light has region, node and what weight needs. Regions are weighed by it alone, and the data of a point are fetched
    once: fill is given the points of large regions and those of the others apart.

    A larger region is cut into Voronoi regions around about PIVOTS of its points, chosen by hash; a point stays at
    home in the region of its nearest pivot and is replicated into those that its window reaches; points far from all
    pivots are one more region. Regions that a cut does not make smaller are dealt in blocks: every two blocks meet in
    one region.
    """
    parts, rows = [], None
    for round_ in range(ROUNDS + 1):
        now = light if rows is None else rows
        sums = now.groupBy("region").agg(F.sum(F.expr(weight)).alias("w"), F.count("*").alias("m"))
        large = materialise(sums.where((F.col("w") > limit) & (F.col("m") > 1)), "large_regions")
        if large.isEmpty():
            parts.append(fill(light) if rows is None else rows)
            break
        rest, big = (now.join(large.select("region"), "region", how) for how in ("left_anti", "left_semi"))
        if rows is None:
            rest, big = fill(rest), fill(big)
        parts.append(rest)
        big = big.join(large, "region")
        if round_ == ROUNDS:
            parts.append(_blocks(big, limit))
            break
        rows = materialise(_cut(big, space, percent, limit, round_), "cut_regions")
    return functools.reduce(DataFrame.unionByName, parts)


def _blocks(stuck: DataFrame, limit: int) -> DataFrame:
    """Each pair of blocks as a region. Points stay at home in all of theirs: a link between one that is and one that is not has but one chance."""
    blocks = F.greatest(F.lit(2), F.ceil(2 * F.col("w") / limit)).cast("int")
    own = F.pmod(F.xxhash64("node", F.lit("block")), F.col("blocks")).cast("int")
    dealt = stuck.withColumn("blocks", blocks).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    meet = F.xxhash64("region", F.least("own", "other"), F.greatest("own", "other"))
    return dealt.select(meet.alias("region"), "node", "n", "data", "home")


def _cut(big: DataFrame, space, percent: int, limit: int, round_: int) -> DataFrame:
    """Rows of regions cut once. A pivot goes to every task of its region besides its own place, in the one pass over big."""
    chance = F.pmod(F.xxhash64("node", F.lit(round_)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    salts = F.ceil(2 * F.col("w") / limit).cast("int")
    place = lambda salt, leads: F.struct(salt.alias("salt"), F.lit(leads).alias("leads"))
    own = F.array(place(F.pmod(F.xxhash64("node", F.lit("salt")), salts).cast("int"), False))
    every = F.transform(F.sequence(F.lit(0), salts - 1), lambda s: place(s, True))
    places = F.when(chance < F.lit(float(PIVOTS)) / F.col("m"), F.concat(own, every)).otherwise(own)
    stream = big.withColumn("place", F.explode(places)).select("region", "place.salt", "place.leads", "node", "n", "data", "home")
    stream = stream.repartition("region", "salt").sortWithinPartitions("region", "salt", F.desc("leads"), "node")

    def run(batches):
        import pyarrow as pa

        at, pivots = None, []
        for batch in batches:
            region, salt, lead = batch["region"].to_pylist(), batch["salt"].to_pylist(), batch["leads"].to_pylist()
            node, n, home, data = batch["node"].to_pylist(), batch["n"].to_pylist(), batch["home"].to_pylist(), batch["data"]
            edges = [i for i in range(len(region)) if i == 0 or (region[i], salt[i], lead[i]) != (region[i - 1], salt[i - 1], lead[i - 1])]
            for a, b in zip(edges, [*edges[1:], len(region)]):
                if at != (region[a], salt[a]):
                    at, pivots = (region[a], salt[a]), []
                own = [(n[i], data[i].as_py()) for i in range(a, b)]
                if lead[a]:
                    pivots += own
                    continue
                k, both = len(pivots), pivots + own
                if not k:  # no pivot by chance: as it was
                    cells, points = np.zeros(b - a, dtype=np.int64), np.arange(b - a)
                    at_home = np.ones(b - a, dtype=bool)
                else:
                    here = space.of(np.array([x for x, _ in both]), [d for _, d in both], percent)
                    idx = np.arange(k, len(both))
                    table = np.stack([here.distances(p, idx) for p in range(k)])
                    nearest, reach = table.min(axis=0), here.reach(idx)
                    # as in _join, but what counts as far must be alike in every task: it is told from the pivots
                    apart = np.stack([here.distances(p, np.arange(k)) for p in range(k)])
                    edge = np.median(apart[~np.eye(k, dtype=bool)]) - 2 * here.reach(np.arange(k)).max() if k > 2 else np.inf
                    edge = edge if edge > 2 * here.reach(np.arange(k)).max() else np.inf
                    cells, points = np.nonzero(np.vstack([(table <= nearest + 2 * reach) & (nearest < edge), nearest >= edge - reach]))
                    at_home = np.where(nearest >= edge, k, table.argmin(axis=0))[points] == cells
                new = mix64(np.uint64(region[a] % (1 << 64)) + cells.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(round_ + 1)).view(np.int64)
                for lo in range(0, len(points), 2000):
                    hi = lo + 2000
                    p = (points[lo:hi] + a).tolist()
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(new[lo:hi]), pa.array([node[i] for i in p], pa.int64()), pa.array([n[i] for i in p], pa.int64()), data.take(pa.array(p)), pa.array([home[i] and bool(x) for i, x in zip(p, at_home[lo:hi])], pa.bool_())],
                        names=["region", "node", "n", "data", "home"],
                    )

    return stream.mapInArrow(tidy(run), ROWS)
