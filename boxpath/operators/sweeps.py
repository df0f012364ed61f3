"""Tests and nearest nodes to the north, south, east and west in documents too large for a join of all their nodes.

A node of tile S has its x interval inside that of the context box and its upper edge at or below the lower edge of that
box; the other three sides are this one turned. Candidates are sorted by the edge that faces the context; blocks of
powers of two of them keep their low ends in order, with the least high end from each on. So a context finds its first
candidate in a number of steps that grows with the square of the logarithm of the document's size, and no pairs are made.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .axes import BOX, together

#: Tile: sign and column of a candidate's facing edge, column of the context's edge, and the ends that lie inside.
SIDES = {"S": (1, "y0", "y1", "x0", "x1"), "N": (-1, "y1", "y0", "x0", "x1"), "E": (1, "x0", "x1", "y0", "y1"), "W": (-1, "x1", "x0", "y0", "y1")}
#: The side from which positions count so that the nearest node of a tile comes first.
FACING = {"S": "N", "N": "S", "E": "W", "W": "E"}
FAR = np.iinfo(np.int64).max


class Front:
    """Candidates by key, with an interval each; finds the first that is not below a key and lies in an interval."""

    def __init__(self, key: np.ndarray, lo: np.ndarray, hi: np.ndarray):
        self.order = np.lexsort((lo, key))
        self.key, self.hi, lo = key[self.order], hi[self.order], lo[self.order]
        self.ends = np.unique(lo)
        self.lo, self.width = np.searchsorted(self.ends, lo), len(self.ends) + 2
        self.top = max(0, len(key) - 1).bit_length()
        n = 1 << self.top
        low = np.append(self.lo, np.full(n - len(key), len(self.ends)))
        high = np.append(self.hi, np.full(n - len(key), FAR))
        self.levels = []
        for level in range(self.top + 1):
            place = (np.arange(n) >> level) * self.width + low
            by = np.argsort(place, kind="stable")
            least = np.minimum.accumulate(high[by].reshape(-1, 1 << level)[:, ::-1], axis=1)[:, ::-1].ravel()
            self.levels.append((place[by], least))

    def _holds(self, level: int, at: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Whether the block of each position has a candidate inside low..high (low as a rank)."""
        place, least = self.levels[level]
        block = at >> level
        found = np.searchsorted(place, block * self.width + low)
        return (found < (block + 1) << level) & (least[np.minimum(found, len(least) - 1)] <= high)

    def first(self, key: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Position of the first candidate of at least a key inside low..high; -1 for none."""
        n, low = 1 << self.top, np.searchsorted(self.ends, low)
        at, hit = np.searchsorted(self.key, key), np.full(len(key), -1)
        for level in range(self.top + 1):
            whole = (at == 0) if level == self.top else (at >> level) & 1 == 1
            ask = np.flatnonzero((hit < 0) & (at < n) & whole)
            ok = self._holds(level, at[ask], low[ask], high[ask])
            hit[ask[ok]] = level
            at[ask[~ok]] += 1 << level
        for level in range(self.top - 1, -1, -1):
            ask = np.flatnonzero(hit > level)
            at[ask[~self._holds(level, at[ask], low[ask], high[ask])]] += 1 << level
        return np.where(hit >= 0, at, -1)

    def alike(self, first: np.ndarray, high: np.ndarray, at_once: int = 1 << 20):
        """(context, candidate) of all candidates inside the interval with the key of the first one, some at a time."""
        rank = np.unique(self.key, return_inverse=True)[1] * self.width + self.lo
        who = np.flatnonzero(first >= 0)
        start = first[who]
        end = np.searchsorted(rank, rank[start] - self.lo[start] + np.searchsorted(self.ends, high[who], side="right"))
        total, a = np.cumsum(end - start), 0
        while a < len(who):
            b = max(a + 1, int(np.searchsorted(total, (total[a - 1] if a else 0) + at_once, side="right")))
            count = end[a:b] - start[a:b]
            own = np.repeat(np.arange(a, b), count)
            at = np.arange(len(own)) - np.repeat(np.cumsum(count) - count, count) + start[own]
            inside = self.hi[at] <= high[who[own]]
            yield who[own[inside]], self.order[at[inside]]
            a = b


def _columns(table, prefix: str) -> dict:
    return {c: table[prefix + c].to_numpy().astype(np.int64) for c in ("node_id", *BOX)}


def _front(side: str, w: dict, u: dict):
    sign, face, edge, a, b = SIDES[side]
    return Front(sign * w[face], w[a], w[b]), (sign * u[edge], u[a], u[b])


def _sides(contexts: DataFrame, candidates: DataFrame):
    u = contexts.where("doc_id is not null and x0 is not null").select(F.col("doc_id").alias("u_doc_id"), *[F.col(c).alias(f"u_{c}") for c in ("node_id", *BOX)])
    w = candidates.where("doc_id is not null and visible and x0 is not null").select(F.col("doc_id").alias("w_doc_id"), *[F.col(c).alias(f"w_{c}") for c in ("node_id", *BOX)])
    return u.groupBy("u_doc_id").cogroup(w.groupBy("w_doc_id"))


def having(rows: DataFrame, candidates: DataFrame, axis: str, some: bool = True) -> DataFrame:
    """rows with some (or no) candidate to the sides of an axis (N, S, E, W or any union of them)."""

    def run(left, right):
        import pyarrow as pa

        if not left.num_rows or not right.num_rows:
            return pa.table({"doc_id": pa.array([], pa.int64()), "node_id": pa.array([], pa.int32())})
        u, w = _columns(left, "u_"), _columns(right, "w_")
        found = np.zeros(left.num_rows, dtype=bool)
        for side in axis.split("|"):
            front, asked = _front(side, w, u)
            found |= front.first(*asked) >= 0
        node = np.unique(u["node_id"][found])
        return pa.table({"doc_id": pa.array(np.full(len(node), left["u_doc_id"][0].as_py())), "node_id": pa.array(node.astype(np.int32))})

    hits = _sides(rows, candidates).applyInArrow(run, "doc_id long, node_id int")
    return together(rows, hits, ["doc_id", "node_id"], "left_semi" if some else "left_anti")


def nearest(contexts: DataFrame, candidates: DataFrame, side: str) -> DataFrame:
    """(doc_id, c_node_id, node_id): the candidates of a side whose facing edge is the nearest to each distinct context node."""

    def run(left, right):
        import pyarrow as pa

        pairs = []
        if left.num_rows and right.num_rows:
            u, w = _columns(left, "u_"), _columns(right, "w_")
            front, asked = _front(side, w, u)
            pairs = [(u["node_id"][i], w["node_id"][j]) for i, j in front.alike(front.first(*asked), asked[2])]
        a, b = (np.concatenate(c).astype(np.int32) for c in zip(*pairs)) if pairs else (np.zeros(0, dtype=np.int32),) * 2
        doc = left["u_doc_id"][0].as_py() if len(a) else 0
        return pa.table({"doc_id": pa.array(np.full(len(a), doc, dtype=np.int64)), "c_node_id": pa.array(a), "node_id": pa.array(b)})

    return _sides(contexts, candidates).applyInArrow(run, "doc_id long, c_node_id int, node_id int")
