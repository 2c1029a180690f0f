"""Neighbours and ranges of points by boxes: exact searches that take distances only between boxes that can hold them.

``Leaves`` cuts the points at medians into boxes of a few hundred; a search takes the boxes of a leaf's surroundings in order
of their distance and stops where no box can hold a closer point.  What a leaf needs is bounded, so leaves are taken
one by one (``each``) or, with the points broadcast within the planner's bound, dealt to Spark's tasks (``spread``).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..plans import planner
from . import kernel

#: Points of a leaf, pairs whose distances are held at once, and entries up to which distances are taken by differences.
LEAF, PAIRS, DIRECT = 256, 1_000_000, 16


class Leaves:
    def __init__(self, x: np.ndarray, size: int = LEAF):
        n, todo, ends = len(x), [(0, len(x))] if len(x) else [], []
        order = np.arange(n)
        while todo:
            lo, hi = todo.pop()
            if hi - lo <= size:
                ends.append((lo, hi))
                continue
            at = order[lo:hi]
            part = x[at]
            dim = int((part.max(0) - part.min(0)).argmax())
            mid = (hi - lo) // 2
            order[lo:hi] = at[np.argpartition(part[:, dim], mid)]
            todo += [(lo, lo + mid), (lo + mid, hi)]
        ends.sort()
        for lo, hi in ends:
            order[lo:hi].sort()
        self.order, self.x, self.n = order, x[order], n
        self.starts = np.array([lo for lo, _ in ends] + [n])
        at = self.starts[:-1]
        self.lo, self.hi = (f.reduceat(self.x, at, axis=0) if n else self.x for f in (np.minimum, np.maximum))
        # what rounding may add to a distance by the expanded square
        self.slack = 0.0 if x.shape[1] <= DIRECT or not n else 1e-9 * float((x**2).sum(1).max())

    def __len__(self) -> int:
        return len(self.starts) - 1

    def gaps(self, leaf: int) -> np.ndarray:
        """A lower bound of the squared distances between the points of a leaf and those of each leaf."""
        gap = np.maximum(np.maximum(self.lo - self.hi[leaf], self.lo[leaf] - self.hi), 0)
        return (gap**2).sum(1) * (1 - 1e-9) - self.slack

    def reaches(self, q: np.ndarray, leaves: np.ndarray) -> np.ndarray:
        """The same between given points and each of the leaves."""
        out = np.zeros((len(q), len(leaves)))
        for k in range(q.shape[1]):
            gap = np.maximum(np.maximum(self.lo[leaves, k][None] - q[:, k, None], q[:, k, None] - self.hi[leaves, k][None]), 0)
            out += gap * gap
        return out * (1 - 1e-9) - self.slack

    def span(self, leaf: int) -> slice:
        return slice(self.starts[leaf], self.starts[leaf + 1])

    def rows(self, leaves: np.ndarray) -> np.ndarray:
        return np.concatenate([np.arange(self.starts[i], self.starts[i + 1]) for i in leaves])

    def distances(self, q: np.ndarray, c: np.ndarray) -> np.ndarray:
        if q.shape[1] > DIRECT:
            return kernel.sq_l2(q, c)
        out = np.zeros((len(q), len(c)))
        for k in range(q.shape[1]):
            d = q[:, k, None] - c[None, :, k]
            d *= d
            out += d
        return out

    def knn(self, leaf: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """The k closest other points of each point of a leaf (fewer, if there are no more): positions and squared distances, ties to the smaller position."""
        s = self.span(leaf)
        q, own, k = self.x[s], self.order[s], min(k, self.n - 1)
        ids, best = np.full((len(q), k), self.n), np.full((len(q), k), np.inf)
        gap = self.gaps(leaf)
        turn = np.argsort(gap, kind="stable")
        at, step, most = 0, 1, max(1, PAIRS // (LEAF * LEAF))
        while k and at < len(turn) and gap[turn[at]] <= best[:, -1].max():
            some = turn[at : at + step]
            some = some[gap[some] <= best[:, -1].max()]
            at, step = at + step, min(2 * step, most)
            open_ = self.reaches(q, some) <= best[:, -1:]
            r, some = np.flatnonzero(open_.any(1)), some[open_.any(0)]  # points that these boxes can still bring closer ones
            if not len(r):
                continue
            c = self.rows(some)
            c = c[np.argsort(self.order[c])]
            d = self.distances(q[r], self.x[c])
            d[own[r][:, None] == self.order[c][None]] = np.inf
            j, e = kernel.nearest(d, min(k, len(c)))
            i, e = np.concatenate([ids[r], np.where(np.isinf(e), self.n, self.order[c][j])], 1), np.concatenate([best[r], e], 1)
            first = np.lexsort((i, e), axis=1)[:, :k]
            ids[r], best[r] = np.take_along_axis(i, first, 1), np.take_along_axis(e, first, 1)
        return ids, best

    def _near(self, leaf: int, most: float, live: np.ndarray | None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        q = np.arange(self.starts[leaf], self.starts[leaf + 1])
        q = q if live is None else q[live[self.order[q]]]
        found = np.flatnonzero(self.gaps(leaf) <= most)
        c = self.rows(found)
        c = c if live is None else c[live[self.order[c]]]
        for lo in range(0, len(c) if len(q) else 0, max(1, PAIRS // 4 // max(1, len(q)))):
            part = c[lo : lo + max(1, PAIRS // 4 // max(1, len(q)))]
            yield q, part, self.distances(self.x[q], self.x[part]) <= most

    def within(self, leaf: int, most: float, live: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """A forest that ties the points (of ``live``, by position) of a leaf to those within a squared distance: two arrays of positions."""
        i, j = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for q, c, near in self._near(leaf, most, live):
            a, b = np.nonzero(near)
            i, j = forest(np.concatenate([i, self.order[q[a]]]), np.concatenate([j, self.order[c[b]]]))
        return i, j

    def count(self, leaf: int, most: float) -> np.ndarray:
        """Points within a squared distance of each point of a leaf, itself counted."""
        out = np.zeros(self.starts[leaf + 1] - self.starts[leaf], np.int64)
        for _, _, near in self._near(leaf, most, None):
            out += near.sum(1)
        return out

    def lowest(self, leaf: int, most: float, label: np.ndarray, live: np.ndarray) -> np.ndarray:
        """The smallest label (by position) of the live points within a squared distance of each point of a leaf; n if there is none."""
        s = self.span(leaf)
        out, c = np.full(s.stop - s.start, self.n), self.rows(np.flatnonzero(self.gaps(leaf) <= most))
        c = c[live[self.order[c]]]
        step = max(1, PAIRS // 4 // len(out))
        for lo in range(0, len(c), step):
            part = c[lo : lo + step]
            out = np.minimum(out, np.where(self.distances(self.x[s], self.x[part]) <= most, label[self.order[part]][None], self.n).min(1))
        return out


def forest(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each end of the given edges with the smallest end of its component, roots left out."""
    ends, back = np.unique(np.concatenate([i, j]), return_inverse=True)
    root = roots(len(ends), back[: len(i)], back[len(i) :])
    live = root != np.arange(len(ends))
    return ends[live], ends[root[live]]


def roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The smallest member of each member's component, by hooking and pointer jumping on whole arrays."""
    parent = np.arange(n)
    while True:
        a, b = parent[i], parent[j]
        split = a != b
        if not split.any():
            return parent
        i, j, a, b = i[split], j[split], a[split], b[split]
        np.minimum.at(parent, np.maximum(a, b), np.minimum(a, b))
        while True:
            up = parent[parent]
            if (up == parent).all():
                break
            parent = up


def each(leaves: Leaves, f: Callable) -> np.ndarray:
    """f of each leaf, an array with a row for each of its points, in order of position; on the driver."""
    found = [f(i) for i in range(len(leaves))]
    out = np.empty((leaves.n, *found[0].shape[1:]), found[0].dtype)
    out[leaves.order] = np.concatenate(found)
    return out


def spread(spark: SparkSession, leaves: Leaves, f: Callable, schema: str, *more) -> DataFrame:
    """Rows that f(leaves, leaf, *more) gives as a record batch, by Spark's tasks."""
    held = leaves.x.nbytes + leaves.order.nbytes + sum(m.nbytes for m in more if isinstance(m, np.ndarray))
    if held > planner.BROADCAST_BYTES:
        raise ValueError(f"{leaves.n} points take {held} bytes, over the bound of a broadcast")
    shared = spark.sparkContext.broadcast((leaves, more))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leaves, more = shared.value
        for b in batches:
            for i in b.column(0).to_pylist():
                yield f(leaves, i, *more)

    parts = max(1, min(len(leaves), 8 * spark.sparkContext.defaultParallelism))
    return spark.range(0, len(leaves), 1, parts).mapInArrow(run, schema)


def neighbour_rows(leaves: Leaves, leaf: int, k: int, ids: np.ndarray) -> pa.RecordBatch:
    """i, j: ids of a leaf's points and of their k neighbours."""
    near, _ = leaves.knn(leaf, k)
    own = leaves.order[leaves.span(leaf)]
    return pa.RecordBatch.from_arrays([pa.array(ids[np.repeat(own, near.shape[1])]), pa.array(ids[near.ravel()])], names=["i", "j"])


def cross_rows(leaves: Leaves, leaf: int, k: int, who: np.ndarray) -> pa.RecordBatch:
    """i, j, c: neighbours of a leaf's points by the groups of both ends, the smaller one first; those inside a group are left out."""
    near, _ = leaves.knn(leaf, k)
    a, b = who[np.repeat(leaves.order[leaves.span(leaf)], near.shape[1])], who[near.ravel()]
    pairs, n = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)])[:, a != b], axis=1, return_counts=True)
    return pa.RecordBatch.from_arrays([pa.array(pairs[0], pa.int32()), pa.array(pairs[1], pa.int32()), pa.array(n, pa.int64())], names=["i", "j", "c"])


def reach_rows(leaves: Leaves, leaf: int, k: int) -> pa.RecordBatch:
    """at, near, d: a leaf's points by position, their k neighbours and the squared distances."""
    near, d = leaves.knn(leaf, k)
    lists = lambda v: pa.ListArray.from_arrays(pa.array(np.arange(0, v.size + 1, max(1, v.shape[1]), dtype=np.int32)[: len(v) + 1]) if v.size else pa.array(np.zeros(len(v) + 1, np.int32)), pa.array(v.ravel()))
    return pa.RecordBatch.from_arrays([pa.array(leaves.order[leaves.span(leaf)]), lists(near), lists(d)], names=["at", "near", "d"])


def forest_rows(leaves: Leaves, leaf: int, most: float, live: np.ndarray) -> pa.RecordBatch:
    i, j = leaves.within(leaf, most, live)
    return pa.RecordBatch.from_arrays([pa.array(i), pa.array(j)], names=["i", "j"])


def count_rows(leaves: Leaves, leaf: int, most: float, ids: np.ndarray) -> pa.RecordBatch:
    """id, n: points within a squared distance of a leaf's points, themselves not counted."""
    return pa.RecordBatch.from_arrays([pa.array(ids[leaves.order[leaves.span(leaf)]]), pa.array(leaves.count(leaf, most) - 1)], names=["id", "n"])
