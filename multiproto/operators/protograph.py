"""The prototype-to-prototype graph: masses, affinity, components and blocks.

The affinity is never taken from an n x m matrix: each row of links adds its outer product
of weights, and the square roots of the masses divide after the sum.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import planner

LEAST = 1e-15


@dataclass
class Graph:
    """Reduction of one links pass."""

    mass: np.ndarray
    i: np.ndarray  # pairs i <= j with their sums of weight products
    j: np.ndarray
    g: np.ndarray
    alpha: float
    n: int

    def affinity(self) -> np.ndarray:
        """Dense affinity (small m only)."""
        m = len(self.mass)
        out = np.zeros((m, m))
        root = np.sqrt(np.maximum(self.mass, LEAST))
        v = self.g / (root[self.i] * root[self.j])
        out[self.i, self.j] = v
        out[self.j, self.i] = v
        return out


class Sparse:
    """A symmetric matrix by its entries, for blocks too large to be held whole; products run in threads."""

    STEP = 1 << 18

    def __init__(self, i: np.ndarray, j: np.ndarray, v: np.ndarray, n: int):
        other = i != j
        rows, cols, v = np.concatenate([i, j[other]]), np.concatenate([j, i[other]]), np.concatenate([v, v[other]])
        order = np.argsort(rows, kind="stable")
        self.n, self.cols, self.values = n, cols[order], v[order]
        self.start = np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=n))])
        cut = np.searchsorted(self.start, np.arange(0, len(v) + self.STEP, self.STEP))
        self.spans = [(lo, hi) for lo, hi in zip(cut, np.minimum(cut[1:], n)) if lo < hi]

    def __len__(self) -> int:
        return self.n

    def __matmul__(self, x: np.ndarray) -> np.ndarray:
        from concurrent.futures import ThreadPoolExecutor

        xt = np.ascontiguousarray(x.T if x.ndim == 2 else x[None])
        out = np.zeros((len(xt), self.n))

        def part(span: tuple[int, int]) -> None:
            lo, hi = span
            at, end = self.start[lo], self.start[hi]
            full = lo + np.flatnonzero(np.diff(self.start[lo : hi + 1]))
            if len(full):
                for to, v in zip(out, xt):
                    to[full] = np.add.reduceat(np.take(v, self.cols[at:end]) * self.values[at:end], self.start[full] - at)

        with ThreadPoolExecutor(planner.threads()) as pool:
            list(pool.map(part, self.spans))
        return out.T if x.ndim == 2 else out[0]

    def trace(self) -> float:
        return float(self.values[self.cols == np.repeat(np.arange(self.n), np.diff(self.start))].sum())

    def __array__(self, dtype=None, copy=None) -> np.ndarray:
        out = np.zeros((self.n, self.n), dtype or np.float64)
        out[np.repeat(np.arange(self.n), np.diff(self.start)), self.cols] = self.values
        return out


#: Prototypes of a block from which it is held by its entries.
SPARSE = 2048


@dataclass
class Block:
    """One diagonal block: prototype ids and the affinity among them."""

    ids: np.ndarray
    matrix: np.ndarray | Sparse


def reduce_batch(protos: np.ndarray, weights: np.ndarray, m: int, times: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Masses and pair sums (i, j, g) of a batch of links, combined in place; a row counts as often as times says."""
    w = np.where(weights > LEAST, weights, 0)
    mass = np.bincount(protos.ravel(), (w if times is None else w * times[:, None]).ravel(), m)
    l = protos.shape[1]  # noqa: E741
    p, q = np.triu_indices(l)
    a, b = protos[:, p], protos[:, q]
    key = (np.minimum(a, b).astype(np.int64) * m + np.maximum(a, b)).ravel()
    g = (w[:, p] * w[:, q] if times is None else w[:, p] * w[:, q] * times[:, None]).ravel()
    live = g > 0
    if m * m <= 4_000_000:
        total = np.bincount(key[live], g[live], m * m)
        at = np.flatnonzero(total)
        return mass, at // m, at % m, total[at]
    at, back = np.unique(key[live], return_inverse=True)
    return mass, at // m, at % m, np.bincount(back, g[live])


def components(graph: Graph) -> np.ndarray:
    """Component of each prototype, numbered by smallest prototype; -1 for one that nothing is linked to."""
    m = len(graph.mass)
    parent = np.arange(m)
    i, j = graph.i[graph.i != graph.j], graph.j[graph.i != graph.j]
    while True:  # hooking and pointer jumping on whole arrays
        low = np.minimum(parent[i], parent[j])
        new = parent.copy()
        np.minimum.at(new, parent[i], low)
        np.minimum.at(new, parent[j], low)
        new = new[new]
        if (new == parent).all():
            break
        parent = new
    out = np.full(m, -1)
    live = graph.mass > LEAST
    out[live] = np.unique(parent[live], return_inverse=True)[1]
    return out


def sizes(mass: np.ndarray, comp: np.ndarray) -> np.ndarray:
    """Points of each component: the sum of its prototypes' masses."""
    live = comp >= 0
    return np.bincount(comp[live], mass[live]) if live.any() else np.zeros(0)


def blocks(graph: Graph, comp: np.ndarray) -> list[Block]:
    root = np.sqrt(np.maximum(graph.mass, LEAST))
    v = graph.g / (root[graph.i] * root[graph.j])
    order = np.argsort(comp, kind="stable")
    place = np.empty(len(comp), np.int64)
    out, edge = [], comp[graph.i]
    for b in range(comp.max(initial=-1) + 1):
        ids = np.flatnonzero(comp == b)
        place[ids] = np.arange(len(ids))
        e = edge == b
        r, c = place[graph.i[e]], place[graph.j[e]]
        if len(ids) > SPARSE:
            out.append(Block(ids, Sparse(r, c, v[e], len(ids))))
            continue
        m = np.zeros((len(ids), len(ids)))
        m[r, c] = v[e]
        m[c, r] = v[e]
        out.append(Block(ids, m))
    del order
    return out


# -- the same steps on DataFrames -------------------------------------------------------------
def long_links(links: DataFrame) -> DataFrame:
    """id, proto_id, w of links with positive weight."""
    return links.select("id", F.explode(F.arrays_zip("protos", "weights")).alias("z")).select("id", F.col("z.protos").alias("proto_id"), F.col("z.weights").alias("w")).filter(F.col("w") > LEAST)


def masses(links: DataFrame) -> DataFrame:
    return long_links(links).groupBy("proto_id").agg(F.sum("w").alias("mass"))


def affinity(links: DataFrame) -> DataFrame:
    """i, j, g (i <= j) of the affinity: row outer products, summed, then scaled by the broadcast masses."""
    pair = F.transform(F.arrays_zip("protos", "weights"), lambda a: F.transform(F.arrays_zip("protos", "weights"), lambda b: F.struct(a["protos"].alias("i"), b["protos"].alias("j"), (a["weights"] * b["weights"]).alias("v"))))
    raw = links.select(F.explode(F.flatten(pair)).alias("e")).select("e.*").filter((F.col("i") <= F.col("j")) & (F.col("v") > 0)).groupBy("i", "j").agg(F.sum("v").alias("v"))
    mass = masses(links)
    a, b = mass.toDF("i", "mi"), mass.toDF("j", "mj")
    return raw.join(a, "i").join(b, "j").select("i", "j", (F.col("v") / F.sqrt(F.col("mi") * F.col("mj"))).alias("g"))


def component_table(aff: DataFrame) -> DataFrame:
    """proto_id, component (the smallest prototype of it) by rounds of smallest labels, for graphs past the driver's bound."""
    edges = aff.filter("i <> j").select("i", "j").unionByName(aff.filter("i <> j").select(F.col("j").alias("i"), F.col("i").alias("j")))
    labels = aff.select(F.col("i").alias("proto_id")).union(aff.select("j")).distinct().withColumn("component", F.col("proto_id"))
    while True:
        near = edges.join(labels, edges["j"] == labels["proto_id"]).groupBy("i").agg(F.min("component").alias("low"))
        new = labels.join(near, labels["proto_id"] == near["i"], "left").select("proto_id", F.col("component").alias("old"), F.least("component", F.coalesce("low", "component")).alias("component"))
        new = new.checkpoint() if new.sparkSession.sparkContext.getCheckpointDir() else new.persist()
        if not new.filter("old <> component").limit(1).count():
            return new.select("proto_id", "component")
        labels = new.select("proto_id", "component")
