"""Points in Spark, packed: a row of the table is a block of points as arrays, and equal points stand there once.

Equal points have equal links in every pass, as links follow from the point and its last links alone. So a block
holds each different point with the ids that share it, and sums count it as often as it has ids.
"""

from __future__ import annotations

import copy
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel, protograph, seeding
from .kernel import Counters, State
from .points import SparkPoints, matrix, one_blas_thread, remove, validate_ids
from .protograph import Graph

#: Bytes of points in a block and in a task that packs them.
BLOCK, TASK = 2 << 20, 32 << 20
POINTS = "ids binary, place binary, x binary"
LINKS = "protos binary, weights binary, sums binary, near binary, reach binary"


@contextmanager
def finer(spark) -> Iterator[None]:
    """Several tasks for each core where the blocks are read, so that no core waits long for the last ones."""
    key = "spark.sql.files.minPartitionNum"
    before = spark.conf.get(key, None)
    spark.conf.set(key, str(4 * spark.sparkContext.defaultParallelism))
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def pack(df: DataFrame, n: int, d: int) -> DataFrame:
    """Blocks of the points: ids, the place of each id's point in the block, and the points (rows of d)."""
    rows = max(64, BLOCK // (8 * max(1, d)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, places, xs, size = [], [], [], 0

        def block() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([np.concatenate(v).tobytes()], pa.binary()) for v in (ids, places, xs)], names=["ids", "place", "x"])

        for whole in batches:
            for lo in range(0, whole.num_rows, rows):
                b = whole.slice(lo, rows)
                x = matrix(b.column(1))
                new = np.ones(len(x), bool)
                new[1:] = (x[1:] != x[:-1]).any(1)  # equal points are neighbours, as the rows come by their hashes
                ids.append(np.asarray(b.column(0), dtype=np.int64))
                places.append((np.cumsum(new) - 1 + size).astype(np.int32))
                xs.append(x[new])
                size += int(new.sum())
                if size >= rows or sum(map(len, ids)) >= 16 * rows:
                    yield block()
                    ids, places, xs, size = [], [], [], 0
        if ids:
            yield block()

    parts = max(8, -(-8 * n * max(1, d) // TASK))
    key = F.xxhash64("x")
    return df.select("id", "x").repartition(parts, key).sortWithinPartitions(key).mapInArrow(run, POINTS)


def values(cell: pa.Scalar, kind, width: int = 0) -> np.ndarray:
    v = np.frombuffer(cell.as_buffer(), kind)
    return v.reshape(-1, width) if width else v


def map_blocks(blocks: DataFrame, state: State, d: int, l: int, prune: bool, scan: str, chunk: int, linked: bool, lists: str = "") -> DataFrame:  # noqa: E741
    """The blocks with the links of their points, and the counters of each block.

    lists: "make" the lists of the points' nearest prototypes, or "use" those of the last pass, which hold as long as the
    prototypes stay where they are.
    """
    shared = blocks.sparkSession.sparkContext.broadcast(state)  # prototypes, within the planner's bound

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = shared.value
        screen = None if prune else kernel.Screen(state)
        screen = screen if screen and screen.fits(l) else None
        step = 1024 if screen else max(64, min(8192, 4_000_000 // len(state.a)))
        for b in batches:
            for r in range(b.num_rows):
                x = values(b.column(2)[r], np.float64, d)
                last = (values(b.column(3)[r], np.int32, l).astype(np.int64), values(b.column(4)[r], np.float64, l)) if linked else None
                got, near, c, lo = [], [], Counters(), 0
                old = (values(b.column(5)[r], np.int32, kernel.Screen.LISTED), values(b.column(6)[r], np.float64)) if lists == "use" and len(b.column(5)[r].as_buffer()) else None
                with one_blas_thread():
                    while lo < len(x):
                        n = min(step, kernel.PROBE) if prune and not lo and not state.loose else step
                        s = slice(lo, lo + n)
                        prev = None if last is None else (last[0][s], last[1][s])
                        if screen and (lists == "make" or old):
                            near.append((old[0][s], old[1][s]) if old else screen.lists(x[s]))
                        got.append(screen.links(x[s], l, prev, near[-1] if near else None) if screen else kernel.links_batch(x[s], state, l, prev, prune=prune, scan=scan, chunk=chunk))
                        c.add(got[-1].counters)
                        lo += n
                cat = lambda f, kind: np.concatenate([getattr(g, f) for g in got]).astype(kind)  # noqa: E731, B023
                sums = np.stack([cat("d_next", np.float64), cat("d_sum", np.float64)], 1)
                cells = [b.column(0)[r : r + 1], b.column(1)[r : r + 1], b.column(2)[r : r + 1], *[pa.array([v.tobytes()], pa.binary()) for v in (cat("protos", np.int32), cat("weights", np.float64), sums, *([np.concatenate([v[f] for v in near]).astype(kind) for f, kind in ((0, np.int32), (1, np.float64))] if near else [np.zeros(0)] * 2))]]
                yield pa.RecordBatch.from_arrays([*cells, pa.array([[c.bound_pairs, c.exact_pairs, c.head_const, c.tail_pairs]], pa.list_(pa.int64()))], names=["ids", "place", "x", "protos", "weights", "sums", "near", "reach", "counts"])

    cols = ["ids", "place", "x", *(["protos", "weights"] if linked else []), *(["near", "reach"] if lists == "use" else [])]
    return blocks.select(*cols).mapInArrow(run, f"{POINTS}, {LINKS}, counts array<long>")


def reduce_blocks(linked: DataFrame, m: int, l: int, parts: int = 12) -> tuple[Graph, Counters]:  # noqa: E741
    """Masses, pair sums, alpha and counters: sums of each task by ranges of prototypes, then of each range, as arrays."""
    width = -(-m // parts)
    schema = "part int, key binary, g binary"
    cell = lambda v: pa.array([v.tobytes()], pa.binary())
    row = lambda p, k, g: pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), cell(k), cell(g)], names=["part", "key", "g"])

    def squash(keys: list, gs: list) -> tuple[np.ndarray, np.ndarray]:
        at, back = np.unique(np.concatenate(keys), return_inverse=True)
        return at, np.bincount(back, np.concatenate(gs), len(at))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, gs, held, mass, rest = [], [], 0, np.zeros(m), np.zeros(6)
        for b in batches:
            for r in range(b.num_rows):
                times = np.bincount(values(b.column(0)[r], np.int32))
                protos, weights, sums = values(b.column(1)[r], np.int32, l).astype(np.int64), values(b.column(2)[r], np.float64, l), values(b.column(3)[r], np.float64, 2)
                own, i, j, g = protograph.reduce_batch(protos, weights, m, times)
                mass += own
                keys.append(i * m + j)
                gs.append(g)
                held += len(g)
                rest += [float(times @ (l / 2 * sums[:, 0] - sums[:, 1] / 2)), times.sum(), *b.column(4)[r].as_py()]
                if held > 4_000_000:
                    k, g = squash(keys, gs)
                    keys, gs, held = [k], [g], 0
        if not keys:
            return
        k, g = squash(keys, gs)
        edge = np.searchsorted(k, np.arange(parts + 1, dtype=np.int64) * width * m)
        yield row(-1, np.arange(m + 6), np.concatenate([mass, rest]))
        for p in range(parts):
            if edge[p] < edge[p + 1]:
                yield row(p, k[edge[p] : edge[p + 1]], g[edge[p] : edge[p + 1]])

    def join(t: pa.Table) -> pa.Table:
        k, g = squash([values(v, np.int64) for v in t.column("key")], [values(v, np.float64) for v in t.column("g")])
        return pa.Table.from_batches([row(t.column("part")[0].as_py(), k, g)])

    t = linked.select("place", "protos", "weights", "sums", "counts").mapInArrow(run, schema).groupBy("part").applyInArrow(join, schema).toArrow()  # non-zeros of a sparse m x m matrix
    mass, rest, keys, gs = np.zeros(m), np.zeros(6), [], []
    order = np.argsort(t.column("part").to_numpy())
    for r in order.tolist():
        k, g = values(t.column("key")[r], np.int64), values(t.column("g")[r], np.float64)
        if t.column("part")[r].as_py() < 0:
            mass, rest = g[:m].copy(), g[m:]
        else:
            keys.append(k)
            gs.append(g)
    key = np.concatenate(keys) if keys else np.zeros(0, np.int64)
    n = int(rest[1])
    return Graph(mass, key // m, key % m, np.concatenate(gs) if gs else np.zeros(0), rest[0] / max(n, 1), n), Counters(*rest[2:].astype(int).tolist())


def sum_blocks(linked: DataFrame, m: int, d: int, l: int) -> tuple[np.ndarray, np.ndarray]:  # noqa: E741
    """Weighted sums of the linked points, and weights, of all prototypes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, seen = np.zeros((m, d + 1)), False
        for b in batches:
            for r in range(b.num_rows):
                seen, x = True, values(b.column(1)[r], np.float64, d)
                p, w = values(b.column(2)[r], np.int32), values(b.column(3)[r], np.float64, l) * np.bincount(values(b.column(0)[r], np.int32))[:, None]
                order = np.argsort(p, kind="stable")
                at = np.flatnonzero(np.diff(p[order], prepend=-1))
                one = np.concatenate([x, np.ones((len(x), 1))], 1)
                total[p[order][at]] += np.add.reduceat(one[order // l] * w.ravel()[order][:, None], at, axis=0)
        if seen:
            k = np.flatnonzero(total[:, d])
            yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), pa.array(list(total[k]), pa.list_(pa.float64()))], names=["proto_id", "s"])

    part = linked.select("place", "x", "protos", "weights").mapInArrow(run, "proto_id int, s array<double>")
    t = part.groupBy("proto_id").agg(*[F.sum(F.col("s")[k]).alias(f"s{k}") for k in range(d + 1)]).select("proto_id", F.array(*[f"s{k}" for k in range(d + 1)]).alias("s")).toArrow()  # m rows, within the planner's bound
    out = np.zeros((m, d + 1))
    out[t.column("proto_id").to_numpy()] = matrix(t.column("s"))
    return out[:, :d], out[:, d]


class PackedPoints(SparkPoints):
    """SparkPoints whose table is packed once, and whose passes rewrite the blocks with their links."""

    def __init__(self, df: DataFrame, n: int, d: int, folder: str):
        super().__init__(df, n, d, folder)
        self.listed, self.since = False, 0
        out, at = pack(self.df, n, d), f"{folder}/packed"
        out.write.parquet(at)
        self.blocks = self.spark.read.schema(out.schema).parquet(at)
        self.df = self._flat(lambda b, r: [values(b.column(0)[r], np.int64), values(b.column(2)[r], np.float64, d)[values(b.column(1)[r], np.int32)]], "id long, x array<double>")

    def afresh(self, folder: str) -> PackedPoints:
        """The same blocks for another fit, with a folder of its own."""
        out = copy.copy(self)
        out.folder, out.turn, out.last, out.held, out.listed, out.since = folder, 0, None, None, False, 0
        return out

    def _flat(self, rows, schema: str) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for r in range(b.num_rows):
                    got = rows(b, r)
                    yield pa.RecordBatch.from_arrays([pa.array(v) if v.ndim == 1 else pa.ListArray.from_arrays(np.arange(0, v.size + 1, v.shape[1], dtype=np.int32), v.ravel()) for v in got], names=[c.split()[0] for c in schema.split(", ")])

        return self.blocks.select("ids", "place", "x").mapInArrow(run, schema)

    def ids_frame(self) -> DataFrame:
        return self._flat(lambda b, r: [values(b.column(0)[r], np.int64)], "id long")

    def sample(self, m: int, seed: int) -> np.ndarray:
        ids = np.asarray(seeding.uniform(self.ids_frame(), m, seed).toArrow().column("id"), dtype=np.int64)
        wanted, d = np.sort(ids), self.d

        def chosen(b: pa.RecordBatch, r: int) -> list[np.ndarray]:
            own, place = values(b.column(0)[r], np.int64), values(b.column(1)[r], np.int32)
            at = np.flatnonzero(np.isin(own, wanted))
            return [own[at], values(b.column(2)[r], np.float64, d)[place[at]]]

        t = self._flat(chosen, "id long, x array<double>").toArrow()
        got, x = np.asarray(t.column("id")), matrix(t.column("x"))
        return x[np.argsort(got)[np.searchsorted(wanted, ids)]] if len(ids) else x

    def links(self, state: State, l: int, prune: bool, scan: str, chunk: int) -> tuple[Graph, Counters]:  # noqa: E741
        before, state.loose = self.last, False
        lists = "use" if self.listed else "make" if before is None or self.since else ""  # a pass after a recentring may be the only one
        self.listed, self.since = bool(lists), self.since + 1
        at = f"{self.folder}/pass{self.turn}"
        out = map_blocks(self.blocks if before is None else before, state, self.d, l, prune, scan, chunk, linked=before is not None, lists=lists)
        with finer(self.spark):
            out.write.parquet(at)
        self.turn += 1
        self.last = self.spark.read.schema(out.schema).parquet(at)
        if before is not None and self.held != self.turn - 2:
            remove(self.spark, f"{self.folder}/pass{self.turn - 2}")
        self.l = l
        return reduce_blocks(self.last, len(state.a), l)

    def recenter(self, a: np.ndarray) -> np.ndarray:
        total, mass = sum_blocks(self.last, len(a), self.d, self.l)
        out, live = a.copy(), mass > protograph.LEAST
        self.listed, self.since = False, 0
        out[live] = total[live] / mass[live][:, None]
        return out

    def labels_frame(self, comp: np.ndarray) -> DataFrame:
        l, comp = self.l, comp.astype(np.int32)  # noqa: E741

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for r in range(b.num_rows):
                    protos, weights = values(b.column(2)[r], np.int32, l), values(b.column(3)[r], np.float64, l)
                    own = comp[np.take_along_axis(protos, weights.argmax(1)[:, None], 1)[:, 0]]
                    yield pa.RecordBatch.from_arrays([pa.array(values(b.column(0)[r], np.int64)), pa.array(own[values(b.column(1)[r], np.int32)])], names=["id", "cluster"])

        return self.last.select("ids", "place", "protos", "weights").mapInArrow(run, "id long, cluster int")


def from_frame(df: DataFrame, n: int, d: int, folder: str) -> PackedPoints:
    """The packed points of a frame; raises on repeated ids."""
    pts = PackedPoints(df, n, d, f"{folder}/fit-{uuid.uuid4().hex}")
    validate_ids(pts.ids_frame())
    return pts
