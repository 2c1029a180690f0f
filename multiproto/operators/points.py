"""Points (id, x and perhaps label): checks, and the two places where passes over them run.

``LocalPoints`` holds a small set in arrays on the driver (bounded by the planner);
``SparkPoints`` leaves the set where it is and runs the same kernels in Arrow maps: a pass
rewrites the points with their new links in place (narrow, no join), and only masses, pair
sums, alpha and counters are reduced.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import planner
from . import kernel, protograph, seeding
from .kernel import Counters, Links, State
from .protograph import Graph


def validate(df: DataFrame) -> tuple[int, int]:
    """Rows and dimensions; raises on null or repeated ids, ragged, null or non-finite vectors."""
    n, d = validate_vectors(df)
    validate_ids(df)
    return n, d


def validate_vectors(df: DataFrame) -> tuple[int, int]:
    bad = F.col("x").isNull() | F.exists("x", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    r = df.agg(F.count("*").alias("n"), F.count_if(F.col("id").isNull()).alias("null_ids"), F.count_if(bad).alias("bad"), F.min(F.size("x")).alias("lo"), F.max(F.size("x")).alias("hi")).first()
    if r.null_ids or r.bad:
        raise ValueError(f"{r.null_ids} null ids, {r.bad} null or non-finite vectors")
    if r.n and r.lo != r.hi:
        raise ValueError(f"vectors have {r.lo} to {r.hi} entries")
    return r.n, r.lo or 0


def validate_ids(df: DataFrame) -> None:
    again = df.groupBy("id").count().filter("count > 1").limit(1).count()
    if again:
        raise ValueError("repeated ids")


def drop_bad(df: DataFrame) -> DataFrame:
    return df.filter(F.col("id").isNotNull() & F.col("x").isNotNull() & F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))))


def matrix(column: pa.Array) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = np.asarray(column.flatten(), dtype=np.float64)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 0))


#: Pairs that a thread of a pass on the driver takes at a time, so that they stay in its cache.
PAIRS = 1 << 20


@contextmanager
def one_blas_thread() -> Iterator[None]:
    """Holds numpy's own OpenBLAS (where it brings one) at one thread: calls from several threads would wait for each other."""
    try:
        lib = ctypes.CDLL(next(Path(np.__file__).parent.parent.glob("numpy.libs/*openblas*")))
        get, put = lib.scipy_openblas_get_num_threads64_, lib.scipy_openblas_set_num_threads64_
    except (StopIteration, OSError, AttributeError):
        yield
        return
    before = get()
    put(1)
    try:
        yield
    finally:
        put(before)


class LocalPoints:
    def __init__(self, ids: np.ndarray, x: np.ndarray, batch: int = 4096):
        order = np.argsort(ids, kind="stable")
        self.ids, self.x, self.batch = ids[order], x[order].astype(np.float64), batch
        self.n, self.d = self.x.shape if len(self.x) else (0, 0)
        self.xp = self.xr = self.last = None

    @classmethod
    def collect(cls, df: DataFrame) -> LocalPoints:
        t = df.select(F.col("id").cast("long").alias("id"), F.col("x").cast("array<double>").alias("x")).toArrow()
        return cls(np.asarray(t.column("id")), matrix(t.column("x")))

    def sample(self, m: int, seed: int) -> np.ndarray:
        return self.x[seeding.uniform_order(self.ids, seed)[:m]]

    def project(self, basis: np.ndarray) -> None:
        from .projection import project

        self.xp, self.xr = project(self.x, basis)

    def links(self, state: State, l: int, prune: bool, scan: str, chunk: int) -> tuple[Graph, Counters]:  # noqa: E741
        m, state.loose = len(state.a), False
        rows = max(64, min(self.batch, 4_000_000 // m))
        probe = min(kernel.PROBE, rows) if prune else 0

        def batch(lo: int, hi: int, state: State, step: int) -> tuple[list, tuple]:
            got = []
            for at in range(lo, min(hi, self.n), step):
                s = slice(at, min(at + step, hi))
                prev = None if self.last is None else (self.last.protos[s], self.last.weights[s])
                got.append(kernel.links_batch(self.x[s], state, l, prev, None if self.xp is None else self.xp[s], None if self.xr is None else self.xr[s], prune, scan, chunk))
            return got, protograph.reduce_batch(np.concatenate([g.protos for g in got]), np.concatenate([g.weights for g in got]), m)

        screen = None if prune or scan != "bound" or chunk else kernel.Screen(state)
        if screen and screen.fits(l):
            return self._screened(screen, m, l)
        found = [batch(0, probe, state, rows)] if probe else []
        spans = [(lo, lo + rows) for lo in range(probe, self.n, rows)]
        if len(spans) > 1 and (state.loose or not prune or state.ap is None):  # no batch changes what another one sees
            with one_blas_thread(), ThreadPoolExecutor(planner.threads()) as pool:
                found += pool.map(lambda span: batch(*span, state, max(64, PAIRS // m)), spans)
        else:
            found += [batch(*span, state, rows) for span in spans]
        return self._joined(found, m, l)

    def _screened(self, screen: kernel.Screen, m: int, l: int) -> tuple[Graph, Counters]:  # noqa: E741
        def batch(lo: int) -> tuple[list, tuple]:
            got = []
            for at in range(lo, min(lo + 16 * screen.step, self.n), screen.step):
                s = slice(at, at + screen.step)
                got.append(screen.links(self.x[s], l, None if self.last is None else (self.last.protos[s], self.last.weights[s])))
            return got, protograph.reduce_batch(np.concatenate([g.protos for g in got]), np.concatenate([g.weights for g in got]), m)

        with one_blas_thread(), ThreadPoolExecutor(planner.threads()) as pool:
            return self._joined(list(pool.map(batch, range(0, self.n, 16 * screen.step))), m, l)

    def _joined(self, found: list[tuple[list, tuple]], m: int, l: int) -> tuple[Graph, Counters]:  # noqa: E741
        c, parts, graphs = Counters(), [g for f in found for g in f[0]], [f[1] for f in found]
        for got in parts:
            c.add(got.counters)
        cat = lambda f: np.concatenate([getattr(p, f) for p in parts])
        self.last = Links(cat("protos"), cat("weights"), cat("d_next"), cat("d_sum"), cat("dists"), c)
        alpha = float(np.mean(l / 2 * self.last.d_next - self.last.d_sum / 2))
        return merge(graphs, m, alpha, self.n), c

    def hold(self):
        """A handle on the last links, for restore()."""
        return self.last

    def restore(self, held) -> None:
        self.last = held

    def recenter(self, a: np.ndarray) -> np.ndarray:
        m = len(a)
        mass = np.bincount(self.last.protos.ravel(), self.last.weights.ravel(), m)
        out = a.copy()
        flat, l = self.last.protos.ravel(), self.last.protos.shape[1]  # noqa: E741
        order = np.argsort(flat, kind="stable")
        at = np.flatnonzero(np.diff(flat[order], prepend=-1))
        total = np.zeros_like(a)
        step = max(1, 8_000_000 // max(1, self.d))
        if len(order) <= step:
            total[flat[order][at]] = np.add.reduceat(self.x[order // l] * self.last.weights.ravel()[order][:, None], at, axis=0)
        else:
            for k in range(self.d):
                total[:, k] = np.bincount(flat, (self.last.weights * self.x[:, k : k + 1]).ravel(), m)
        live = mass > protograph.LEAST
        out[live] = total[live] / mass[live][:, None]
        return out

    def labels(self, comp: np.ndarray) -> np.ndarray:
        best = np.take_along_axis(self.last.protos, self.last.weights.argmax(1)[:, None], 1)[:, 0]
        return comp[best]


def merge(parts: list, m: int, alpha: float, n: int) -> Graph:
    mass = np.sum([p[0] for p in parts], axis=0) if parts else np.zeros(m)
    key = np.concatenate([p[1].astype(np.int64) * m + p[2] for p in parts]) if parts else np.zeros(0, np.int64)
    g = np.concatenate([p[3] for p in parts]) if parts else np.zeros(0)
    at, back = np.unique(key, return_inverse=True)
    return Graph(mass, at // m, at % m, np.bincount(back, g, len(at)) if len(at) else np.zeros(0), alpha, n)


LINKS = "protos array<int>, weights array<double>, d_next double, d_sum double, dists array<double>"


def map_links(df: DataFrame, state: State, l: int, prune: bool = True, scan: str = "bound", chunk: int = 0, linked: bool = False) -> DataFrame:  # noqa: E741
    """id, x and links of every row; linked says that df carries the last pass's links."""
    shared = df.sparkSession.sparkContext.broadcast(state)  # prototypes, within the planner's bound
    cols = ["id", "x", *(["protos", "weights"] if linked else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = shared.value
        rows = max(64, min(8192, 4_000_000 // len(state.a)))
        for whole in batches:
            probe = min(kernel.PROBE, rows) if prune and not state.loose else 0
            for lo, n in [(0, probe)] * bool(probe) + [(lo, rows) for lo in range(probe, whole.num_rows, rows)]:
                b = whole.slice(lo, n)
                prev = (matrix(b.column(2)).astype(np.int64), matrix(b.column(3))) if linked else None
                got = kernel.links_batch(matrix(b.column(1)), state, l, prev, prune=prune, scan=scan, chunk=chunk)
                ends = pa.array(np.arange(0, b.num_rows * l + 1, l, dtype=np.int32))
                lists = lambda v, k: pa.ListArray.from_arrays(ends, pa.array(v.ravel(), k))  # noqa: E731, B023
                c = got.counters
                counts = pa.array([[c.bound_pairs, c.exact_pairs, c.head_const, c.tail_pairs]] + [None] * (b.num_rows - 1), pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), lists(got.protos, pa.int32()), lists(got.weights, pa.float64()), pa.array(got.d_next), pa.array(got.d_sum), lists(got.dists, pa.float64()), counts], names=["id", "x", "protos", "weights", "d_next", "d_sum", "dists", "counts"])

    return df.select(*cols).mapInArrow(run, f"id long, x array<double>, {LINKS}, counts array<long>")


class SparkPoints:
    """Points in a DataFrame; each pass writes a table with the new links and drops the one before the last."""

    def __init__(self, df: DataFrame, n: int, d: int, folder: str):
        self.spark, self.n, self.d, self.folder = df.sparkSession, n, d, folder
        self.df = df.select(F.col("id").cast("long").alias("id"), F.col("x").cast("array<double>").alias("x"))
        self.turn, self.last, self.held = 0, None, None

    def sample(self, m: int, seed: int) -> np.ndarray:
        rows = seeding.uniform(self.df, m, seed).select("x").toArrow()
        return matrix(rows.column("x"))

    def project(self, basis: np.ndarray) -> None:
        """Projections are taken inside the kernel, from the basis in the state."""

    def hold(self):
        """A handle on the last links, for restore(); their table stays until another one is held."""
        before, self.held = self.held, self.turn - 1
        if before is not None and before not in (self.held, self.turn - 1):
            remove(self.spark, f"{self.folder}/pass{before}")
        return self.held, self.last

    def restore(self, held) -> None:
        self.last = held[1]

    def links(self, state: State, l: int, prune: bool, scan: str, chunk: int) -> tuple[Graph, Counters]:  # noqa: E741
        m, before, state.loose = len(state.a), self.last, False
        src = self.df if before is None else before
        at = f"{self.folder}/pass{self.turn}"
        out = map_links(src, state, l, prune, scan, chunk, linked=before is not None)
        out.write.parquet(at)
        self.turn += 1
        self.last = self.spark.read.schema(out.schema).parquet(at)
        if before is not None and self.held != self.turn - 2:
            remove(self.spark, f"{self.folder}/pass{self.turn - 2}")
        return reduce_links(self.last, m, l)

    def recenter(self, a: np.ndarray) -> np.ndarray:
        out = a.copy()
        for r in recenter(self.last, self.d).toLocalIterator():  # m rows, within the planner's bound
            out[r.proto_id] = r.a
        return out

    def labels_frame(self, comp: np.ndarray) -> DataFrame:
        best = F.element_at("protos", F.array_position("weights", F.array_max("weights")).cast("int"))
        names = self.spark.createDataFrame([(int(i), int(c)) for i, c in enumerate(comp)], "proto_id int, cluster int")
        return self.last.select("id", best.alias("proto_id")).join(F.broadcast(names), "proto_id").select("id", "cluster")

    def labels_table(self, comp: np.ndarray, turn: int) -> DataFrame:
        """labels_frame, written, as the links that it comes from are dropped in later passes."""
        out, at = self.labels_frame(comp), f"{self.folder}/labels{turn}"
        out.write.parquet(at)
        return self.spark.read.schema(out.schema).parquet(at)


def remove(spark, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def reduce_links(links: DataFrame, m: int, l: int) -> tuple[Graph, Counters]:  # noqa: E741
    """Masses, pair sums, alpha and counters of a links table in one aggregation (partial sums inside each batch)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, alpha, n, counts = [], 0.0, 0, np.zeros(4, np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            parts.append(protograph.reduce_batch(matrix(b.column(0)).astype(np.int64), matrix(b.column(1)), m))
            alpha += float(np.sum(l / 2 * np.asarray(b.column(2)) - np.asarray(b.column(3)) / 2))
            n += b.num_rows
            counts += np.sum([v for v in b.column(4).to_pylist() if v is not None] or [[0] * 4], axis=0)
            if len(parts) > 16:
                parts = _squash(parts, m)
        if not n:
            return
        mass, i, j, g = _squash(parts, m)[0]
        k = np.flatnonzero(mass)
        kinds = np.concatenate([np.zeros(len(k)), np.ones(len(g)), np.full(6, 2)]).astype(np.int32)
        ii, jj = np.concatenate([k, i, np.arange(6)]).astype(np.int32), np.concatenate([k, j, np.zeros(6)]).astype(np.int32)
        v = np.concatenate([mass[k], g, [alpha, n], counts])
        yield pa.RecordBatch.from_arrays([pa.array(kinds), pa.array(ii), pa.array(jj), pa.array(v)], names=["kind", "i", "j", "v"])

    part = links.select("protos", "weights", "d_next", "d_sum", "counts").mapInArrow(run, "kind int, i int, j int, v double")
    t = part.groupBy("kind", "i", "j").agg(F.sum("v").alias("v")).toArrow()  # non-zeros of a sparse m x m matrix
    kind, i, j, v = (np.asarray(t.column(c)) for c in ("kind", "i", "j", "v"))
    mass = np.zeros(m)
    mass[i[kind == 0]] = v[kind == 0]
    e = np.flatnonzero(kind == 1)
    e = e[np.lexsort((j[e], i[e]))]
    scalar = dict(zip(i[kind == 2].tolist(), v[kind == 2].tolist()))
    n = int(scalar.get(1, 0))
    return Graph(mass, i[e].astype(np.int64), j[e].astype(np.int64), v[e], scalar.get(0, 0.0) / max(n, 1), n), Counters(*(int(scalar.get(c, 0)) for c in (2, 3, 4, 5)))


def _squash(parts: list, m: int) -> list:
    g = merge(parts, m, 0.0, 0)
    return [(g.mass, g.i, g.j, g.g)]


def recenter(links: DataFrame, d: int) -> DataFrame:
    """proto_id, a: weighted means of the linked points, by partial sums in each task and final ones by prototype."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mass: dict[int, float] = {}
        total: dict[int, np.ndarray] = {}
        for b in batches:
            if not b.num_rows:
                continue
            x, p, w = matrix(b.column(0)), matrix(b.column(1)).astype(np.int64), matrix(b.column(2))
            flat, l = p.ravel(), p.shape[1]  # noqa: E741
            order = np.argsort(flat, kind="stable")
            at = np.flatnonzero(np.diff(flat[order], prepend=-1))
            sums = np.add.reduceat(x[order // l] * w.ravel()[order][:, None], at, axis=0)
            ws = np.add.reduceat(w.ravel()[order], at)
            for j, s, v in zip(flat[order][at].tolist(), sums, ws.tolist()):
                mass[j] = mass.get(j, 0.0) + v
                total[j] = total[j] + s if j in total else s
        if mass:
            yield pa.RecordBatch.from_arrays([pa.array(list(mass), pa.int32()), pa.array(list(mass.values())), pa.array([t.tolist() for t in total.values()], pa.list_(pa.float64()))], names=["proto_id", "mass", "s"])

    part = links.select("x", "protos", "weights").mapInArrow(run, "proto_id int, mass double, s array<double>")
    return part.groupBy("proto_id").agg(F.sum("mass").alias("mass"), *[F.sum(F.col("s")[k]).alias(f"s{k}") for k in range(d)]).filter(F.col("mass") > protograph.LEAST).select("proto_id", F.array(*[F.col(f"s{k}") / F.col("mass") for k in range(d)]).alias("a"))


def map_best(df: DataFrame, a: np.ndarray) -> DataFrame:
    """id, x, best (squared distance to the closest row of a) and who."""
    shared = df.sparkSession.sparkContext.broadcast(a)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = shared.value
        rows = max(64, 4_000_000 // max(1, len(a)))
        for whole in batches:
            for lo in range(0, whole.num_rows, rows):
                b = whole.slice(lo, rows)
                x = matrix(b.column(1))
                who = kernel.sq_l2(x, a).argmin(1)
                best = kernel.direct(x, a, np.arange(len(x)), who)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(best), pa.array(who, pa.int32())], names=["id", "x", "best", "who"])

    return df.select("id", "x").mapInArrow(run, "id long, x array<double>, best double, who int")
