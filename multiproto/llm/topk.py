"""Exact top-k by exhaustive term-at-a-time accumulation.

Vectors are quantised to integers and laid out by term (dimension).  Rows are packed
into blocks; each block of queries meets each block of candidates once, by a join on a
candidate group number (queries are copied to the groups: half a megabyte for each
billion additions, so traffic stays small beside the work, which any exhaustive search has).
In a pair of blocks the candidates become postings by term; each query row scatters, term at a
time, its weight times the postings into its dense score array.  Sums are exact in the number
kind that is chosen for them.  Each query row then selects its k best of the block by
partition, and a window over the few survivors merges them.

Vectors that are null or hold null or non-finite components take no part.  Ties go to
the smaller id.  Rows that share a query's id are its own row and no candidates.
Vectors of unequal length agree on the terms that both have.  Empty tables give none.
Repeated rows are candidates each; columns beside id and vector take no part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


#: Query rows whose score arrays are held at a time.
TILE = 64


def quantise(v: np.ndarray, scale: int) -> np.ndarray:
    return np.floor(scale * v.astype(np.float64))


def postings(c: np.ndarray) -> list[tuple[np.ndarray | slice, np.ndarray]]:
    """The candidates (rows) and weights of each term (column); a slice where all candidates have the term."""
    out = []
    for t in range(c.shape[1]):
        at = np.flatnonzero(c[:, t])
        out.append((slice(None), np.ascontiguousarray(c[:, t])) if len(at) == len(c) else (at, c[at, t]))
    return out


def accumulate(q: np.ndarray, lists: list[tuple[np.ndarray | slice, np.ndarray]], n: int, out: np.ndarray) -> np.ndarray:
    """Scores of query rows q against n candidates, term at a time into the dense arrays of out (rows x n)."""
    out[:] = 0
    for t in np.flatnonzero((q[:, : len(lists)] != 0).any(axis=0)).tolist():
        at, weight = lists[t]
        for r in np.flatnonzero(q[:, t]).tolist():
            out[r, at] += q[r, t] * weight
    return out


def number_kind(q: np.ndarray, c: np.ndarray) -> type:
    """The smallest kind of number in which all sums are exact."""
    bound = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * max(q.shape[1], 1)
    return np.float32 if bound < 2**24 else np.float64 if bound < 2**53 else np.int64


def select(scores: np.ndarray, ids: np.ndarray, own: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row numbers, ids and scores of each row's k best, with whole ties at the border kept for the merge's order."""
    rows, found, best = [], [], []
    for i in range(len(scores)):
        s, ok = scores[i], ids != own[i]
        s, d = (s, ids) if ok.all() else (s[ok], ids[ok])
        if len(s) > k:
            edge = np.partition(s, len(s) - k)[len(s) - k]
            above = np.flatnonzero(s > edge)
            tied = np.flatnonzero(s == edge)
            tied = tied[np.argsort(d[tied], kind="stable")[: k - len(above)]]
            keep = np.concatenate([above, tied])
            s, d = s[keep], d[keep]
        rows.append(np.full(len(s), i))
        found.append(d)
        best.append(s)
    join = lambda x: np.concatenate(x) if x else np.zeros(0)
    return join(rows), join(found), join(best)


def _pack(df: DataFrame, row_id: str, vec: str, scale: int, rows: int) -> DataFrame:
    """Blocks (ids, width, weights) of at most so many rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: dict[int, list] = {}
        held: dict[int, list] = {}

        def block(width: int) -> pa.RecordBatch:
            i, w = np.concatenate(ids.pop(width)), np.concatenate(held.pop(width))
            small = np.abs(w).max(initial=0) < 2**31
            payload = w.astype("<i4" if small else "<i8").tobytes()
            return pa.RecordBatch.from_arrays([pa.array([i.astype("<i8").tobytes()]), pa.array([width], pa.int32()), pa.array([payload])], ["ids", "width", "weights"])

        for b in batches:
            v = b.column(1)
            sizes = np.diff(np.asarray(v.offsets)) if isinstance(v, pa.ListArray) else np.array([len(x) for x in v.to_pylist()])
            flat = quantise(np.asarray(v.flatten().cast(pa.float64())), scale)
            at = np.concatenate([[0], np.cumsum(sizes)])
            keys = np.asarray(b.column(0).cast(pa.int64()))
            for width in np.unique(sizes).tolist():
                pick = np.flatnonzero(sizes == width)
                m = flat[at[pick][:, None] + np.arange(width)] if width else np.zeros((len(pick), 0))
                for lo in range(0, len(pick), rows):
                    ids.setdefault(width, []).append(keys[pick[lo : lo + rows]])
                    held.setdefault(width, []).append(m[lo : lo + rows])
                    if sum(map(len, ids[width])) >= rows:
                        yield block(width)
        for width in list(ids):
            yield block(width)

    good = F.col(vec).isNotNull() & F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    src = df.filter(F.col(row_id).isNotNull() & good).select(F.col(row_id).cast("long").alias("id"), F.col(vec).cast("array<double>").alias("v"))
    return src.mapInArrow(run, "ids binary, width int, weights binary")


def top_k(queries: DataFrame, candidates: DataFrame, row_id: str, vec: str, k: int = 20, scale: int = 64, query_rows: int = 2048, candidate_rows: int = 8192) -> DataFrame:
    """query_id, rank, vec_id and score of each query's k best candidates."""
    groups = max(1, -(-candidates.count() // candidate_rows))
    q = _pack(queries, row_id, vec, scale, query_rows).select(
        F.col("ids").alias("q_ids"), F.col("width").alias("q_width"), F.col("weights").alias("q_weights"), F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("g")
    )
    c = _pack(candidates, row_id, vec, scale, candidate_rows).withColumn("g", F.pmod(F.xxhash64("ids"), F.lit(groups)).cast("int"))
    met = q.hint("shuffle_hash").join(c, "g")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def matrix(raw: bytes, n: int, width: int) -> np.ndarray:
            return np.frombuffer(raw, "<i4" if len(raw) == 4 * n * width else "<i8").reshape(n, width)

        for b in batches:
            for r in range(b.num_rows):
                qi, qw, qx, ci, cw, cx = (b.column(n)[r].as_py() for n in ("q_ids", "q_width", "q_weights", "ids", "width", "weights"))
                qi, ci = np.frombuffer(qi, "<i8"), np.frombuffer(ci, "<i8")
                qm, cm = matrix(qx, len(qi), qw), matrix(cx, len(ci), cw)
                kind = number_kind(qm, cm)
                qm, lists = qm.astype(kind), postings(cm.astype(kind))
                dense = np.empty((TILE, len(ci)), kind)
                for lo in range(0, len(qi), TILE):
                    some = qm[lo : lo + TILE]
                    rows, ids, s = select(accumulate(some, lists, len(ci), dense[: len(some)]), ci, qi[lo : lo + TILE], k)
                    own = qi[lo : lo + TILE][rows.astype(np.int64)]
                    yield pa.RecordBatch.from_arrays([pa.array(own, pa.int64()), pa.array(ids.astype(np.int64)), pa.array(s.astype(np.int64))], ["query_id", "vec_id", "score"])

    some = met.select("q_ids", "q_width", "q_weights", "ids", "width", "weights").mapInArrow(run, "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return some.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
