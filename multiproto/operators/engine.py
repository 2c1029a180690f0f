"""The main loop: links, graph, penalty, prototypes, until there are as many components as clusters."""

from __future__ import annotations

import math
import time
import warnings
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import planner
from ..sources.tables import shared_folder
from . import blockeigen, kernel, projection, protograph, seeding
from .kernel import State
from .points import LocalPoints, SparkPoints, map_links

TRACE = "run string, outer int, inner int, beta double, ncomp int, m int, eigen_calls long, power_rounds long, bound_pairs long, exact_pairs long, head_const long, tail_pairs long, ms_basis double, ms_seed double, ms_outlier double, ms_links double, ms_spectral double, ms_recenter double, flag string"
TRACE_NAMES = [c.split()[0] for c in TRACE.split(", ")]


@dataclass
class FitResult:
    ids: np.ndarray | None
    labels: np.ndarray | None
    prototypes: np.ndarray
    component: np.ndarray
    mass: np.ndarray
    trace: list[dict]
    params: dict
    state: State
    frame: DataFrame | None = None
    partitions: list[np.ndarray | DataFrame] = field(default_factory=list)

    @property
    def flag(self) -> str:
        return self.trace[-1]["flag"] if self.trace else ""

    @property
    def total_ms(self) -> float:
        return sum(r[c] or 0 for r in self.trace for c in r if c.startswith("ms_"))

    def clusters(self, spark) -> DataFrame:
        """id, cluster (-1 for an outlier); warns if the fit has not met its number of groups."""
        if self.flag:
            warnings.warn(f"the fit ended with {self.flag}: {len(set(self.component[self.component >= 0].tolist()))} groups", stacklevel=2)
        if self.frame is not None:
            return self.frame
        if self.ids is None:
            raise ValueError("a loaded model holds no points: assign() gives their clusters")
        return spark.createDataFrame(list(zip(self.ids.tolist(), self.labels.tolist())), "id long, cluster int")

    def trace_frame(self, spark) -> DataFrame:
        return spark.createDataFrame([tuple(r[c] for c in TRACE_NAMES) for r in self.trace], TRACE)


def defaults(n: int, d: int, k: int) -> dict:
    """Five neighbours, floor(sqrt(n k)) prototypes, a rank of ln d, a power tolerance of 1e-5."""
    return {"m": math.isqrt(n * k), "neighbors": 5, "rank": projection.rank_for(d), "tol": 1e-5}


def next_beta(beta: float, ncomp: int, k: int, growth: float = 2.0) -> float:
    return beta * growth if ncomp < k else beta / growth if ncomp > k else beta


def to_points(points, spark=None, folder: str | None = None):
    """LocalPoints for arrays and for sets within the planner's bound, else SparkPoints."""
    if isinstance(points, LocalPoints | SparkPoints):
        return points
    if isinstance(points, tuple):
        return LocalPoints(np.asarray(points[0]), np.asarray(points[1], np.float64))
    from . import packed
    from .points import validate_ids, validate_vectors

    n, d = validate_vectors(points)
    if planner.choose_place(n, d) == "local":
        validate_ids(points)
        return LocalPoints.collect(points)
    return packed.from_frame(points, n, d, folder or shared_folder(points.sparkSession))


def spectral_step(state: State, graph, k: int, tol: float, eigen: str, skip: bool, seed: int) -> tuple[int, int, int]:
    """Sets components, sizes and, where there are fewer components than clusters, tails: ncomp, calls, rounds."""
    comp = protograph.components(graph)
    state.mass, state.comp, state.size = graph.mass, comp, protograph.sizes(graph.mass, comp)
    ncomp, state.tail, state.root, state.literal = len(state.size), None, None, None
    calls = rounds = 0
    if ncomp < k or not skip:
        parts = protograph.blocks(graph, comp)
        pairs, calls, rounds = blockeigen.leading_pairs(parts, graph.mass, k, tol, eigen, seed)
        if ncomp < k:
            state.tail, state.root = blockeigen.tails(pairs, parts, graph.mass, k)
        else:  # the ablation: rows of F are taken although the components alone would do
            state.literal = blockeigen.literal_rows(pairs, parts, graph.mass)
    return ncomp, calls, rounds


def fit(
    points,
    k: int,
    *,
    m: int | None = None,
    neighbors: int = 5,
    rank: int | str | None = None,
    seeding_kind: str = "uniform",
    init: np.ndarray | None = None,
    tol: float = 1e-5,
    seed: int = 42,
    first_pass: str = "warm",
    converge: str = "assignment",
    shift_tol: float = 1e-6,
    max_inner: int | None = None,
    max_outer: int = 50,
    beta_growth: float = 2.0,
    skip: bool = True,
    prune: bool | str = "auto",
    scan: str = "bound",
    chunk: int = 0,
    eigen: str = "bounded",
    step=None,
    run: str = "block",
    keep_partitions: bool = False,
) -> FitResult:
    """Clusters points into k groups of prototypes.

    seeding_kind: "uniform", "proportional" or "adaptive" (chooses m), for points in Spark "rounds" and
    "rounds_adaptive" in their place; init overrides it.  prune: take distances only where the projected bounds allow
    ("auto": where a distance costs more than its bound; the links are the same).  step replaces the spectral step (baselines).  If the penalty swings without meeting k components, the trace's last flag is "not_converged"
    and the state with the nearest number of components is returned.
    """
    pts = to_points(points)
    n, d = pts.n, pts.d
    prune = planner.choose_bounds(d) if prune == "auto" else prune
    l, clock = neighbors, time.perf_counter  # noqa: E741
    m = m or math.isqrt(n * k)
    max_inner = max_inner or max(60, 2 * math.ceil(math.log2(max(n, 2))) + 20)
    trace: list[dict] = []

    def note(outer: int, inner: int, **more) -> dict:
        row = dict.fromkeys(TRACE_NAMES) | {"run": run, "outer": outer, "inner": inner, "beta": state.beta, "m": len(state.a), "flag": ""} | more
        trace.append(row)
        return row

    t = clock()
    sample = pts.sample(min(m, n), seed)
    basis = projection.basis(sample, rank) if len(sample) and (prune or seeding_kind != "uniform") else None
    ms_basis = 1e3 * (clock() - t)
    t = clock()
    if init is not None:
        a = np.asarray(init, np.float64)
    elif seeding_kind == "uniform":
        a = sample
    elif isinstance(pts, LocalPoints) and not seeding_kind.startswith("rounds"):
        a = seeding.proportional(pts.ids, pts.x, m if seeding_kind == "proportional" else None, seed, basis, least=k + 1).a
    elif seeding_kind in ("rounds", "rounds_adaptive"):
        if isinstance(pts, LocalPoints):
            raise ValueError("rounds are for points in Spark; points on the driver take proportional or adaptive")
        a = seeding.rounds(pts.df, m, seed, adaptive=seeding_kind == "rounds_adaptive", least=max(k, l) + 1)
    else:
        raise ValueError(f"{seeding_kind} seeding scans the points once for each prototype; points in Spark take rounds or rounds_adaptive")
    m = len(a)
    if m <= l:
        raise ValueError(f"{m} prototypes: more than {l} neighbours are needed")
    if m <= k:
        raise ValueError(f"{m} prototypes cannot form more than {k} groups")
    if not isinstance(pts, LocalPoints) and planner.choose_links(n, m, d) != "broadcast":
        raise ValueError(f"{m} prototypes of {d} entries are over the bound of a broadcast: give a smaller m, or fit a sample and assign() the rest")
    state = State(a.copy(), basis if prune else None)
    state.project()
    if basis is not None and prune:
        pts.project(basis)
    note(0, 0, ms_basis=ms_basis, ms_seed=1e3 * (clock() - t))

    def links(outer: int, inner: int):
        t = clock()
        graph, c = pts.links(state, l, prune, scan, chunk)
        row = note(outer, inner, ms_links=1e3 * (clock() - t), **c.__dict__)
        return graph, row

    act = step or spectral_step

    def spectral(graph, row) -> int:
        t = clock()
        ncomp, calls, rounds_ = act(state, graph, k, tol, eigen, skip, seed)
        row.update(ncomp=ncomp, eigen_calls=calls, power_rounds=rounds_, ms_spectral=1e3 * (clock() - t))
        return ncomp

    graph, row = links(0, 1)
    alpha, state.beta = graph.alpha, max(graph.alpha, 1e-12)
    if first_pass == "warm":
        spectral(graph, row)
    flag, rep, before, best = "", None, None, None
    kept: list[np.ndarray | DataFrame] = []
    for outer in range(1, max_outer + 1):
        graph, row = links(outer, 0)
        seen: set = set()
        best = None  # the prototypes have moved, so earlier states do not count
        for inner in range(1, max_inner + 1):
            comp = protograph.components(graph)
            ncomp = int(comp.max(initial=-1)) + 1
            if keep_partitions:
                kept.append(pts.labels(comp) if isinstance(pts, LocalPoints) else pts.labels_table(comp, len(kept)))
            row["ncomp"] = ncomp
            near = (abs(ncomp - k), -ncomp)
            if best is None or near <= best[0]:
                best = near, comp, graph, state.beta, pts.hold()
            if ncomp == k:
                state.mass, state.comp, state.size, state.tail, state.literal = graph.mass, comp, protograph.sizes(graph.mass, comp), None, None
                break
            mark = (round(math.log2(state.beta), 6), ncomp, comp.tobytes(), round(float(graph.g.sum()), 9))
            if mark in seen and near == best[0]:
                flag = "not_converged"
                break
            seen.add(mark)
            spectral(graph, row)
            state.beta = next_beta(state.beta, ncomp, k, beta_growth)
            graph, row = links(outer, inner)
        else:
            flag = "not_converged"
            comp = protograph.components(graph)
            row["ncomp"] = int(comp.max(initial=-1)) + 1
        if flag:
            _, comp, graph, state.beta, held = best
            pts.restore(held)
            state.mass, state.comp, state.size, state.tail, state.literal = graph.mass, comp, protograph.sizes(graph.mass, comp), None, None
            row["flag"] = flag
            break
        old, t = state.a, clock()
        first = np.full(int(comp.max(initial=-1)) + 2, m)
        np.minimum.at(first, comp, np.arange(m))
        rep = np.where(comp >= 0, first[comp], -1)
        same = before is not None and (rep == before).all()
        before = rep
        state.a = pts.recenter(state.a)
        state.project()
        row["ms_recenter"] = 1e3 * (clock() - t)
        if (converge == "assignment" and same) or (converge == "shift" and np.abs(state.a - old).max() < shift_tol):
            break
    else:
        row["flag"] = flag = "max_outer"
    names = comp
    params = {"k": k, "m": m, "neighbors": l, "rank": None if basis is None else basis.shape[1], "beta": state.beta, "alpha": alpha, "seed": seed, "run": run}
    if isinstance(pts, LocalPoints):
        return FitResult(pts.ids, pts.labels(names).astype(np.int32), state.a, names, graph.mass, trace, params, state, partitions=kept)
    return FitResult(None, None, state.a, names, graph.mass, trace, params, state, frame=pts.labels_frame(names), partitions=kept)


def fit_outlier(points, k: int, **options) -> FitResult:
    """Outliers first (cluster -1), then the main loop on the rest from the same prototypes."""
    from . import outliers

    pts = to_points(points)
    if not isinstance(pts, LocalPoints):
        return _fit_outlier_spark(pts, k, **options)
    t = time.perf_counter()
    found = outliers.detect(pts, k, options.get("neighbors", 5), options.pop("theta", "links"), options.get("seed", 42))
    ms = 1e3 * (time.perf_counter() - t)
    keep = ~found.flags
    result = fit(LocalPoints(pts.ids[keep], pts.x[keep]), k, init=found.prototypes, run="outlier", **options)
    result.trace[0]["ms_outlier"] = ms
    labels = np.full(pts.n, -1, np.int32)
    labels[keep] = result.labels
    result.ids, result.labels = pts.ids, labels
    return result


def _fit_outlier_spark(pts: SparkPoints, k: int, **options) -> FitResult:
    """The same steps on points in Spark: adaptive rounds, one links pass, theta by one aggregation, and the fit of the rest."""
    from . import outliers

    t, l, seed = time.perf_counter(), options.get("neighbors", 5), options.get("seed", 42)  # noqa: E741
    if options.pop("theta", "links") != "links":
        raise ValueError("points in Spark take theta over all links")
    a = seeding.rounds(pts.df, math.isqrt(pts.n * k), seed, adaptive=True, least=max(k, l) + 1)
    state = State(a, projection.basis(a))
    state.project()
    linked = map_links(pts.df, state, l).select("id", "x", "dists")
    linked.write.parquet(f"{pts.folder}/linked")
    linked = pts.spark.read.schema(linked.schema).parquet(f"{pts.folder}/linked")
    theta = outliers.theta_frame(linked).first()[0] or 0.0
    marked = linked.select("id", "x", outliers.flag(F.lit(theta), l).alias("outlier"))
    ms = 1e3 * (time.perf_counter() - t)
    rest = SparkPoints(marked.filter(~F.col("outlier")), marked.filter(~F.col("outlier")).count(), pts.d, f"{pts.folder}/rest")
    result = fit(rest, k, init=a, run="outlier", **options)
    result.trace[0]["ms_outlier"] = ms
    result.frame = result.frame.unionByName(marked.filter("outlier").select("id", F.lit(-1).alias("cluster")))
    return result


def assign(points: DataFrame, result: FitResult) -> DataFrame:
    """id, cluster of new points: the component of the prototype of the largest weight, by plain distance; streams too."""
    state = State(result.prototypes, result.state.basis)
    state.project()
    linked = map_links(points, state, result.params["neighbors"], prune=state.basis is not None)
    best = F.element_at("protos", F.array_position("weights", F.array_max("weights")).cast("int"))
    names = points.sparkSession.createDataFrame([(i, int(c)) for i, c in enumerate(result.component)], "proto_id int, cluster int")
    return linked.select("id", best.alias("proto_id")).join(F.broadcast(names), "proto_id").select("id", "cluster")  # a row for each prototype


def sweep_m(points, k: int, ms: list[int], truth: np.ndarray, **options) -> list[tuple[int, float]]:
    """NMI for each number of prototypes: what the adaptive choice of m replaces."""
    from ..functions.measures import nmi_arrays

    pts = to_points(points)
    return [(m, nmi_arrays(truth, fit(LocalPoints(pts.ids, pts.x), k, m=m, **options).labels)) for m in ms]


__all__ = ["FitResult", "assign", "defaults", "fit", "fit_outlier", "kernel", "next_beta", "spectral_step", "sweep_m", "to_points"]
