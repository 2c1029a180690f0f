"""Outliers: points that are far from at least half of their nearest prototypes."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import projection, seeding
from .kernel import State
from .points import LocalPoints


@dataclass
class OutlierResult:
    flags: np.ndarray
    theta: float
    prototypes: np.ndarray

    @property
    def count(self) -> int:
        return int(self.flags.sum())


def theta_of(dists: np.ndarray, kind: str = "links") -> float:
    """Average squared distance over all (point, neighbour) pairs ("links"), to the last ("kth") or first ("nearest") one."""
    return float({"links": dists, "kth": dists[:, -1], "nearest": dists[:, 0]}[kind].mean()) if len(dists) else 0.0


def detect(pts: LocalPoints, k: int, l: int = 5, theta: str = "links", seed: int = 42) -> OutlierResult:  # noqa: E741
    """Adaptive prototypes, plain links, and the points that keep fewer than half of their neighbours within theta."""
    basis = projection.basis(pts.sample(min(pts.n, max(1, int(np.sqrt(pts.n * k)))), seed))
    a = seeding.proportional(pts.ids, pts.x, None, seed, basis, least=max(k, l) + 1).a
    state = State(a, basis)
    state.project()
    probe = LocalPoints(pts.ids, pts.x)
    probe.project(basis)
    probe.links(state, l, True, "bound", 0)
    if theta == "all":
        from .kernel import sq_l2

        t = float(np.mean([sq_l2(pts.x[i : i + 4096], a).mean() for i in range(0, pts.n, 4096)]))
    else:
        t = theta_of(probe.last.dists, theta)
    return OutlierResult((probe.last.dists <= t).sum(1) < l / 2, t, a)


def theta_frame(links: DataFrame) -> DataFrame:
    """theta over all (point, neighbour) pairs of a links table, in one aggregation."""
    total = F.aggregate("dists", F.lit(0.0), lambda a, v: a + v)
    return links.agg((F.sum(total) / F.sum(F.size("dists"))).alias("theta"))


def flag(theta: Column, l: int) -> Column:  # noqa: E741
    """Whether a row of a links table is an outlier."""
    return F.size(F.filter("dists", lambda v: v <= theta)) < F.lit(l / 2)
