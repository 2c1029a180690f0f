"""Where prototypes start: uniform, distance-proportional, adaptive, and rounds for huge inputs.

Draws depend on (seed, step, id) alone, so they do not change with the partitioning.  A
proportional draw is a race: each point runs -ln(u) / weight, the smallest time wins, and no
global total is needed.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def uniform_key(seed: int, i: Column) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}|"), i.cast("string")))


def uniform(df: DataFrame, m: int, seed: int) -> DataFrame:
    """The m points of the smallest md5(seed|id)."""
    return df.orderBy(uniform_key(seed, F.col("id")), "id").limit(m)


def uniform_order(ids: np.ndarray, seed: int) -> np.ndarray:
    keys = np.array([hashlib.md5(f"{seed}|{i}".encode()).hexdigest() for i in ids.tolist()])
    return np.lexsort((ids, keys))


def u_column(seed: int, step: int, i: Column) -> Column:
    """Uniform variate of (seed, step, id) in (0, 1]: the first 32 bits of an md5."""
    h = F.substring(F.md5(F.concat(F.lit(f"{seed}|{step}|"), i.cast("string"))), 1, 8)
    return (F.conv(h, 16, 10).cast("double") + 1) / 4294967297.0


def u_values(seed: int, step: int, ids: np.ndarray, kind: str = "mix") -> np.ndarray:
    if kind == "md5":
        return np.array([(int(hashlib.md5(f"{seed}|{step}|{i}".encode()).hexdigest()[:8], 16) + 1) / 4294967297 for i in ids.tolist()])
    x = ids.astype(np.uint64) + np.uint64((seed * 0x9E3779B97F4A7C15 + step * 0xD1B54A32D192ED03) & 0xFFFFFFFFFFFFFFFF)
    for shift, mult in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(mult)
    x ^= x >> np.uint64(31)
    return ((x >> np.uint64(11)).astype(np.float64) + 1) / (2.0**53 + 1)


@dataclass
class Seeds:
    at: list[int]  # positions of the chosen points
    a: np.ndarray
    exact: list[int]  # exact distances taken in each step
    owned: int  # points of which the last prototype is the closest
    exhausted: bool = False


def proportional(ids: np.ndarray, x: np.ndarray, m: int | None, seed: int, basis: np.ndarray | None = None, bound: bool = True, least: int = 0, hashing: str = "mix") -> Seeds:
    """m prototypes; with m None, at least ``least`` and then until the newest owns one point (or none is left).

    bound: take an exact distance only where the projected lower bound does not exceed the best so far.
    """
    n = len(x)
    first = int(np.lexsort((ids, -np.log(u_values(seed, 0, ids, hashing))))[0])
    at, exact = [first], [n]
    d = x - x[first]
    best = np.einsum("ij,ij->i", d, d)
    if bound and basis is not None:
        xp = x @ basis
        xr = np.sqrt(np.maximum((x**2).sum(1) - (xp**2).sum(1), 0))
    owned = n
    while (m is None and (len(at) < max(least, 1) or owned > 1)) or (m is not None and len(at) < m):
        if len(at) == n or not (best > 0).any():
            return Seeds(at, x[at], exact, owned, True)
        with np.errstate(divide="ignore"):
            race = np.where(best > 0, -np.log(u_values(seed, len(at), ids, hashing)) / np.where(best > 0, best, 1), np.inf)
        j = int(np.lexsort((ids, race))[0]) if (race == race.min()).sum() > 1 else int(race.argmin())
        rows = np.arange(n)
        if bound and basis is not None:
            low = ((xp - xp[j]) ** 2).sum(1) + (xr - xr[j]) ** 2
            rows = np.flatnonzero(low <= best * (1 + 1e-9) + 1e-12)
        d = x[rows] - x[j]
        new = np.einsum("ij,ij->i", d, d)
        closer = new <= best[rows]
        best[rows[closer]] = new[closer]
        owned = int(closer.sum())
        exact.append(len(rows))
        at.append(j)
    return Seeds(at, x[at], exact, owned)


def draw(df: DataFrame, seed: int, step: int) -> DataFrame:
    """One row of points with a column best: the winner of the proportional race (none if all are 0)."""
    race = F.when(F.col("best") > 0, -F.log(u_column(seed, step, F.col("id"))) / F.col("best"))
    return df.withColumn("race", race).filter(F.col("race").isNotNull()).agg(F.min_by(F.struct("id", "x"), F.struct("race", "id")).alias("p")).select("p.*")


def rounds(df: DataFrame, m: int, seed: int, turns: int = 5, factor: float = 2.0, adaptive: bool = False, least: int = 0) -> np.ndarray:
    """m prototypes of a huge set in a few scans: each round keeps points with a chance proportional to their best
    distance, about ``factor`` * m in all; the candidates, weighted by the points closest to them, are then seeded.

    adaptive: at least ``least`` of them, and then until the newest is closest to one point at most.
    """
    from .points import map_best, matrix

    have = matrix(uniform(df, 1, seed).select("x").toArrow().column("x"))
    each = factor * m / turns
    for t in range(turns):
        scored = map_best(df, have)
        total = scored.agg(F.sum("best")).first()[0]
        if not total:
            break
        chance = F.least(F.lit(1.0), F.col("best") * each / total)
        new = matrix(scored.filter(u_column(seed, t + 1, F.col("id")) < chance).select("x").toArrow().column("x"))
        if len(new):
            have = np.concatenate([have, new])
    weight = np.zeros(len(have))
    for r in map_best(df, have).groupBy("who").count().collect():
        weight[r.who] = r["count"]
    if len(have) <= (least if adaptive else m):
        return have
    rng = np.random.default_rng(seed)
    chosen = [int(weight.argmax())]
    best, owned = ((have - have[chosen[0]]) ** 2).sum(1), np.inf
    while (len(chosen) < least or owned > 1 if adaptive else len(chosen) < m) and (best * weight).sum() > 0:
        j = int(rng.choice(len(have), p=best * weight / (best * weight).sum()))
        chosen.append(j)
        d = ((have - have[j]) ** 2).sum(1)
        owned = float(weight[d <= best].sum())
        best = np.minimum(best, d)
    return have[chosen]
