"""Agreement of clusterings with classes, and cost ratios."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def contingency(df: DataFrame, truth: str, pred: str) -> DataFrame:
    """truth, pred, cnt with both margins and the total (null = all) in one aggregation; rows without truth are dropped."""
    known = df.filter(F.col(truth).isNotNull() & F.col(pred).isNotNull()).select(F.col(truth).cast("string").alias("truth"), F.col(pred).cast("string").alias("pred"))
    return known.cube("truth", "pred").agg(F.count("*").alias("cnt"))


def nmi(df: DataFrame, truth: str, pred: str, norm: str = "arithmetic") -> DataFrame:
    """One row nmi: mutual information over a mean of the entropies; two trivial labelings give 1, one gives 0."""
    c = contingency(df, truth, pred)
    both, n = c.filter("truth is not null and pred is not null"), c.filter("truth is null and pred is null").select(F.col("cnt").alias("n"))
    t, p = c.filter("pred is null and truth is not null").select("truth", F.col("cnt").alias("ct")), c.filter("truth is null and pred is not null").select("pred", F.col("cnt").alias("cp"))
    x = both.join(t, "truth").join(p, "pred").crossJoin(n)
    mi = x.agg(F.sum(F.col("cnt") / F.col("n") * F.log(F.col("cnt") * F.col("n") / (F.col("ct") * F.col("cp")))).alias("mi"))
    entropy = lambda d, v, o: d.crossJoin(n).agg((-F.sum(F.col(v) / F.col("n") * F.log(F.col(v) / F.col("n")))).alias(o))
    row = mi.crossJoin(entropy(t, "ct", "ht")).crossJoin(entropy(p, "cp", "hp"))
    mean = {"arithmetic": (F.col("ht") + F.col("hp")) / 2, "geometric": F.sqrt(F.col("ht") * F.col("hp")), "min": F.least("ht", "hp"), "max": F.greatest("ht", "hp")}[norm]
    trivial = (F.col("ht") < 1e-12) & (F.col("hp") < 1e-12)
    return row.select(F.when(trivial, 1.0).when(mean < 1e-12, 0.0).otherwise(F.col("mi") / mean).alias("nmi"))


def purity(df: DataFrame, truth: str, pred: str, kind: str = "weighted") -> DataFrame:
    """One row purity: share of the majority classes; "macro" averages over clusters, "inverse" swaps the roles."""
    if kind == "inverse":
        truth, pred = pred, truth
    c = contingency(df, truth, pred).filter("truth is not null and pred is not null")
    top = c.withColumn("r", F.row_number().over(Window.partitionBy("pred").orderBy(F.desc("cnt"), "truth"))).withColumn("all", F.sum("cnt").over(Window.partitionBy("pred"))).filter("r = 1")
    value = F.avg(F.col("cnt") / F.col("all")) if kind == "macro" else F.sum("cnt") / F.sum("all")
    return top.agg(value.alias("purity"))


def ari(df: DataFrame, truth: str, pred: str) -> DataFrame:
    """One row ari: the adjusted Rand index."""
    c = contingency(df, truth, pred)
    pairs = F.sum(F.col("cnt") * (F.col("cnt") - 1) / 2)
    row = c.agg(
        F.sum(F.when(F.col("truth").isNotNull() & F.col("pred").isNotNull(), F.col("cnt") * (F.col("cnt") - 1) / 2)).alias("s"),
        F.sum(F.when(F.col("truth").isNotNull() & F.col("pred").isNull(), F.col("cnt") * (F.col("cnt") - 1) / 2)).alias("t"),
        F.sum(F.when(F.col("truth").isNull() & F.col("pred").isNotNull(), F.col("cnt") * (F.col("cnt") - 1) / 2)).alias("p"),
        F.sum(F.when(F.col("truth").isNull() & F.col("pred").isNull(), F.col("cnt") * (F.col("cnt") - 1) / 2)).alias("n"),
    )
    del pairs
    expected = F.col("t") * F.col("p") / F.col("n")
    return row.select(((F.col("s") - expected) / ((F.col("t") + F.col("p")) / 2 - expected)).alias("ari"))


def singletons(df: DataFrame, cluster: str = "cluster", row_id: str = "id") -> DataFrame:
    """df in which each outlier (-1) is a cluster by itself, numbered -id - 1."""
    return df.withColumn(cluster, F.when(F.col(cluster) == -1, -F.col(row_id) - 1).otherwise(F.col(cluster).cast("long")))


def same_partition(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row same: whether two clusterings (id, cluster) are equal up to names."""
    j = a.select("id", F.col("cluster").alias("a")).join(b.select("id", F.col("cluster").alias("b")), "id")
    return j.agg(((F.count_distinct("a", "b") == F.count_distinct("a")) & (F.count_distinct("a", "b") == F.count_distinct("b"))).alias("same"))


def mean_eigen_calls(trace: DataFrame, k: int) -> DataFrame:
    return trace.filter(F.col("ncomp") < k).agg(F.avg("eigen_calls").alias("eigen_calls"))


def reduction(ours: float, theirs: float) -> float:
    return 1 - ours / theirs if theirs else 0.0


def speed_up(ours: float, theirs: float) -> float:
    """How many times as long the other method takes."""
    return theirs / ours if ours else math.inf


def state_bytes(n: int, d: int, m: int, l: int, rank: int, entries: int, tails: int) -> int:  # noqa: E741
    """Bytes that a fit holds: points and prototypes with their projections, links, the sparse affinity, and tails."""
    return 8 * ((n + m) * (d + rank + 1) + n * (2 * l + 2) + m + 3 * entries + m * tails + d * rank)


def objective(links: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """fit, ridge, alpha of a links table: sum of w d, and alpha times the sum of squared weights."""
    total = F.aggregate(F.zip_with("weights", "dists", lambda w, d: w * d), F.lit(0.0), lambda s, v: s + v)
    square = F.aggregate("weights", F.lit(0.0), lambda s, w: s + w * w)
    alpha = F.avg(l / 2 * F.col("d_next") - F.col("d_sum") / 2)
    return links.agg(F.sum(total).alias("fit"), F.sum(square).alias("w2"), alpha.alias("alpha")).select("fit", (F.col("alpha") * F.col("w2")).alias("ridge"), "alpha")


# -- the same on arrays --------------------------------------------------------------------------
def table(truth: np.ndarray, pred: np.ndarray) -> np.ndarray:
    _, t = np.unique(truth, return_inverse=True)
    _, p = np.unique(pred, return_inverse=True)
    out = np.zeros((t.max(initial=-1) + 1, p.max(initial=-1) + 1))
    np.add.at(out, (t, p), 1)
    return out


def nmi_arrays(truth: np.ndarray, pred: np.ndarray) -> float:
    n = len(truth)
    _, t, ct = np.unique(truth, return_inverse=True, return_counts=True)
    _, p, cp = np.unique(pred, return_inverse=True, return_counts=True)
    key, c = np.unique(t.astype(np.int64) * len(cp) + p, return_counts=True)
    mi = float((c / n * np.log(c * n / (ct[key // len(cp)] * cp[key % len(cp)]))).sum())
    ht, hp = (-float((x / n * np.log(x / n)).sum()) for x in (ct, cp))
    return 1.0 if ht < 1e-12 and hp < 1e-12 else 0.0 if ht + hp < 1e-12 else max(0.0, 2 * mi / (ht + hp))


def purity_arrays(truth: np.ndarray, pred: np.ndarray) -> float:
    _, t = np.unique(truth, return_inverse=True)
    _, p = np.unique(pred, return_inverse=True)
    key, c = np.unique(p.astype(np.int64) * (t.max(initial=0) + 1) + t, return_counts=True)
    top = np.zeros(p.max(initial=-1) + 1)
    np.maximum.at(top, key // (t.max(initial=0) + 1), c)
    return float(top.sum() / len(truth))


def same_partition_arrays(a: np.ndarray, b: np.ndarray) -> bool:
    pairs = len(set(zip(a.tolist(), b.tolist())))
    return pairs == len(set(a.tolist())) == len(set(b.tolist()))


def singletons_arrays(ids: np.ndarray, cluster: np.ndarray) -> np.ndarray:
    return np.where(cluster == -1, -ids.astype(np.int64) - 1, cluster)


def silhouette(x: np.ndarray, labels: np.ndarray, most: int = 1000, seed: int = 0) -> float:
    """Mean silhouette of a sample of at most so many points."""
    pick = np.random.default_rng(seed).permutation(len(x))[:most]
    x, labels = x[pick], labels[pick]
    d = np.sqrt(np.maximum((x**2).sum(1)[:, None] + (x**2).sum(1)[None] - 2 * x @ x.T, 0))
    names = np.unique(labels)
    mean = np.stack([d[:, labels == c].mean(1) for c in names], 1)
    own = np.searchsorted(names, labels)
    size = np.bincount(own)[own]
    a = mean[np.arange(len(x)), own] * size / np.maximum(size - 1, 1)
    mean[np.arange(len(x)), own] = math.inf
    b = mean.min(1)
    return float(np.where(size > 1, (b - a) / np.maximum(np.maximum(a, b), 1e-12), 0).mean())


def objective_arrays(x: np.ndarray, result, links, k: int) -> tuple[float, float, float, float]:
    """fit, ridge, spectral and total of a fitted model and the links of its last pass, by plain distances."""
    from ..operators import blockeigen, kernel, points, protograph

    n, l = links.protos.shape  # noqa: E741
    m = len(result.prototypes)
    graph = points.merge([protograph.reduce_batch(links.protos, links.weights, m)], m, 0.0, n)
    pairs, _, _ = blockeigen.leading_pairs(protograph.blocks(graph, protograph.components(graph)), graph.mass, k, mode="lapack")
    d = kernel.direct(x, result.prototypes, np.repeat(np.arange(n), l), links.protos.ravel()).reshape(n, l)
    fit, ridge = float((links.weights * d).sum()), float(result.params["alpha"] * (links.weights**2).sum())
    spectral = float(result.params["beta"] * sum(1 - math.sqrt(min(1.0, max(p.value, 0.0))) for p in pairs[:k]))
    return fit, ridge, spectral, fit + ridge + spectral
