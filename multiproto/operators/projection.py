"""Projection of points on the leading right singular vectors of a sample."""

from __future__ import annotations

import math

import numpy as np


def rank_for(d: int, rank: int | str | None = None) -> int:
    """Target rank: a number, or the logarithm of d by name (natural by default)."""
    if isinstance(rank, int):
        return max(1, min(rank, d))
    return max(1, min(d, math.ceil((math.log2 if rank == "log2" else math.log)(max(d, 2)))))


def basis(sample: np.ndarray, rank: int | str | None = None) -> np.ndarray:
    """Orthonormal d x rank basis; uncentred, so norms split into a projected and a residual part."""
    r = rank_for(sample.shape[1], rank)
    _, _, v = np.linalg.svd(sample, full_matrices=False)
    return v[:r].T.copy()


def project(x: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    xp = x @ b
    return xp, np.sqrt(np.maximum((x**2).sum(1) - (xp**2).sum(1), 0))


def lower_bound(xp: np.ndarray, xr: np.ndarray, ap: np.ndarray, ar: np.ndarray) -> np.ndarray:
    """Lower bounds of squared distances of all pairs (by differences)."""
    return ((xp[:, None] - ap[None]) ** 2).sum(2) + (xr[:, None] - ar[None]) ** 2
