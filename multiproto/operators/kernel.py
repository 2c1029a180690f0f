"""Numpy kernels on batches of points; they run inside Arrow maps and on small inputs alike.

Distances are the squared Euclidean distance plus beta times a spectral distance.  The
spectral part has a closed form by components: nothing inside a component, half the sum of
the inverse sizes across, plus the tails' distance where fewer components than clusters exist.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

EPS = 1e-15
#: Share of pairs left by the bounds from which a product over all pairs is taken instead; rows on which that is tried.
LOOSE, PROBE = 0.1, 256
#: Columns of a group whose minimum stands for it where the smallest values of a row are sought.
GROUP = 16


@dataclass
class State:
    """What a links pass needs besides the points: the prototypes and the last pass's graph."""

    a: np.ndarray
    basis: np.ndarray | None = None
    ap: np.ndarray | None = None
    ar: np.ndarray | None = None
    beta: float = 0.0
    mass: np.ndarray | None = None
    comp: np.ndarray | None = None  # component of each prototype; -1 if nothing is linked to it
    size: np.ndarray | None = None  # points in each component
    tail: np.ndarray | None = None  # scaled tails of the prototypes
    root: np.ndarray | None = None  # square roots of the tails' eigenvalues
    literal: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None  # all prototype rows, roots and unit columns
    loose: bool = False  # the bounds do not pay in this pass

    def project(self) -> None:
        if self.basis is not None:
            self.ap = self.a @ self.basis
            self.ar = np.sqrt(np.maximum((self.a**2).sum(1) - (self.ap**2).sum(1), 0))


@dataclass
class Counters:
    bound_pairs: int = 0
    exact_pairs: int = 0
    head_const: int = 0
    tail_pairs: int = 0

    def add(self, other: Counters) -> None:
        for k in self.__dataclass_fields__:
            setattr(self, k, getattr(self, k) + getattr(other, k))


@dataclass
class Links:
    """Links of a batch: protos and weights (rows x l), the next distance, the sum of the l nearest."""

    protos: np.ndarray
    weights: np.ndarray
    d_next: np.ndarray
    d_sum: np.ndarray
    dists: np.ndarray
    counters: Counters = field(default_factory=Counters)


def sq_l2(x: np.ndarray, a: np.ndarray) -> np.ndarray:
    """Squared distances of all pairs by the expanded square (a screen, not exact)."""
    return np.maximum((x**2).sum(1)[:, None] + (a**2).sum(1)[None] - 2 * x @ a.T, 0)


def direct(x: np.ndarray, a: np.ndarray, rows: np.ndarray, cols: np.ndarray) -> np.ndarray:
    """Squared distances of listed pairs by differences."""
    out = np.empty(len(rows))
    step = max(1, 4_000_000 // max(1, x.shape[1]))
    for lo in range(0, len(rows), step):
        d = x[rows[lo : lo + step]] - a[cols[lo : lo + step]]
        out[lo : lo + step] = np.einsum("ij,ij->i", d, d)
    return out


def head_sq(ci: np.ndarray, cj: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Spectral distance of the leading part: 0 inside a component, else half the sum of inverse sizes."""
    inv = np.concatenate([1 / np.maximum(size, EPS), [0.0]])  # the last one: a prototype without links
    return np.where(ci[:, None] == cj[None], 0.0, 0.5 * (inv[ci][:, None] + inv[cj][None]))


def point_tails(protos: np.ndarray, weights: np.ndarray, tail: np.ndarray, root: np.ndarray) -> np.ndarray:
    mixed = np.einsum("il,ilt->it", weights, tail[protos])
    return np.where(root > 1e-6, mixed / np.maximum(root, 1e-6), 0.0)


def spectral_sq(state: State, prev: tuple[np.ndarray, np.ndarray], c: Counters) -> np.ndarray:
    """Spectral distances of all pairs, from the previous links of the points (protos, weights)."""
    protos, weights = prev
    if state.literal is not None:
        rows, root, _ = state.literal
        f = point_tails(protos, weights, rows, root)
        c.tail_pairs += f.shape[0] * rows.shape[0]
        return sq_l2(f, rows)
    own = state.comp[np.take_along_axis(protos, weights.argmax(1)[:, None], 1)[:, 0]]
    out = head_sq(np.arange(len(state.size)), state.comp, state.size)[own]
    if state.tail is None or not state.tail.shape[1]:
        c.head_const += out.size
        return out
    p, t = point_tails(protos, weights, state.tail, state.root), state.tail
    out += (p**2).sum(1)[:, None] + (t**2).sum(1)[None]
    for b in np.unique(own):  # only inside a component do the tails have a product
        rows, cols = np.flatnonzero(own == b), np.flatnonzero(state.comp == b)
        out[np.ix_(rows, cols)] -= 2 * p[rows] @ t[cols].T
        c.tail_pairs += len(rows) * len(cols)
        c.head_const += len(rows) * (len(t) - len(cols))
    return np.maximum(out, 0)


def nearest(dist: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The n smallest of each row in order of (distance, id): ids and distances."""
    m = dist.shape[1]
    if n >= m:
        ids = np.argsort(dist, axis=1, kind="stable")[:, :n]
        return ids, np.take_along_axis(dist, ids, 1)
    ids = np.sort(np.argpartition(dist, n - 1, axis=1)[:, :n], axis=1)
    d = np.take_along_axis(dist, ids, 1)
    order = np.argsort(d, axis=1, kind="stable")
    ids, d = np.take_along_axis(ids, order, 1), np.take_along_axis(d, order, 1)
    tied = np.flatnonzero((dist <= d[:, -1:]).sum(1) > n)
    for i in tied:
        s = np.argsort(dist[i], kind="stable")[:n]
        ids[i], d[i] = s, dist[i, s]
    return ids, d


def lowest(dist: np.ndarray, n: int) -> np.ndarray:
    """Some n columns of each row that hold its n smallest values, in no order.

    Where there are many columns, those of the n strided groups with the smallest minima and the few columns outside the
    groups are enough: a value in another group has n values, the minima, that are not larger.
    """
    rows, m = dist.shape
    width = m // GROUP
    if width < 4 * n:
        return np.argpartition(dist, n - 1, axis=1)[:, :n]
    least = dist[:, : width * GROUP].reshape(rows, GROUP, width).min(axis=1)
    group = np.argpartition(least, n - 1, axis=1)[:, :n]
    cols = (group[:, None] + width * np.arange(GROUP)[:, None]).reshape(rows, -1)
    cols = np.concatenate([cols, np.tile(np.arange(width * GROUP, m), (rows, 1))], axis=1)
    at = np.argpartition(np.take_along_axis(dist, cols, 1), n - 1, axis=1)[:, :n]
    return np.take_along_axis(cols, at, 1)


def link_weights(dist: np.ndarray, l: int) -> np.ndarray:  # noqa: E741
    """Closed-form weights from the l + 1 smallest distances of each row."""
    near, nxt = dist[:, :l], dist[:, l : l + 1]
    below = l * nxt[:, 0] - near.sum(1)
    flat = below <= 1e-12 * np.maximum(nxt[:, 0], EPS)
    w = np.maximum(nxt - near, 0) / np.where(flat, 1, below)[:, None]
    w[flat] = 1 / l
    return w


def links_batch(x: np.ndarray, state: State, l: int, prev=None, xp=None, xr=None, prune: bool = True, scan: str = "bound", chunk: int = 0) -> Links:  # noqa: E741
    """Links of a batch of points.  prev are the points' last links, needed if beta is not 0."""
    c, (n, m) = Counters(), (len(x), len(state.a))
    if m < l + 1:
        raise ValueError(f"{m} prototypes cannot give {l} neighbours and the next one")
    extra = state.beta * spectral_sq(state, prev, c) if state.beta and prev is not None and state.comp is not None else None
    k = l + 1
    got = None
    if prune and state.ap is not None and not (scan == "bound" and not chunk and state.loose):
        xp = x @ state.basis if xp is None else xp
        xr = np.sqrt(np.maximum((x**2).sum(1) - (xp**2).sum(1), 0)) if xr is None else xr
        bound = sq_l2(xp, state.ap) + (xr[:, None] - state.ar[None]) ** 2
        bound -= 1e-12 + 1e-9 * ((xp**2).sum(1)[:, None] + (state.ap**2).sum(1)[None])  # the expanded square's error
        if extra is not None:
            bound += extra
        c.bound_pairs += n * m
        full = _scan_index(x, state, bound, extra, k, c) if scan == "index" else _scan_bound(x, state, bound, extra, k, c, chunk)
        got = None if full is None else nearest(full, k)
    ids, d = _scan_all(x, state, extra, k, c) if got is None else got
    return Links(ids[:, :l], link_weights(d, l), d[:, l], d[:, :l].sum(1), d[:, :l], c)


class Screen:
    """Links by one product in single precision over all pairs, the penalty included, and exact distances of what it leaves.

    A distance is one of rows x, sqrt(beta) p (the point's tails) and prototypes a, sqrt(beta) t, and the head's constant of
    the point's and the prototype's component: all of it is linear in the prototypes. Rows in which the product's error does
    not exclude the pairs left out are taken by ``links_batch``.
    """

    SPARE, LISTED = 6, 16
    PAIRS = 1 << 19  # of a product, so that it stays in a cache
    COMPONENTS = 128  # up to which the head's constants are columns of the product; more are added to it

    def __init__(self, state: State):
        m = len(state.a)
        self.state, self.mean, self.step = state, state.a.mean(0), max(64, self.PAIRS // m)
        self.group = next((g for g in (GROUP, GROUP // 2, GROUP // 4) if m // g >= 48), 1)
        a = state.a - self.mean
        self.plain = np.concatenate([-2 * a, (a**2).sum(1)[:, None]], 1).astype(np.float32).T
        self.full = self.tail = self.head = self.inv = None
        self.loose = False  # the error excludes too little in this pass: products in double precision cost less
        if state.literal is not None:
            self.tail, self.root, _ = state.literal
        elif state.beta and state.comp is not None:
            if len(state.size) <= self.COMPONENTS:
                self.head = state.beta * head_sq(np.arange(len(state.size)), state.comp, state.size).T
            self.inv = np.concatenate([1 / np.maximum(state.size, EPS), [0.0]])
            self.tail, self.root = (state.tail, state.root) if state.tail is not None else (np.zeros((m, 0)), np.zeros(0))
        if state.beta and self.tail is not None:
            t = self.tail
            self.t2 = (t**2).sum(1)
            self.full = np.concatenate([-2 * a, -2 * np.sqrt(state.beta) * t, *([] if self.head is None else [self.head]), ((a**2).sum(1) + state.beta * self.t2)[:, None]], 1).astype(np.float32).T

    def fits(self, l: int) -> bool:  # noqa: E741
        """Whether there are prototypes enough for it to pay."""
        return len(self.state.a) // self.group >= 4 * (l + 1 + self.SPARE)

    def lists(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each row some nearest prototypes, without the penalty, and what the squared distances of all others reach."""
        near, reach = np.empty((len(x), self.LISTED), np.int64), np.empty(len(x))
        for lo in range(0, len(x), self.step):
            s = slice(lo, lo + self.step)
            ids, d, limit = self._screened(x[s], self.LISTED + self.SPARE, None, None)
            order = np.argsort(d, axis=1, kind="stable")[:, : self.LISTED + 1]
            near[s], reach[s] = np.take_along_axis(ids, order[:, :-1], 1), np.minimum(np.take_along_axis(d, order[:, -1:], 1)[:, 0], limit)
        return near, reach

    def links(self, x: np.ndarray, l: int, prev=None, near=None) -> Links:  # noqa: E741
        """near: the rows' ``lists``, if they are there: the penalty is not negative, so they may be all that is needed."""
        state, (n, m), k = self.state, (len(x), len(self.state.a)), l + 1
        if self.loose and near is None:
            return links_batch(x, state, l, prev, prune=False)
        own = p = None
        if prev is not None and self.full is not None:
            own = None if self.inv is None else state.comp[np.take_along_axis(prev[0], prev[1].argmax(1)[:, None], 1)[:, 0]]
            p = point_tails(*prev, self.tail, self.root)
        c, ids, d = Counters(), np.empty((n, k), np.int64), np.empty((n, k))

        def keep(rows: np.ndarray, found: np.ndarray, v: np.ndarray, reach: np.ndarray) -> np.ndarray:
            """Takes over the k nearest found of each row; the rows in which a pair left out may be nearer."""
            order = np.argsort(v, axis=1, kind="stable")[:, :k]
            ids[rows], d[rows] = np.take_along_axis(found, order, 1), np.take_along_axis(v, order, 1)
            return rows[~(d[rows, -1] < reach)]

        rest = np.arange(n)
        if near is not None:
            found = np.sort(near[0], axis=1)
            width = found.shape[1]
            v = self._exact(x, np.repeat(rest, width), found.ravel(), own, p).reshape(n, width)
            rest = keep(rest, found, v, near[1])
            self._count(c, v.size, p)
        self._count(c, len(rest) * m, p)
        parts = [rest[lo : lo + self.step] for lo in range(0, len(rest), self.step)]
        left = [keep(r, *self._screened(x[r], k + self.SPARE, None if own is None else own[r], None if p is None else p[r])) for r in parts]
        rest = np.concatenate(left) if left else rest
        self.loose = self.loose or (near is None and 2 * len(rest) > n)
        out = Links(ids[:, :l].copy(), link_weights(d, l), d[:, l].copy(), d[:, :l].sum(1), d[:, :l].copy(), c)
        for lo in range(0, len(rest), 128):
            r = rest[lo : lo + 128]
            got = links_batch(x[r], state, l, None if prev is None else (prev[0][r], prev[1][r]), prune=False)
            for f in ("protos", "weights", "d_next", "d_sum", "dists"):
                getattr(out, f)[r] = getattr(got, f)
        return out

    def _count(self, c: Counters, pairs: int, p: np.ndarray | None) -> None:
        c.exact_pairs += pairs
        if p is not None and p.shape[1]:
            c.tail_pairs += pairs
        elif p is not None:
            c.head_const += pairs

    def _exact(self, x: np.ndarray, rows: np.ndarray, cols: np.ndarray, own: np.ndarray | None, p: np.ndarray | None) -> np.ndarray:
        """Distances of listed pairs, the penalty included."""
        d, state = direct(x, self.state.a, rows, cols), self.state
        if p is None:
            return d
        if own is None:
            return d + state.beta * direct(p, self.tail, rows, cols)
        ours, theirs = own[rows], state.comp[cols]
        extra = np.where(theirs != ours, 0.5 * (self.inv[ours] + self.inv[theirs]), 0.0)
        if p.shape[1]:
            extra += (p**2).sum(1)[rows] + self.t2[cols]
            extra -= np.where(theirs != ours, 0, 2 * np.einsum("ij,ij->i", p[rows], self.tail[cols]))
        return d + state.beta * np.maximum(extra, 0)

    def _screened(self, x: np.ndarray, take: int, own: np.ndarray | None, p: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """At least take prototypes of each row in order of id (filled up with infinite ones), their distances, and what all others reach."""
        n, m, xc = len(x), len(self.state.a), x - self.mean
        q, left, right = (xc**2).sum(1), [xc], self.plain
        if p is not None:
            q, right = q + self.state.beta * (p**2).sum(1), self.full
            left += [np.sqrt(self.state.beta) * p, *([] if self.head is None else [own[:, None] == np.arange(len(self.state.size))])]
        left = np.concatenate([*left, np.ones((n, 1))], 1).astype(np.float32)
        total = left @ right
        if own is not None and self.head is None:
            half, comp = (0.5 * self.state.beta * self.inv).astype(np.float32), self.state.comp
            np.add(total, half[own][:, None] + half[comp][None], out=total, where=own[:, None] != comp[None])
        width = m // self.group
        least = total[:, : width * self.group].reshape(n, self.group, width).min(axis=1)
        top = np.partition(least, take - 1, axis=1)[:, take - 1]  # as many values as that are not larger
        rows, cols = np.divmod(np.flatnonzero(total <= top[:, None]), m)
        count = np.bincount(rows, minlength=n)
        place = np.arange(len(rows)) - np.repeat(np.cumsum(count) - count, count)
        ids, d = np.zeros((n, count.max()), np.int64), np.full((n, count.max()), np.inf)
        ids[rows, place], d[rows, place] = cols, self._exact(x, rows, cols, own, p)
        top = top.astype(np.float64)
        return ids, d, top + q - (left.shape[1] + 8) * 2.0**-23 * (3 * np.abs(top) + 40 * q)  # the product's error


def _scan_all(x, state, extra, k, c) -> tuple[np.ndarray, np.ndarray]:
    """The k nearest of each row, with exact distances for what a matrix product over all pairs cannot exclude."""
    n, m = len(x), len(state.a)
    a2, x2 = (state.a**2).sum(1), (x**2).sum(1)
    total = x @ (-2 * state.a.T)
    total += x2[:, None]
    total += a2[None]
    if extra is not None:
        total += extra
    c.exact_pairs += n * m
    exact = lambda r, j: direct(x, state.a, r, j) + (0 if extra is None else extra[r, j])
    take = min(m, k + 4)
    ids = np.sort(lowest(total, take), axis=1) if take < m else np.tile(np.arange(m), (n, 1))
    d = exact(np.repeat(np.arange(n), take), ids.ravel()).reshape(n, take)
    order = np.argsort(d, axis=1, kind="stable")[:, :k]
    out, near = np.take_along_axis(ids, order, 1), np.take_along_axis(d, order, 1)
    if take < m:  # rows in which the screen cannot tell the next pairs from the kept ones
        limit = near[:, -1] + 1e-9 * (x2 + a2.max())
        for i in np.flatnonzero(np.take_along_axis(total, ids, 1).max(1) <= limit).tolist():
            j = np.flatnonzero(total[i] <= limit[i])
            v = exact(np.full(len(j), i), j)
            best = np.argsort(v, kind="stable")[:k]
            out[i], near[i] = j[best], v[best]
    return out, near


def _scan_bound(x, state, bound, extra, k, c, chunk) -> np.ndarray | None:
    """Exact distances in ascending order of bounds, until the next bound exceeds the worst kept one.

    Where the bounds leave more than ``LOOSE`` of the pairs, a matrix product over all of them is less work than going
    pair by pair: then there is no result, and the state says so to the batches that follow in the pass.
    """
    n, m = bound.shape
    full = np.full((n, m), np.inf)
    if chunk == 0:  # one block of the lowest bounds, then all that are not excluded
        take = min(m, 2 * k)
        first = np.argpartition(bound, take - 1, axis=1)[:, :take] if take < m else np.tile(np.arange(m), (n, 1))
        rows = np.repeat(np.arange(n), take)
        full[rows, first.ravel()] = direct(x, state.a, rows, first.ravel()) + (0 if extra is None else extra[rows, first.ravel()])
        worst = np.partition(full[rows, first.ravel()].reshape(n, take), k - 1, axis=1)[:, k - 1] if k < m else full.max(1)
        r, j = np.nonzero((bound <= worst[:, None] * (1 + 1e-12) + 1e-12) & np.isinf(full))
        if len(r) > LOOSE * n * m:
            state.loose = True
            return None
        full[r, j] = direct(x, state.a, r, j) + (0 if extra is None else extra[r, j])
        c.exact_pairs += len(rows) + len(r)
        return full
    order = np.argsort(bound, axis=1, kind="stable")
    at, rows, step = 0, np.arange(n), k
    while at < m and len(rows):
        cols = order[rows, at : at + step]
        r = np.repeat(rows, cols.shape[1])
        full[r, cols.ravel()] = direct(x, state.a, r, cols.ravel()) + (0 if extra is None else extra[r, cols.ravel()])
        c.exact_pairs += len(r)
        at, step = at + step, chunk
        if at < m:
            worst = np.partition(full[rows], k - 1, axis=1)[:, k - 1]
            rows = rows[bound[rows, order[rows, at]] <= worst * (1 + 1e-12) + 1e-12]
    return full


def _scan_index(x, state, bound, extra, k, c) -> np.ndarray:
    """Exact distances prototype by prototype, where the bound does not exceed the worst kept so far."""
    n, m = bound.shape
    full, kept = np.full((n, m), np.inf), np.full((n, k), np.inf)
    for j in range(m):
        worst = kept.max(1)
        rows = np.flatnonzero(bound[:, j] <= worst * (1 + 1e-12) + 1e-12)
        if not len(rows):
            continue
        d = direct(x, state.a, rows, np.full(len(rows), j)) + (0 if extra is None else extra[rows, j])
        c.exact_pairs += len(rows)
        full[rows, j] = d
        out = kept[rows].argmax(1)
        better = d < kept[rows, out]
        kept[rows[better], out[better]] = d[better]
    return full
