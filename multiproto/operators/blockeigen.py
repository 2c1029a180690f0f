"""Leading eigenpairs of a block-diagonal affinity.

Each block's largest pair is known: the value 1 and the square roots of the masses.  Further
pairs come from a power method with deflation, best bound first, where a block's next value
is bounded by its last value and by what is left of its trace.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np

from .protograph import Block


#: Prototypes of a block up to which the power method may take rounds in groups; the largest group is 2**MOST rounds.
SMALL_BLOCK, MOST = 2048, 14
#: Products after which a pair that has not met the residual is taken as it is.
PRODUCTS = 3000
#: Vectors that a larger block's rounds take at once, and vectors that they keep.
GROUP, WIDTH = 8, 128


@dataclass
class Pair:
    block: int
    ordinal: int
    value: float
    vector: np.ndarray


def leading(block: Block, mass: np.ndarray) -> np.ndarray:
    v = np.sqrt(np.maximum(mass[block.ids], 0))
    return v / np.linalg.norm(v)


def bound(trace: float, found: list[float]) -> float:
    """Upper bound of the next eigenvalue from the trace and the values found so far."""
    return max(0.0, min(found[-1], trace - sum(found)))


class Powers:
    """Powers 2**s of a block's matrix, made when they are wanted: one product with such a power is 2**s rounds."""

    def __init__(self, matrix: np.ndarray, want: int = 2):
        self.held, self.most, self.want = [matrix], MOST if len(matrix) <= SMALL_BLOCK else 0, want
        self.starts: list[np.ndarray] | None = None

    def start(self, basis: np.ndarray, tol: float, seed: int) -> tuple[np.ndarray | None, int]:
        """Where the next pair of a block without powers starts, and rounds taken: close to the pair already."""
        taken = 0
        if self.most or len(self.held[0]) <= 2 * WIDTH:
            return None, taken
        if not self.starts:
            self.starts, taken = subspace(self.held[0], basis, self.want, 0.01 * tol, seed)
        return self.starts.pop(0), taken

    def __getitem__(self, s: int) -> np.ndarray:
        while len(self.held) <= s:
            self.held.append(self.held[-1] @ self.held[-1])
        return self.held[s]


def subspace(matrix: np.ndarray, basis: np.ndarray, want: int, tol: float, seed: int) -> tuple[list[np.ndarray], int]:
    """Vectors near the leading pairs beside basis, in order, and rounds taken: rounds of GROUP vectors at once, whose images
    are kept, so that the best vectors of all of them are taken; the space is cut to its leading part when it is full."""
    group, n = max(GROUP, want + 2), len(matrix)

    def beside(w: np.ndarray, *spaces: np.ndarray) -> np.ndarray:
        for _ in range(2):
            for v in (basis, *spaces):
                w = w - v @ (v.T @ w)
            w = np.linalg.qr(w)[0]
        return w

    q = beside(np.random.default_rng(seed).normal(size=(n, group)))
    image, taken, last = matrix @ q, 1, slice(0, group)
    while True:
        while q.shape[1] + group <= WIDTH:
            w = beside(image[:, last], q)
            last = slice(q.shape[1], q.shape[1] + group)
            q, image, taken = np.concatenate([q, w], 1), np.concatenate([image, matrix @ w], 1), taken + 1
        h = q.T @ image
        value, y = np.linalg.eigh((h + h.T) / 2)
        value, y = value[::-1][: 2 * group], y[:, ::-1][:, : 2 * group]
        q, image = q @ y, image @ y
        rest = image[:, :group] - q[:, :group] * value[:group]
        rest -= basis @ (basis.T @ rest)
        if np.linalg.norm(rest[:, :want], axis=0).max() <= 0.5 * tol or taken >= PRODUCTS:
            return list(q[:, :want].T), taken
        w = beside(rest, q)
        last = slice(q.shape[1], q.shape[1] + group)
        q, image, taken = np.concatenate([q, w], 1), np.concatenate([image, matrix @ w], 1), taken + 1


def next_pair(matrix: np.ndarray, found: list[np.ndarray], tol: float = 1e-5, seed: int = 0, rounds: int = 1 << 22, powers: Powers | None = None) -> tuple[float, np.ndarray, int]:
    """Power method on the space left by the found vectors: value, vector, rounds taken.

    It stops when the residual of the pair is at most a hundredth of tol.  Rounds come in groups that grow while it
    does not stop, and shrink where a group's rounds would make the value vanish.
    """
    powers = powers or Powers(matrix)
    basis = np.stack(found, 1) if found else np.zeros((len(matrix), 0))
    v, first = powers.start(basis, tol, seed)
    v = np.random.default_rng(seed).normal(size=len(matrix)) if v is None else v
    v -= basis @ (basis.T @ v)
    v /= max(np.linalg.norm(v), 1e-300)
    most = powers.most
    s, step, taken, value = min(4, most), 0, first, 0.0
    while taken < rounds and step < PRODUCTS:
        w = powers[s] @ v
        w -= basis @ (basis.T @ w)
        taken, step = taken + (1 << s), step + 1
        size = np.linalg.norm(w)
        if size <= 1e-10:
            if not s and size <= 1e-14:
                return 0.0, v, taken
            if s:
                s = most = max(0, s - 2)
                continue
        v = w / size
        v -= basis @ (basis.T @ v)
        image = matrix @ v
        value = float(v @ image)
        if np.linalg.norm(image - basis @ (basis.T @ image) - value * v) <= 0.01 * tol:
            break
        if step % 3 == 0:
            s = min(s + 2, most)
    return value, v, taken


def leading_pairs(parts: list[Block], mass: np.ndarray, c: int, tol: float = 1e-5, mode: str = "bounded", seed: int = 0) -> tuple[list[Pair], int, int]:
    """The c largest pairs over all blocks (all leading ones if there are more), calls and rounds of the power method.

    mode: "bounded" as above, "naive" for c pairs of every block, none left out (the first one is computed, too, and
    then replaced by its closed form, so that both modes continue from equal vectors), "lapack" for a full symmetric
    solver as a referee.  Order: value, then smallest prototype, then ordinal.
    """
    pairs: list[Pair] = []
    calls = rounds = 0
    key = lambda p: (-round(p.value, 9), parts[p.block].ids[0], p.ordinal)
    if mode == "naive":
        for b, part in enumerate(parts):
            found: list[np.ndarray] = []
            powers = Powers(part.matrix)
            for j in range(min(c, len(part.ids))):
                value, v, r = next_pair(part.matrix, found, tol, seed + j, powers=powers)
                calls, rounds = calls + 1, rounds + r
                if not j:
                    value, v = 1.0, leading(part, mass)
                found.append(v)
                pairs.append(Pair(b, j, value, v))
        return sorted(pairs, key=key)[: max(c, len(parts))], calls, rounds
    if mode == "lapack":
        for b, part in enumerate(parts):
            values, vectors = np.linalg.eigh(np.asarray(part.matrix))
            pairs += [Pair(b, j, float(values[-1 - j]), vectors[:, -1 - j]) for j in range(len(part.ids))]
        return sorted(pairs, key=key)[: max(c, len(parts))], 0, 0
    for b, part in enumerate(parts):
        pairs.append(Pair(b, 0, 1.0, leading(part, mass)))
    if len(parts) >= c:
        return pairs, 0, 0
    traces = [float(p.matrix.trace()) for p in parts]
    values = [[1.0] for _ in parts]
    vectors = [[p.vector] for p in pairs]
    open_ = [(-bound(traces[b], values[b]), int(p.ids[0]), b) for b, p in enumerate(parts) if len(p.ids) > 1]
    heapq.heapify(open_)
    kept = [1.0] * len(parts) + [0.0] * (c - len(parts))  # a heap of the c largest values so far
    heapq.heapify(kept)
    powers: dict[int, Powers] = {}
    while open_:
        top, first, b = heapq.heappop(open_)
        if -top <= 1e-12 or -top < kept[0]:
            break
        if b not in powers:
            powers[b] = Powers(parts[b].matrix, c - len(parts) + 1)
        value, v, r = next_pair(parts[b].matrix, vectors[b], tol, seed + len(values[b]), powers=powers[b])
        calls, rounds = calls + 1, rounds + r
        values[b].append(value)
        vectors[b].append(v)
        pairs.append(Pair(b, len(values[b]) - 1, value, v))
        heapq.heappushpop(kept, value)
        if len(values[b]) < len(parts[b].ids):
            heapq.heappush(open_, (-bound(traces[b], values[b]), first, b))
    return sorted(pairs, key=key)[:c], calls, rounds


def tails(pairs: list[Pair], parts: list[Block], mass: np.ndarray, c: int) -> tuple[np.ndarray, np.ndarray]:
    """Scaled prototype rows of the pairs beyond the leading ones, and the roots of their values."""
    rest = [p for p in pairs if p.ordinal > 0][: max(0, c - len(parts))]
    out = np.zeros((len(mass), len(rest)))
    for t, p in enumerate(rest):
        ids = parts[p.block].ids
        out[ids, t] = np.sqrt(0.5) * p.vector / np.sqrt(np.maximum(mass[ids], 1e-300))
    return out, np.sqrt(np.maximum([p.value for p in rest], 0))


def literal_rows(pairs: list[Pair], parts: list[Block], mass: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All scaled prototype rows, leading ones included, with the roots of their values."""
    out = np.zeros((len(mass), len(pairs)))
    for t, p in enumerate(pairs):
        ids = parts[p.block].ids
        out[ids, t] = np.sqrt(0.5) * p.vector / np.sqrt(np.maximum(mass[ids], 1e-300))
    return out, np.sqrt(np.maximum([p.value for p in pairs], 0)), np.array([p.ordinal == 0 for p in pairs])
