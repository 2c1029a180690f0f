"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages (runs of ``PASSAGE`` characters, cut at white space).  Each
passage is encoded by shares of character classes and word shapes and by signed sums of
hashed words; a gated attention layer, learned from document labels alone, weighs the
passages; the weighted passage representation is scored by a logistic layer.  The network
is small enough to be trained on the driver from at most ``most`` labelled ids (the first by
hash), of whose texts executors encode at most ``most_passages`` passages, spread evenly; every
whole text is scored, all its passages in one matrix product a batch.

Null and empty texts are one empty passage, and get the score of that.  With labels of one
value only (or none), every score is that value's smoothed share; an empty table gives an empty
result.  Of several labels of an id the highest holds, null labels and ids are left out; repeated
rows of a drawn id are bags each (2 * ``most`` in all at most).  Equal texts get equal scores.  Columns
of any name may stand beside the text; one named as the output is replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, pieces, whole_text

PASSAGE, HASHED = 1000, 64
_CLASS = np.zeros(256, np.int64)
for _i, _chars in enumerate(["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " ", "\n\r\t", ".", ",", "!?", "|", "#$%&*@^~", "=+-_/\\<>[]{}()", "\"'`:;"]):
    _CLASS[[ord(c) for c in _chars]] = _i + 1
_CLASS[128:] = 13
CLASSES = 14
_SPREAD = np.random.default_rng(3).integers(1, 1 << 63, 256, dtype=np.uint64)


def passages(raw: bytes) -> list[bytes]:
    """The whole text in stretches of about PASSAGE bytes, cut at white space where there is some."""
    out, at = [], 0
    while len(raw) - at > PASSAGE + PASSAGE // 2:
        end = raw.rfind(b" ", at + PASSAGE // 2, at + PASSAGE) + 1 or at + PASSAGE
        out.append(raw[at:end])
        at = end
    out.append(raw[at:])
    return out


def encode(parts: list[bytes]) -> np.ndarray:
    """A row of features for each passage."""
    n = len(parts)
    buf = np.frombuffer(b"\n".join(parts) + b"\n", np.uint8)
    size = np.array([len(p) + 1 for p in parts])
    owner = np.repeat(np.arange(n), size)
    kind = _CLASS[buf]
    share = np.bincount(owner * CLASSES + kind, minlength=n * CLASSES).reshape(n, CLASSES) / size[:, None]
    # words: starts, lengths, hashes of their first letters and lengths
    space = (kind == 4) | (kind == 5)
    edge = np.diff(np.concatenate([[True], space]).astype(np.int8))
    start = np.flatnonzero(edge == -1)
    end = np.flatnonzero(edge == 1)
    own, length = owner[start], end[: len(start)] - start
    words = np.bincount(own, minlength=n)
    most = np.maximum(words, 1)
    mean = np.bincount(own, length, n) / most
    spread = np.sqrt(np.maximum(np.bincount(own, length.astype(float) ** 2, n) / most - mean**2, 0))
    prefix = np.cumsum(_SPREAD[buf], dtype=np.uint64)  # a word's letters, whatever their order
    h = prefix[end[: len(start)] - 1] - prefix[start] + _SPREAD[buf[start]] * np.uint64(3) + length.astype(np.uint64)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    key = np.unique(own.astype(np.uint64) << np.uint64(40) | h >> np.uint64(24))
    distinct = np.bincount((key >> np.uint64(40)).astype(np.int64), minlength=n) / most
    bucket = ((h >> np.uint64(33)) % np.uint64(HASHED)).astype(np.int64)
    sign = np.where((h >> np.uint64(32)) & np.uint64(1), 1.0, -1.0)
    hashed = np.bincount(own * HASHED + bucket, sign, n * HASHED).reshape(n, HASHED) / np.sqrt(most)[:, None]
    same = np.bincount(owner[1:], (buf[1:] == buf[:-1]).astype(float), n) / size
    opening = np.bincount(own, (kind[start] == 2).astype(float), n) / most
    closing = kind[np.maximum(end[: len(start)] - 1, 0)]
    tails = np.stack([np.bincount(own, ((closing == c)).astype(float), n) / most for c in (6, 7, 8, 9, 10, 11, 12)], 1)
    scalars = np.stack([np.log1p(size), mean, spread, distinct, same, opening, np.log1p(words)], 1)
    return np.concatenate([share, np.sqrt(share), scalars, tails, hashed], 1)


class Attention:
    """Gated attention over encoded passages: score = sigmoid(w . sum a_i h_i + b), h = relu(x E)."""

    def __init__(self, x: np.ndarray, hidden: int = 32, gate: int = 16, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-6
        glorot = lambda a, b: rng.normal(0, np.sqrt(2 / (a + b)), (a, b))
        self.p = {"E": glorot(x.shape[1], hidden), "e": np.zeros(hidden), "V": glorot(hidden, gate), "U": glorot(hidden, gate), "a": glorot(gate, 1)[:, 0], "w": glorot(hidden, 1)[:, 0], "b": np.zeros(1)}

    def forward(self, x: np.ndarray, bag: np.ndarray, bags: int) -> tuple:
        p, x = self.p, np.clip((x - self.mean) / self.scale, -6, 6)
        z = x @ p["E"] + p["e"]
        h = np.maximum(z, 0)
        t, g = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
        s = (t * g) @ p["a"]
        top = np.full(bags, -np.inf)
        np.maximum.at(top, bag, s)
        a = np.exp(s - top[bag])
        a /= np.bincount(bag, a, bags)[bag]
        m = np.zeros((bags, h.shape[1]))
        np.add.at(m, bag, a[:, None] * h)
        y = 1 / (1 + np.exp(-np.clip(m @ p["w"] + p["b"], -30, 30)))
        return x, z, h, t, g, a, m, y

    def gradient(self, x: np.ndarray, bag: np.ndarray, target: np.ndarray, weight: np.ndarray) -> dict:
        p, bags = self.p, len(target)
        x, z, h, t, g, a, m, y = self.forward(x, bag, bags)
        d = weight * (y - target) / bags
        dm = d[:, None] * p["w"]
        da = (dm[bag] * h).sum(1)
        ds = a * (da - np.bincount(bag, a * da, bags)[bag])
        dt, dg = ds[:, None] * p["a"] * g * (1 - t * t), ds[:, None] * p["a"] * t * g * (1 - g)
        dh = a[:, None] * dm[bag] + dt @ p["V"].T + dg @ p["U"].T
        dz = dh * (z > 0)
        return {"E": x.T @ dz, "e": dz.sum(0), "V": h.T @ dt, "U": h.T @ dg, "a": (t * g).T @ ds, "w": m.T @ d, "b": np.array([d.sum()])}

    def fit(self, bags: list[np.ndarray], y: np.ndarray, epochs: int = 30, batch: int = 64, rate: float = 4e-3, decay: float = 1e-4, seed: int = 11) -> Attention:
        rng = np.random.default_rng(seed)
        one, two = {k: np.zeros_like(v) for k, v in self.p.items()}, {k: np.zeros_like(v) for k, v in self.p.items()}
        step = 0
        for epoch in range(epochs):
            order = rng.permutation(len(bags))
            for lo in range(0, len(order), batch):
                some = order[lo : lo + batch]
                x, bag = np.concatenate([bags[i] for i in some]), np.repeat(np.arange(len(some)), [len(bags[i]) for i in some])
                grads, step = self.gradient(x, bag, y[some], np.ones(len(some))), step + 1
                for k, g in grads.items():
                    g = g + decay * self.p[k]
                    one[k] = 0.9 * one[k] + 0.1 * g
                    two[k] = 0.999 * two[k] + 0.001 * g * g
                    self.p[k] -= rate * (1 - epoch / epochs) * (one[k] / (1 - 0.9**step)) / (np.sqrt(two[k] / (1 - 0.999**step)) + 1e-8)
        return self

    def score(self, x: np.ndarray, bag: np.ndarray, bags: int) -> np.ndarray:
        return self.forward(x, bag, bags)[-1]


def encode_texts(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Features of all passages, and the text of each."""
    cut = [passages((t or "").encode()) for t in texts]
    return encode([p for c in cut for p in c]), np.repeat(np.arange(len(cut)), list(map(len, cut)))


def train(df: DataFrame, labels: DataFrame, text: str = "text", row_id: str = "doc_id", label: str = "quality", most: int = 4000, most_passages: int = 64, **options) -> Attention | float:
    """A model from at most so many labelled ids (drawn by hash) and passages of each; a constant if labels have one value."""
    y = labels.filter(F.col(label).isNotNull() & F.col(row_id).isNotNull()).groupBy(F.col(row_id).alias("id")).agg(F.max(F.col(label).cast("double")).alias("y"))
    sizes = {r["y"]: r["count"] for r in y.groupBy("y").count().collect()}
    if len(sizes) < 2:
        return (sum(v * n for v, n in sizes.items()) + 0.5) / (sum(sizes.values()) + 1)
    drawn = y.orderBy(F.xxhash64("id", F.lit("quality")), "id").limit(most)
    rows = df.select(F.col(row_id).alias("id"), whole_text(text).alias("t")).join(F.broadcast(drawn), "id").select(F.col("id").cast("string").alias("i"), "y", "t")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = []
            for t in b.column(2).to_pylist():
                cut = passages(t.encode())
                some = cut if len(cut) <= most_passages else [cut[i] for i in np.linspace(0, len(cut) - 1, most_passages).astype(int)]
                made.append(encode(some).astype("<f4").tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(made, pa.binary())], ["i", "y", "x"])

    taken = rows.mapInArrow(run, "i string, y double, x binary").orderBy("i", F.xxhash64("x")).limit(2 * most).collect()
    if len({r["y"] for r in taken}) < 2:
        return float(np.mean([r["y"] for r in taken] or [0.5]))
    wide = encode([b""]).shape[1]
    bags = [np.frombuffer(r["x"], "<f4").reshape(-1, wide).astype(np.float64) for r in taken]
    return Attention(np.concatenate(bags)).fit(bags, np.array([r["y"] for r in taken]), **options)


def score(df: DataFrame, model: Attention | float, text: str = "text", out: str = "score") -> DataFrame:
    """df with the score (0 to 1) of each whole text."""
    shared = df.sparkSession.sparkContext.broadcast(model)  # a few thousand numbers
    plain = [F.col(f"`{c}`") for c in df.columns if c != out]
    schema = df.select(*plain).schema.add(out, "double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for b in batches:
            for s in pieces(b.column(b.num_columns - 1)):
                cut = b.slice(s.start, s.stop - s.start)
                n = cut.num_rows
                value = np.full(n, model) if isinstance(model, float) else model.score(*encode_texts(cut.column(b.num_columns - 1).to_pylist()), n)
                yield pa.RecordBatch.from_arrays([*cut.columns[:-1], pa.array(value)], names=[f.name for f in schema])

    return df.select(*plain, F.col(text).alias(*fresh(df.columns, "text"))).mapInArrow(run, schema)
