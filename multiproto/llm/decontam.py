"""Benchmark decontamination by latent semantic retrieval.

Texts are cut into passages of ``PASSAGE`` words that overlap by half.  Over the words of
the benchmark, passages have TF-IDF vectors whose document
frequencies come from all half passages of all texts.  A distributed randomised SVD finds
their latent space: each task adds up its share of G @ Omega (G the Gram matrix of the
passages, Omega random), partial sums meet in two salted levels, and the driver factorises
the small result (a one-pass Nystroem form, as G is positive semi-definite).  Items and passages are compared by cosine in that space; the
candidates of a text are all items at or over ``cosine`` at a passage, and, whatever the
cosine, all whose words about a passage could be enough for ``sure``.  Passages with too few
words of an item for the word check are left out first; the bound follows from its thresholds.

A candidate is checked on words: the longest common subsequence of the item with the text
around the passage (bit-parallel), within one and a half times its length, as a share of
the item.  From ``sure`` on the text holds
the item; from ``near`` on it does if the cosine allows and the answer, too, is found there in order (a share of
``answer`` of its words): paraphrases keep the answer.  Where the benchmark has no answer
column, the last sentence of an item is its answer.

Texts of any length are searched whole, in stripes of passages.  An empty table or an empty
benchmark gives an empty result; columns of any name may stand beside the text.
Nothing is shuffled but the partial sums.  The benchmark is sent to the executors in blocks
of at most ``block`` items.  Null and empty texts and items match nothing; an item matches
a text once (at the passage of the best cosine that passes); equal rows get equal results.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, fresh, lean, pieces, whole_text
from .words import word_hashes

PASSAGE = 32
HALF = PASSAGE // 2
#: Words in more than this share of the items (and in over three) are not counted before the word check; bytes of text in a step.
COMMON, SLICE = 0.05, 400_000
#: Items and passages that are compared at a time, whatever the length of a text.
TILE, STRIPE = 512, 4096
#: Words (times 64-bit rows of their items) of the stretches that are compared together.
CHUNK = 1_000_000


def common_subsequence(item: dict[int, int], size: int, words: list[int]) -> int:
    """Length of the longest common subsequence; item gives each word's positions as bits."""
    full = (1 << size) - 1
    row = full
    for w in words:
        hit = item.get(w)
        if hit:
            u = row & hit
            row = (row + u | row - u) & full
    return size - bin(row).count("1")


def common_lengths(word: np.ndarray, lo: np.ndarray, hi: np.ndarray, item: np.ndarray, items: Items, share: float = 0.0) -> np.ndarray:
    """Length of the longest common subsequence of each stretch word[lo:hi] (columns) with its item; 0 may stand for less than a share of the item.

    The same recurrence as above with rows of 64-bit words, all stretches stepping together.
    """
    out = np.zeros(len(item), np.int64)
    size, limbs = hi - lo, -(-items.sizes[item] // 64)
    order = np.lexsort((item, limbs))
    cost = np.cumsum((np.maximum.accumulate(size[order]) * limbs[order]))  # of a chunk, near enough
    at = 0
    while at < len(order):
        last = max(at + 1, int(np.searchsorted(cost, (cost[at - 1] if at else 0) + CHUNK)))
        some = order[at:last]
        out[some] = _step_together(word, lo[some], hi[some], item[some], items, share)
        at = last
    return out


def _step_together(word: np.ndarray, lo: np.ndarray, hi: np.ndarray, item: np.ndarray, items: Items, share: float) -> np.ndarray:
    n, width, limbs, none = len(item), int((hi - lo).max()), int(-(-items.sizes[item].max() // 64)), len(items.vocab)
    at = lo + np.arange(width)[:, None]
    column = word.take(at, mode="clip")
    np.putmask(column, at >= hi, none)
    hits = np.empty((width, limbs, n), np.uint64)
    table = np.zeros((limbs, none + 1), np.uint64)
    cuts = np.flatnonzero(np.diff(item, prepend=-1, append=-1))
    for i, j in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        own, mask = items.masks[item[i]]
        table[: mask.shape[0], own] = mask
        for w in range(limbs):
            hits[:, w, i:j] = table[w].take(column[:, i:j])
        table[:, own] = 0
    # A common subsequence is no longer than the places of the item whose words the stretch has at all.
    out = np.bitwise_count(np.bitwise_or.reduce(hits, axis=0)).sum(0, dtype=np.int64)
    live = np.flatnonzero(out >= np.ceil(share * items.sizes[item] - 1e-9))
    out[:] = 0
    if not len(live):
        return out
    n, hits, sizes = len(live), hits[:, :, live] if len(live) < n else hits, items.sizes[item[live]]
    full = np.zeros((limbs, n), np.uint64)
    for w in range(limbs):
        used = np.clip(sizes - 64 * w, 0, 64).astype(np.uint64)
        full[w] = np.where(used == 64, ~np.uint64(0), (np.uint64(1) << np.minimum(used, np.uint64(63))) - np.uint64(1))
    row = full
    for hit in hits:
        used = row & hit
        if limbs == 1:
            row = row + used | row - used
            continue
        carry, new = np.zeros(n, np.uint64), np.empty_like(row)
        for w in range(limbs):
            total = row[w] + used[w]
            over = total < row[w]
            total = total + carry
            over |= total < carry
            carry = over.astype(np.uint64)
            new[w] = total | row[w] - used[w]
        row = new
    out[live] = sizes - np.bitwise_count(row & full).sum(0)
    return out


def add_groups(index: np.ndarray, take: np.ndarray, source: np.ndarray, out: np.ndarray) -> None:
    """out[index] += source[take] for a sorted index: rows of small groups together, large groups one by one."""
    first = np.flatnonzero(np.diff(index, prepend=-1))
    size = np.diff(first, append=len(index))
    small = size <= HALF
    for k in range(min(HALF, int(size.max(initial=0)))):
        g = first[small & (size > k)]
        out[index[g]] += source[take[g + k]]
    for f, n in zip(first[~small].tolist(), size[~small].tolist()):
        for lo in range(f, f + n, 8192):
            out[index[f]] += source[take[lo : min(lo + 8192, f + n)]].sum(0)


def bits(words: list[int]) -> dict[int, int]:
    out: dict[int, int] = {}
    for i, w in enumerate(words):
        out[w] = out.get(w, 0) | 1 << i
    return out


class Halves:
    """A batch of texts in half passages over the vocabulary: words, their columns and their half passages."""

    def __init__(self, texts: list, vocab: np.ndarray):
        self.h, self.ends = word_hashes(texts)
        sizes = np.diff(self.ends, prepend=0)
        self.count = -(-sizes // HALF)  # half passages of each text
        self.first = np.cumsum(self.count) - self.count
        doc = np.repeat(np.arange(len(sizes)), sizes)
        within = np.arange(len(self.h)) - np.repeat(self.ends - sizes, sizes)
        half = self.first[doc] + within // HALF if len(self.h) else np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(vocab, self.h), len(vocab) - 1)
        ok = vocab[at] == self.h
        self.word = np.where(ok, at, len(vocab))  # each word's column; one past the last for any other word
        self.column, self.half = at[ok], half[ok]
        self.total = int(self.count.sum())
        self.last = np.zeros(self.total, bool)  # the last half of a text pairs with none after it
        if self.total:
            self.last[(self.first + self.count - 1)[self.count > 0]] = True

    def held(self, postings: tuple[np.ndarray, np.ndarray], items: int, reach: int, lo: int, hi: int) -> np.ndarray:
        """Bound of the counted words of each item in passages lo to hi and the ``reach`` halves at their sides (passages x items)."""
        first, size = lo - reach, hi - lo + 2 * reach + 1
        a, b = np.searchsorted(self.half, [max(first, 0), first + size])
        column, (start, item) = self.column[a:b], postings
        n = start[column + 1] - start[column]
        at = np.repeat(start[column] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
        total = np.zeros((size + 1, items), np.int32)  # over a text's border it holds at most too much
        total[1:] = np.bincount(np.repeat(self.half[a:b] - first, n) * items + item[at], minlength=size * items).reshape(size, items)
        np.cumsum(total, 0, out=total)
        return total[2 * reach + 2 :] - total[: hi - lo]

    def places(self, tile: Tile, lo: int, hi: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Bound of the counted places of item j (of a tile with places) whose words lie about passage lo + i, a word of the text counting once."""
        first, size, items = lo - tile.reach, hi - lo + 2 * tile.reach + 1, len(tile.items)
        a, b = np.searchsorted(self.half, [max(first, 0), first + size])
        column, (start, item) = self.column[a:b], tile.postings
        n = start[column + 1] - start[column]
        at = np.repeat(start[column] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
        table = np.zeros(size * items, np.uint64)
        np.bitwise_or.at(table, np.repeat(self.half[a:b] - first, n) * items + item[at], tile.places[at])
        found, own = np.zeros(len(i), np.uint64), tile.reaches[j]
        for k in range(2 * tile.reach + 2):
            near = (k >= tile.reach - own) & (k <= tile.reach + 1 + own)
            found[near] |= table[(i[near] + k) * items + j[near]]
        return np.bitwise_count(found)

    def sums(self, rows: np.ndarray) -> np.ndarray:
        """Sums of rows[column] over passages; passage p is half p and the next one of the same text."""
        out = np.zeros((self.total + 1, rows.shape[1]), rows.dtype)
        add_groups(self.half, self.column, rows, out)
        return out[:-1] + np.where(self.last[:, None], 0, out[1:])


class Tile:
    """Up to ``TILE`` items of about one length and what a text must hold of them.

    A common subsequence of L of an item's n words has L - c of its counted words if c of the n are not counted, so
    passages whose stretch has fewer cannot pass the word check.  Stop words are not counted, but for items that the
    rest of their words could not tell from other texts.
    """

    def __init__(self, items: Items, at: list[int], sure: float, near: float):
        self.items = np.array(at)
        rows, least = [], []
        for j, i in enumerate(at):
            w = np.array(items.words[i], np.uint64)
            n, counted = len(w), w[np.isin(w, items.rare)]
            if math.ceil(sure * n - 1e-9) <= n - len(counted):
                counted = w
            least.append([max(math.ceil(share * n - 1e-9) - n + len(counted), 0) for share in (near, sure)])
            rows += [(c, j) for c in np.searchsorted(items.vocab, np.unique(counted)).tolist()]
        rows.sort()
        column = np.array([r[0] for r in rows], np.int64)
        self.postings = np.searchsorted(column, np.arange(len(items.vocab) + 1)), np.array([r[1] for r in rows], np.int64)
        self.near, self.sure = np.array(least).T
        self.reaches = -(-items.sizes[self.items] // HALF)
        self.reach = int(self.reaches.max())
        self.places = None  # of each posting, the word's places in the item as bits
        if items.sizes[self.items].max() <= 64:
            held = [dict(zip(items.masks[i][0].tolist(), items.masks[i][1][0].tolist())) for i in at]
            self.places = np.array([held[j][c] for c, j in rows], np.uint64)


def _summed(parts: DataFrame, scratch: Scratch, name: str) -> np.ndarray:
    """Sum of the tasks' float64 vectors (task, block, raw) by block, in two levels; the blocks in order."""

    def add(table: pa.Table) -> pa.Table:
        total = np.sum([np.frombuffer(x.as_py(), "<f8") for x in table.column("raw")], axis=0)
        return pa.table({"salt": table.column("salt")[:1], "block": table.column("block")[:1], "raw": pa.array([total.tobytes()], pa.binary())})

    schema = "salt int, block int, raw binary"
    part = parts.withColumn("salt", F.pmod(F.xxhash64("raw"), F.lit(64)).cast("int")).select("salt", "block", "raw")
    once = part.groupBy("salt", "block").applyInArrow(add, schema)
    twice = scratch.table(once.groupBy("block").applyInArrow(add, schema), name)
    rows = sorted(twice.select("block", "raw").collect())  # as large as the vocabulary, whatever the corpus
    return np.concatenate([np.frombuffer(r.raw, "<f8") for r in rows]) if rows else np.zeros(0)


class Items:
    """The benchmark: words of items and answers, vocabulary and sizes."""

    def __init__(self, rows: list[tuple[int, str, str]]):
        self.ids = [r[0] for r in rows]
        words, ends = word_hashes([r[1] for r in rows])
        answers, stops = word_hashes([r[2] for r in rows])
        self.words = [words[i:j].tolist() for i, j in zip([0, *ends[:-1].tolist()], ends.tolist())]
        self.answers = [answers[i:j].tolist() for i, j in zip([0, *stops[:-1].tolist()], stops.tolist())]
        held = np.unique(np.concatenate([np.unique(np.array(w, np.uint64)) for w in self.words] or [words]), return_counts=True)
        self.vocab, self.rare = held[0], held[0][held[1] <= max(3, COMMON * len(rows))]
        self.sizes = np.array(list(map(len, self.words)), np.int64)
        self.masks = []  # of each item its words' columns, with their positions as bits
        for w in self.words:
            limbs, at = max(1, -(-len(w) // 64)), np.searchsorted(self.vocab, np.array(w, np.uint64))
            own, where = np.unique(at, return_inverse=True)
            place, mask = np.arange(len(w)), np.zeros((limbs, len(own)), np.uint64)
            np.bitwise_or.at(mask, (place // 64, where), np.uint64(1) << (place % 64).astype(np.uint64))
            self.masks.append((own, mask))

    def tiles(self, sure: float, near: float) -> list[Tile]:
        order = sorted((i for i, w in enumerate(self.words) if w), key=lambda i: len(self.words[i]))
        return [Tile(self, order[lo : lo + TILE], sure, near) for lo in range(0, len(order), TILE)]


def last_sentence(text: str) -> str:
    cut = [s for s in text.replace("!", ".").replace("?", ".").replace("\n", ".").split(".") if s.strip()]
    return cut[-1] if cut else ""


def model(df: DataFrame, items: Items, scratch: Scratch, text: str, rank: int, extra: int, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Inverse document frequencies and the latent basis (vocabulary x rank) from all passages of df, in one scan.

    With C = T^T T for the term counts T and D the inverse document frequencies, G = D C D.  The scan takes C @ Omega;
    D (C Omega) is then G times the test matrix D^-1 Omega, so frequencies need no scan of their own.
    """
    spark, size = df.sparkSession, len(items.vocab)
    texts = df.select(whole_text(text).alias("t"))
    width = min(rank + extra, size)
    omega = np.random.default_rng(seed).normal(size=(size, width))
    shared = spark.sparkContext.broadcast((items.vocab, omega.astype(np.float32)))
    per = 256  # vocabulary rows in a block

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, rows = shared.value
        total, seen, n = np.zeros((size, width)), np.zeros(size), 0
        for b in batches:
            for s in pieces(b.column(0), SLICE):
                x = Halves(b.column(0)[s].to_pylist(), vocab)
                n += x.total
                if not len(x.half):
                    continue
                y = x.sums(rows)
                both = y.copy()  # a word belongs to the passage of its half and to the one before
                both[1:] += np.where(x.last[:-1, None], 0, y[:-1])
                order = np.argsort(x.column, kind="stable")
                column, half = x.column[order], x.half[order]
                once = (np.diff(column, prepend=-1) != 0) | (np.diff(half, prepend=-1) != 0)
                seen += np.bincount(column[once], minlength=size)
                add_groups(column, half, both, total)
        blocks = -(-size // per)
        raw = [total[i * per : (i + 1) * per].astype("<f8").tobytes() for i in range(blocks)] + [np.append(seen, n).astype("<f8").tobytes()]
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(blocks + 1, dtype=np.int32)), pa.array(raw)], ["block", "raw"])

    found = _summed(texts.mapInArrow(lean(sketch, "words"), "block int, raw binary"), scratch, "sketch")
    found = found if len(found) else np.zeros(size * width + size + 1)
    c, seen, n = found[: size * width].reshape(size, width), found[size * width : -1], found[-1]
    idf = np.log((n + 1) / (seen + 1)) + 0.1
    g, test = idf[:, None] * c, omega / idf[:, None]
    core = test.T @ g
    shift = 1e-9 * max(np.linalg.norm(g), 1e-12)
    value, vector = np.linalg.eigh((core + core.T) / 2 + shift * (test.T @ test))
    good = value > 1e-12 * max(value.max(initial=0), 1e-300)
    half = (g + shift * test) @ (vector[:, good] / np.sqrt(value[good]))
    basis, _, _ = np.linalg.svd(half, full_matrices=False)
    return idf, basis[:, :rank]


def find(
    df: DataFrame,
    benchmark: DataFrame,
    scratch: Scratch,
    text: str = "text",
    row_id: str = "doc_id",
    item_text: str = "text",
    item_id: str = "item_id",
    item_answer: str | None = None,
    rank: int = 128,
    extra: int = 16,
    cosine: float = 0.25,
    sure: float = 0.7,
    near: float = 0.5,
    answer: float = 0.75,
    block: int = 20_000,
) -> DataFrame:
    """doc_id, item_id, cosine, lcs (share of the item) and answer (share of the answer) of every text that holds an item."""
    spark = df.sparkSession
    rows = benchmark.filter(F.col(item_text).isNotNull()).select(F.col(item_id), F.col(item_text), F.col(item_answer) if item_answer else F.lit(None).cast("string")).orderBy(item_id)
    kind = df.schema[row_id].dataType.simpleString()
    schema = f"doc_id {kind}, item_id long, cosine double, lcs double, answer double"
    out, batch = None, []
    for r in rows.toLocalIterator():
        batch.append((r[0], r[1], r[2] if r[2] is not None else last_sentence(r[1])))
        if len(batch) == block:
            out, batch = _with(out, _find(df, Items(batch), scratch, text, row_id, schema, rank, extra, cosine, sure, near, answer)), []
    if batch:
        out = _with(out, _find(df, Items(batch), scratch, text, row_id, schema, rank, extra, cosine, sure, near, answer))
    return spark.createDataFrame([], schema) if out is None else out


def _with(out: DataFrame | None, more: DataFrame) -> DataFrame:
    return more if out is None else out.unionByName(more)


def _find(df, items, scratch, text, row_id, schema, rank, extra, cosine, sure, near, answer) -> DataFrame:
    spark = df.sparkSession
    if not len(items.vocab):
        return spark.createDataFrame([], schema)
    idf, basis = model(df, items, scratch, text, rank, extra)
    rows = (idf[:, None] * basis).astype(np.float32)
    q = np.stack([rows[np.searchsorted(items.vocab, np.array(w, np.uint64))].sum(0) if w else np.zeros(rows.shape[1], np.float32) for w in items.words])
    q /= np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-12)
    shared = spark.sparkContext.broadcast((items, rows, q.T.copy(), items.tiles(sure, near)))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items, rows, q, tiles = shared.value
        answers = [bits(w) for w in items.answers]
        for b in batches:
            for s in pieces(b.column(1), SLICE):
                x = Halves(b.column(1)[s].to_pylist(), items.vocab)
                if not len(x.half):
                    continue
                y = x.sums(rows)
                norm = np.sqrt(np.einsum("ij,ij->i", y, y))
                at, item, near_by = [], [], []
                for tile, lo in ((t, lo) for t in tiles for lo in range(0, x.total, STRIPE)):
                    hi = min(lo + STRIPE, x.total)
                    c = y[lo:hi] @ q[:, tile.items]
                    count = x.held(tile.postings, len(tile.items), tile.reach, lo, hi)
                    close = c >= cosine * norm[lo:hi, None] + 1e-9
                    i, j = np.nonzero((count >= tile.sure) | (count >= tile.near) & close)
                    if tile.places is not None and len(i):
                        held = x.places(tile, lo, hi, i, j)
                        may = (held >= tile.sure[j]) | (held >= tile.near[j]) & close[i, j]
                        i, j = i[may], j[may]
                    at.append(lo + i)
                    item.append(tile.items[j])
                    near_by.append(c[i, j] / np.maximum(norm[lo + i], 1e-12))
                at, item, near_by = np.concatenate(at), np.concatenate(item), np.concatenate(near_by)
                doc = np.searchsorted(x.first, at, "right") - 1
                sizes = np.diff(x.ends, prepend=0)
                n = items.sizes[item]
                begin, mid = x.ends[doc] - sizes[doc], (at - x.first[doc]) * HALF
                lo, hi = begin + np.maximum(0, mid - n), begin + np.minimum(sizes[doc], mid + PASSAGE + n)
                share = common_lengths(x.word, lo, hi, item, items, near) / n
                # Common words add up over a wide stretch, so the item must lie close together.
                tight, step = n + n // 2, np.maximum(1, n // 4)
                wide = np.flatnonzero((share >= near) & (hi - lo > tight))
                if len(wide):
                    turns = -(-(hi - lo - tight)[wide] // step[wide]) + 1
                    which = np.repeat(wide, turns)
                    start = lo[which] + (np.arange(len(which)) - np.repeat(np.cumsum(turns) - turns, turns)) * step[which]
                    found = common_lengths(x.word, start, np.minimum(start + tight[which], hi[which]), item[which], items, near) / n[which]
                    share[wide] = np.maximum.reduceat(found, np.cumsum(turns) - turns)
                left = np.flatnonzero(share >= near)
                order = left[np.lexsort((-near_by[left], item[left], doc[left]))]  # of each text and item, the passages by falling cosine until one passes
                best: dict[tuple[int, int], tuple[float, float, float]] = {}
                for k, j, d, v, f in zip(order.tolist(), item[order].tolist(), doc[order].tolist(), near_by[order].tolist(), share[order].tolist()):
                    if (d, j) in best:
                        continue
                    a, said = len(items.answers[j]), 0.0
                    if f < sure and v <= cosine:
                        continue
                    if a:
                        said = common_subsequence(answers[j], a, x.h[int(lo[k]) : int(hi[k])].tolist()) / a
                    if f >= sure or said >= answer:
                        best[d, j] = f, said, v
                if best:
                    keys = list(best)
                    took = pa.array([s.start + d for d, _ in keys])
                    yield pa.RecordBatch.from_arrays(
                        [b.column(0).take(took), pa.array([items.ids[j] for _, j in keys], pa.int64()), *[pa.array([best[k][c] for k in keys], pa.float64()) for c in (2, 0, 1)]],
                        names=["doc_id", "item_id", "cosine", "lcs", "answer"],
                    )

    return df.select(F.col(row_id).alias("doc_id"), whole_text(text).alias("t")).mapInArrow(lean(search, "words"), schema)


def clean(df: DataFrame, benchmark: DataFrame, scratch: Scratch, text: str = "text", row_id: str = "doc_id", **options) -> DataFrame:
    """df without the rows that hold a benchmark item; of repeated ids, all rows go if one holds an item."""
    (own,) = fresh(df.columns, "held_id")
    held = scratch.table(find(df, benchmark, scratch, text, row_id, **options).select(F.col("doc_id").alias(own)).distinct(), "held")
    scratch.keep_only("held")
    return df.join(held, F.col(f"`{row_id}`").eqNullSafe(F.col(own)), "left_anti")
