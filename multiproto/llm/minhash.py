"""Near duplicates by ProbMinHash, banding and verification.

The elements of a document are its shingles of five words (64-bit hashes), weighted by their
counts; two documents are linked if their probability Jaccard similarity is 0.8 or more.  Each
element is a Poisson process of arrivals at the signature's registers, at a rate equal to its
weight; a register keeps the element that arrives first.  Elements step together as
vectors, and one stops as soon as its next arrival is later than every register's first.

1. Equal texts (lower case) become one node.
2. Nodes that agree on a band of registers share a bucket.  In each bucket its most central
   member (by the sizes of all its buckets) meets the others, so these pairs are linear in the
   bucket; they are verified exactly on their shingles, and the links make first classes.
3. Where the other members of a bucket are still of several classes, they meet in packed
   cells: the members of a bucket are dealt into blocks of bounded rows and bytes, a class that
   fills a block gets blocks of its own, and each two blocks that are not of one class make a
   cell.  A task adds up the shared shingles of the cells it holds by postings and returns the
   pairs of classes that a verified link joins; pairs that are no link are never rows.
4. Classes are the connected components of all links; the smallest doc_id names a class.

So every two nodes that share a bucket are compared or in one class already.  With 20 bands of
4 registers a pair of similarity 0.8 misses all buckets with probability 3e-5.  Null and empty
texts, and texts without a word, have no shingle: they are linked to nothing, and each such row
is a class by itself.  A text of one to four words is one shingle.  Very long texts take part
whole, in slices of a batch.  Equal rows are one class.  An empty table gives an empty result.
dedupe() returns the columns of its input, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, fresh, lean, pieces, whole_text
from .words import counted, mix, windows, word_hashes

WIDTH, SIMILARITY = 5, 0.8
#: Nodes and bytes of shingles of a block, and bytes of the cells that a task compares at a time.
BLOCK, BLOCK_BYTES, STEP = 2048, 4 << 20, 8 << 20
#: Slack of a similarity's rounding.
_TINY = 1e-12
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def _uniform(x: np.ndarray) -> np.ndarray:
    return ((x >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53


def signatures(doc: np.ndarray, item: np.ndarray, weight: np.ndarray, docs: int, registers: int) -> np.ndarray:
    """First arrivals' elements (docs x registers, uint64; 0 if a document has no element)."""
    first = np.full(docs * registers, np.inf)
    owner = np.zeros(docs * registers, np.uint64)
    late = np.full(docs, np.inf)
    time = np.zeros(len(item))
    rate, step = weight.astype(np.float64), 0
    while len(item):
        step += 1
        a = mix(item + np.uint64(step * int(_GOLD) & 0xFFFFFFFFFFFFFFFF))
        time = time - np.log(_uniform(a)) / rate
        live = time < late[doc]
        item, doc, time, rate, a = item[live], doc[live], time[live], rate[live], a[live]
        if not len(item):
            break
        at = doc * registers + (mix(a ^ _GOLD) % np.uint64(registers)).astype(np.int64)
        np.minimum.at(first, at, time)
        won = time == first[at]
        owner[at[won]] = item[won]
        touched = doc[np.flatnonzero(np.diff(doc, prepend=-1))]
        late[touched] = first.reshape(docs, registers)[touched].max(axis=1)
    return owner.reshape(docs, registers)


def band_keys(owner: np.ndarray, bands: int) -> np.ndarray:
    """A 64-bit key for each band of each document."""
    docs, registers = owner.shape
    rows = registers // bands
    parts = owner.reshape(docs, bands, rows)
    key = np.zeros((docs, bands), np.uint64)
    for r in range(rows):
        key = mix(key * np.uint64(31) + parts[:, :, r] + np.uint64(r + 1))
    return key


def similarity(ha: np.ndarray, wa: np.ndarray, hb: np.ndarray, wb: np.ndarray) -> float:
    """Probability Jaccard of two sets of sorted hashes with counts (an empty array of counts: all 1)."""
    _, i, j = np.intersect1d(ha, hb, assume_unique=True, return_indices=True)
    if not len(i):
        return 0.0
    if not len(wa) and not len(wb):
        return len(i) / (len(ha) + len(hb) - len(i))
    wa, wb = (w.astype(np.float64) if len(w) else np.ones(len(h)) for w, h in ((wa, ha), (wb, hb)))
    # J = sum over shared d of 1 / sum over e of max(wa[e] / wa[d], wb[e] / wb[d]), by sorted ratios.
    only_a, only_b = wa.sum() - wa[i].sum(), wb.sum() - wb[j].sum()
    x, y = wa[i], wb[j]
    ratio = x / y
    order = np.argsort(ratio, kind="stable")
    r, xs, ys = ratio[order], x[order], y[order]
    below_y = np.concatenate([[0], np.cumsum(ys)])  # elements with a ratio up to d's: y[e] / y[d] is the larger
    above_x = np.concatenate([np.cumsum(xs[::-1])[::-1], [0]])
    k = np.searchsorted(r, r, "right")
    total = (above_x[k] + only_a) / xs + (below_y[k] + only_b) / ys
    return float((1 / total).sum())


def shingle_sets(texts: list[str | None]) -> list[tuple[bytes, bytes]]:
    """Sorted shingle hashes (uint64) and their counts (uint32; none if all are 1) of each text."""
    h, ends = word_hashes(texts)
    d, e, w = counted(*windows(h, ends, WIDTH))
    cuts = np.searchsorted(d, np.arange(len(ends) + 1)).tolist()
    return [(e[i:j].astype("<u8").tobytes(), w[i:j].astype("<u4").tobytes() if (w[i:j] > 1).any() else b"") for i, j in zip(cuts[:-1], cuts[1:])]


class Cells:
    """Rows (cell, side, label, hashes, counts) of whole cells, compared within each cell."""

    def __init__(self, rows: list[tuple]):
        self.rows = rows
        self.sets = [(np.frombuffer(r[3], "<u8"), np.frombuffer(r[4], "<u4")) for r in rows]

    def links(self, similar: float) -> list[tuple[bytes, bytes]]:
        """Pairs of labels joined by two nodes of that similarity; of a cell with two sides, from one to the other."""
        out: list[tuple[bytes, bytes]] = []
        first = 0
        while first < len(self.rows):
            last = first
            while last < len(self.rows) and self.rows[last][0] == self.rows[first][0]:
                last += 1
            out += self._cell(first, last, similar)
            first = last
        return out

    def _cell(self, first: int, last: int, similar: float) -> list[tuple[bytes, bytes]]:
        n = last - first
        sides = np.array([r[1] for r in self.rows[first:last]])
        names, label = np.unique(np.array([r[2] for r in self.rows[first:last]], object), return_inverse=True)
        if len(names) < 2:
            return []
        top = np.arange(len(names))  # of each label, the label that it is united with
        sets = self.sets[first:last]
        sizes = np.array([len(h) for h, _ in sets])
        flat, owner = np.concatenate([h for h, _ in sets]), np.repeat(np.arange(n), sizes)
        order = np.argsort(flat, kind="stable")
        posts, new = owner[order], np.diff(flat[order], prepend=flat[order[:1]] ^ np.uint64(1)) != 0
        term = np.cumsum(new) - 1
        start = np.append(np.flatnonzero(new), len(flat))
        term_of = np.empty(len(flat), np.int64)
        term_of[order] = term
        begin = np.cumsum(sizes) - sizes
        plain = np.array([not len(w) for _, w in sets])
        both_sides = len(set(sides.tolist())) > 1
        most = np.bincount(label).argmax()  # one end of any pair of labels lies outside the largest class
        out = []
        for u in np.flatnonzero(label != most).tolist():
            own = term_of[begin[u] : begin[u] + sizes[u]]
            length = start[own + 1] - start[own]
            at = np.repeat(start[own] - np.cumsum(length) + length, length) + np.arange(int(length.sum()))
            met = posts[at]
            shared = np.bincount(met, minlength=n)
            need = (top[label] != top[label[u]]) & (shared > 0)
            if both_sides:
                need &= sides != sides[u]
            if plain[u]:
                even = need & plain & (shared >= (similar - _TINY) * (sizes + sizes[u] - shared))
                close = even | need & ~plain & (shared >= (similar - _TINY) * sizes[u])
            else:  # the weight in common, as a share of the own, bounds the similarity
                w = self.sets[first + u][1].astype(np.float64)
                even = np.zeros(n, bool)
                close = need & (np.bincount(met, np.repeat(w, length), n) >= (similar - _TINY) * w.sum())
            for v in np.flatnonzero(close).tolist():
                a, b = top[label[u]], top[label[v]]
                if a != b and (even[v] or similarity(*sets[u], *sets[v]) >= similar - _TINY):
                    top[top == a] = b
                    out.append((names[label[u]], names[label[v]]))
        return out


def linked(df: DataFrame, scratch: Scratch, text: str = "text", row_id: str = "doc_id", bands: int = 20, rows: int = 4, similar: float = SIMILARITY) -> tuple[DataFrame, DataFrame | None]:
    """Members (doc_id, node; node null without a word) and the label of each node that is linked (None if none shares a bucket)."""
    t = whole_text(text)
    plain = df.select(F.col(row_id).alias("doc_id"), t.alias("text"), F.unhex(F.md5(F.lower(t))).alias("node"))

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for s in pieces(b.column(1)):
                h, ends = word_hashes(b.column(1)[s].to_pylist())
                d, e, w = counted(*windows(h, ends, WIDTH))
                keys = band_keys(signatures(d, e, w, len(ends), bands * rows), bands)
                none = np.diff(ends, prepend=0) == 0
                flat = pa.array(keys.view(np.int64).ravel())
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(ends) * bands + 1, bands, dtype=np.int32)), flat)
                cut = b.slice(s.start, s.stop - s.start)
                node = pa.array([None if x else v for x, v in zip(none, cut.column(2).to_pylist())], pa.binary())
                yield pa.RecordBatch.from_arrays([cut.column(0), node, lists], names=["doc_id", "node", "bands"])

    kind = df.schema[row_id].dataType.simpleString()
    signed = scratch.table(plain.mapInArrow(lean(sign, "words"), f"doc_id {kind}, node binary, bands array<long>"), "signed")
    members = signed.select("doc_id", "node")
    nodes = signed.filter(F.col("node").isNotNull()).groupBy("node").agg(F.first("bands").alias("bands"))
    put = nodes.select("node", F.posexplode("bands").alias("band", "key"))
    shared = put.groupBy("band", "key").agg(F.count("*").alias("n")).filter(F.col("n") > 1)
    met = scratch.table(put.join(shared, ["band", "key"]), "met")
    if met.isEmpty():
        return members, None
    # The original of many copies shares large buckets with them in most bands, so it leads where it is.
    central = met.groupBy("node").agg(F.sum("n").alias("central"))
    lead = F.max(F.struct("central", F.xxhash64("node", "band").alias("h"), "node"))["node"].alias("head")
    heads = met.join(central, "node").groupBy("band", "key").agg(lead)
    bucket = scratch.table(met.join(heads, ["band", "key"]).filter(F.col("node") != F.col("head")), "bucket")
    scratch.drop("met")

    def shingle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for s in pieces(b.column(1)):
                sets = shingle_sets(b.column(1)[s].to_pylist())
                yield pa.RecordBatch.from_arrays([b.column(0)[s], pa.array([h for h, _ in sets], pa.binary()), pa.array([w for _, w in sets], pa.binary())], names=["node", "h", "w"])

    wanted = bucket.select("node").unionByName(bucket.select(F.col("head").alias("node"))).distinct()
    texts = plain.select("node", "text").dropDuplicates(["node"]).join(wanted, "node", "left_semi")
    shingles = scratch.table(texts.mapInArrow(lean(shingle, "words"), "node binary, h binary, w binary"), "shingles")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [[np.frombuffer(x, t) for x in b.column(c).to_pylist()] for c, t in ((2, "<u8"), (3, "<u4"), (4, "<u8"), (5, "<u4"))]
            good = pa.array([similarity(*x) >= similar - _TINY for x in zip(*sets)], pa.bool_())
            yield b.select(["a", "b"]).filter(good)

    own, other = shingles.toDF("a", "ha", "wa"), shingles.toDF("b", "hb", "wb")
    pairs = bucket.select(F.col("node").alias("a"), F.col("head").alias("b")).distinct()
    full = pairs.join(own, "a").join(other, "b").select("a", "b", "ha", "wa", "hb", "wb")
    links = scratch.table(full.mapInArrow(lean(verify, "words"), "a binary, b binary"), "links")
    label = components(links, scratch, "first")

    named = bucket.join(label, "node", "left").select("band", "key", "node", F.coalesce("label", "node").alias("label"))
    mixed = named.groupBy("band", "key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter(F.col("lo") != F.col("hi")).select("band", "key")
    open_ = scratch.table(named.join(mixed, ["band", "key"], "left_semi"), "open")
    scratch.drop("bucket")
    if not open_.isEmpty():
        cells = _cells(open_, shingles.select("node", (F.octet_length("h") + F.octet_length("w")).alias("bytes")), scratch)
        joined = scratch.table(_compared(cells.join(shingles, "node"), similar), "joined")
        scratch.drop("open", "cells")
        if not joined.isEmpty():  # the labels' own components are few and small
            again = components(joined, scratch, "second").select(F.col("node").alias("label"), F.col("label").alias("whole"))
            ends = label.unionByName(joined.select(F.explode(F.array("a", "b")).alias("node")).distinct().join(label, "node", "left_anti").select("node", F.col("node").alias("label")))
            label = ends.join(again, "label", "left").select("node", F.coalesce("whole", "label").alias("label"))
    scratch.drop("shingles")
    return members, label


def _cells(open_: DataFrame, sizes: DataFrame, scratch: Scratch) -> DataFrame:
    """cell, side, label and node: the nodes of each bucket (band, key), dealt into blocks that meet two by two.

    Classes over a block in size get blocks of their own, which do not meet each other.
    """
    of = lambda n, b: F.greatest(F.ceil(n / BLOCK), F.ceil(b / BLOCK_BYTES), F.lit(1)).cast("long")
    size = open_.join(sizes, "node").groupBy("band", "key", "label").agg(F.count("*").alias("n"), F.sum("bytes").alias("b"))
    size = scratch.table(size.withColumn("own", of(F.col("n"), F.col("b"))).withColumn("large", F.col("own") > 1), "sizes")
    small = size.filter(~F.col("large")).groupBy("band", "key").agg(of(F.sum("n"), F.sum("b")).alias("parts"))
    # A block is (label, number): of a large class, or (empty, number) for the small ones together.
    blocks = (
        size.filter("large").select("band", "key", "label", F.explode(F.sequence(F.lit(0), F.col("own") - 1)).alias("i"))
        .unionByName(small.select("band", "key", F.lit(b"").alias("label"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("i")))
        .groupBy("band", "key").agg(F.collect_list(F.struct("label", "i")).alias("blocks"))
    )
    dealt = open_.join(size.select("band", "key", "label", "own", "large"), ["band", "key", "label"]).join(small, ["band", "key"], "left")
    number = F.when(F.col("large"), F.pmod(F.xxhash64("node"), F.col("own"))).otherwise(F.pmod(F.xxhash64("label"), F.col("parts")))
    mine = F.struct(F.when(F.col("large"), F.col("label")).otherwise(F.lit(b"")).alias("label"), number.alias("i"))
    put = dealt.select("band", "key", "label", "node", mine.alias("mine")).join(blocks, ["band", "key"])
    met = put.withColumn("other", F.explode(F.filter("blocks", lambda o: (o["label"] != F.col("mine.label")) | (F.col("mine.label") == F.lit(b"")))))
    cell = F.xxhash64("band", "key", F.least("mine", "other"), F.greatest("mine", "other"), F.lit(1))
    return scratch.table(met.select(cell.alias("cell"), F.xxhash64("mine").alias("side"), "label", "node"), "cells")


def _compared(rows: DataFrame, similar: float) -> DataFrame:
    """Pairs (a, b) of labels that a link joins, from rows (cell, side, label, h, w); cells are of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0

        def found(rows: list[tuple]) -> pa.RecordBatch:
            pairs = Cells(rows).links(similar)
            return pa.RecordBatch.from_arrays([pa.array([p[k] for p in pairs], pa.binary()) for k in (0, 1)], ["a", "b"])

        for b in batches:
            for r in zip(*(c.to_pylist() for c in b.columns)):
                if size > STEP and r[0] != held[-1][0]:
                    yield found(held)
                    held, size = [], 0
                held.append(r)
                size += len(r[3]) + len(r[4]) + 200
        if held:
            yield found(held)

    sorted_ = rows.select("cell", "side", "label", "h", "w").repartition("cell").sortWithinPartitions("cell")
    return sorted_.mapInArrow(lean(run, "words"), "a binary, b binary").distinct()


def components(pairs: DataFrame, scratch: Scratch, name: str = "labels") -> DataFrame:
    """node and label (the smallest node of its component) of every node in pairs (a, b); the steps' tables go."""
    both = scratch.table(pairs.select("a", "b").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), f"{name}-edges")
    labels = scratch.table(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("label")), f"{name}-0")
    turn = 0
    while True:
        turn += 1
        near = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("label").alias("m"))
        step = labels.join(near, labels["node"] == near["a"]).select("node", F.col("label").alias("old"), F.least("label", "m").alias("label"))
        up = labels.select(F.col("node").alias("label"), F.col("label").alias("up"))
        labels = scratch.table(step.join(up, "label").select("node", "old", F.least("label", "up").alias("label")), f"{name}-{turn}")
        changed = not labels.filter(F.col("old") != F.col("label")).isEmpty()
        labels = labels.select("node", "label")
        scratch.drop(f"{name}-{turn - 1}")
        if not changed:
            scratch.drop(f"{name}-edges")
            return labels


def classes(df: DataFrame, scratch: Scratch, text: str = "text", row_id: str = "doc_id", **options) -> DataFrame:
    """doc_id, node and class_id of every row."""
    members, label = linked(df, scratch, text, row_id, **options)
    first = members.filter(F.col("node").isNotNull()).groupBy("node").agg(F.min("doc_id").alias("own"))
    if label is not None:
        first = first.join(label, "node", "left").select("node", "own", F.coalesce("label", "node").alias("label"))
        named = first.groupBy("label").agg(F.min("own").alias("class"))  # partial minima first, so a large class is no large task
        first = first.join(named, "label").select("node", F.col("class").alias("own"))
    whole = scratch.table(first, "classes")
    scratch.keep_only("signed", "classes")
    return members.join(whole, "node", "left").select("doc_id", "node", F.coalesce("own", "doc_id").alias("class_id"))


def dedupe(df: DataFrame, scratch: Scratch, text: str = "text", row_id: str = "doc_id", **options) -> DataFrame:
    """df without near duplicates: of each class the row of the smallest id stays, once."""
    found = classes(df, scratch, text, row_id, **options)
    keep = scratch.table(found.filter(F.col("class_id").eqNullSafe(F.col("doc_id"))).groupBy("doc_id", "node").count(), "keep")
    scratch.keep_only("keep")
    names = [F.col(f"`{c}`") for c in df.columns]
    at, key, mark, n = fresh(df.columns, "node_of", "id_of", "node_kept", "rows_kept")
    node = F.unhex(F.md5(F.lower(whole_text(text))))
    kept = keep.select(F.col("doc_id").alias(key), F.col("node").alias(mark), F.col("count").alias(n))
    same = F.col(f"`{row_id}`").eqNullSafe(F.col(key))
    rows = df.withColumn(at, node)
    out = rows.join(kept, same & ((F.col(at) == F.col(mark)) | F.col(mark).isNull()), "left_semi").select(*names)
    twice = kept.filter((F.col(n) > 1) & F.col(mark).isNotNull()).select(key)
    if twice.isEmpty():
        return out
    return out.join(twice, same, "left_anti").unionByName(out.join(twice, same, "left_semi").dropDuplicates([row_id]))
