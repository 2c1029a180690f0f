"""Token files by a static range asymmetric numeral system.

Rows are put in order of id by range partitions; each partition becomes one part of the
file.  A part has one frequency table (counts of all its tokens, scaled to 2**18), which
all its blocks share.  A block holds whole documents of about a million tokens, coded in
up to 2,048 interleaved lanes: token i belongs to lane i mod lanes, all lanes step
together as vectors, and renormalisation words follow each other in the order in which
the decoder wants them.  Blocks are independent; checkpoints inside a block hold the
lanes' states and the word position, so a block is decoded from all of them at once, and
each segment must end in the next one's states; a CRC-32 of the ids guards each block.

Layout (a folder of Parquet files, one row a block): part, block, n_docs, null_ids (how many of
the first documents have a null id, which comes before all others), doc_ids (int64),
lengths (int64), n_tokens, lanes, table (deflated symbols and frequencies; equal within a
part, so stored once a file), states (uint64 a lane), words (uint32), checkpoints (step,
word position and states of each), crc32.

A null text is empty; a document of an empty text holds the end id alone.  Rows of equal
id follow each other in order of their text's hash.  An empty table gives an empty file.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import MOST_CHUNKS, MOST_WORDS, PIECE, coder
from .common import partitions_for, pieces, tokenizer_file, whole_text

BITS, LOW = 18, np.uint64(1 << 31)
_32, _MASK32, _BITS, _SLOTS = np.uint64(32), np.uint64(0xFFFFFFFF), np.uint64(BITS), np.uint64((1 << BITS) - 1)
BLOCK_TOKENS, CHECK_STEPS = 1 << 20, 128
SCHEMA = "part int, block int, n_docs long, null_ids long, doc_ids binary, lengths binary, n_tokens long, lanes int, table binary, states binary, words binary, checkpoints binary, crc32 long"


def scaled(counts: np.ndarray) -> np.ndarray:
    """Frequencies with the sum 2**BITS, at least 1 for each symbol that occurs."""
    used = np.flatnonzero(counts)
    if len(used) > 1 << BITS:
        raise ValueError("more symbols than slots")
    spare = (1 << BITS) - len(used)
    share = counts[used] * spare / counts[used].sum()
    f = np.floor(share).astype(np.int64)
    rest = spare - f.sum()
    f[np.argsort(f - share, kind="stable")[:rest]] += 1
    out = np.zeros(len(counts), np.int64)
    out[used] = f + 1
    return out


def pack_table(freq: np.ndarray) -> bytes:
    used = np.flatnonzero(freq)
    return zlib.compress(np.concatenate([np.diff(used, prepend=0), freq[used]]).astype("<u4").tobytes(), 6)


class Table:
    def __init__(self, packed: bytes):
        both = np.frombuffer(zlib.decompress(packed), "<u4").astype(np.int64)
        used, f = np.cumsum(both[: len(both) // 2]), both[len(both) // 2 :]
        self.symbols = np.repeat(used, f).astype(np.uint32)
        start = np.cumsum(f) - f
        self.freq = np.repeat(f, f).astype(np.uint64)  # by slot
        self.bias = (np.arange(len(self.symbols)) - np.repeat(start, f)).astype(np.uint64)  # slot less the symbol's start


def lanes_for(n: int) -> int:
    return 1 << min(11, max(0, (n // 128).bit_length() - 1))


def encode_block(ids: np.ndarray, freq: np.ndarray, lanes: int, every: int = CHECK_STEPS) -> tuple[bytes, bytes, bytes]:
    """States, words and checkpoints of one block."""
    cum = np.cumsum(freq) - freq
    f_of, c_of = freq.astype(np.uint64)[ids], cum.astype(np.uint64)[ids]
    x = np.full(lanes, LOW)
    steps = -(-len(ids) // lanes)
    words: list[np.ndarray] = []
    marks, emitted = [], 0
    room = np.uint64(63 - BITS)
    for t in range(steps - 1, -1, -1):
        f, c = f_of[t * lanes : (t + 1) * lanes], c_of[t * lanes : (t + 1) * lanes]
        y = x[: len(f)]
        over = y >= (f << room)
        w = y[over]
        if len(w):
            words.append((w & _MASK32).astype("<u4"))
            emitted += len(w)
            y = np.where(over, y >> _32, y)
        q = y // f
        x[: len(f)] = (q << _BITS) + (y - q * f) + c
        if t and t % every == 0:
            marks.append((t, emitted, x.copy()))
    flow = np.concatenate(words[::-1]) if words else np.zeros(0, "<u4")
    checks = b"".join(np.array([t, emitted - e], "<u8").tobytes() + s.astype("<u8").tobytes() for t, e, s in marks[::-1])
    return x.astype("<u8").tobytes(), flow.tobytes(), checks


def decode_steps(x: np.ndarray, flow: np.ndarray, at: int, first: int, last: int, n: int, lanes: int, table: Table, out: np.ndarray) -> None:
    """Decodes steps first to last (exclusive) into out, from states x and word position at."""
    for t in range(first, last):
        k = min(lanes, n - t * lanes)
        y = x[:k]
        slot = (y & _SLOTS).astype(np.int64)
        out[t * lanes : t * lanes + k] = table.symbols[slot]
        y = table.freq[slot] * (y >> _BITS) + table.bias[slot]
        low = np.flatnonzero(y < LOW)
        if len(low):
            y[low] = (y[low] << _32) | flow[at : at + len(low)]
            at += len(low)
        x[:k] = y


def decode_block(states: bytes, words: bytes, checkpoints: bytes, n: int, lanes: int, table: Table, segment: int | None = None) -> np.ndarray:
    """Ids of a block: the segments between its checkpoints step together as one wide vector, each from its own states
    and word position.  With a segment number, only that stretch is filled in."""
    flow, steps = np.frombuffer(words, "<u4").astype(np.uint64), -(-n // lanes)
    size = 16 + 8 * lanes
    starts = [(0, 0, states)]
    for i in range(0, len(checkpoints), size):
        t, at = np.frombuffer(checkpoints[i : i + 16], "<u8").tolist()
        starts.append((t, at, checkpoints[i + 16 : i + size]))
    ends = [s[0] for s in starts[1:]] + [steps]
    out = np.zeros(n, np.uint32)
    if segment is not None:
        t, at, raw = starts[segment]
        decode_steps(np.frombuffer(raw, "<u8").copy(), flow, at, t, ends[segment], n, lanes, table, out)
        return out
    whole, every = len(starts) - 1, ends[0]
    if whole:  # all but the last one have equally many full steps
        x = np.stack([np.frombuffer(raw, "<u8") for _, _, raw in starts[:whole]])
        at, put = np.array([s[1] for s in starts[:whole]]), out[: whole * every * lanes].reshape(whole, every, lanes)
        for t in range(every):
            slot = (x & _SLOTS).astype(np.int64)
            put[:, t] = table.symbols[slot]
            x = table.freq[slot] * (x >> _BITS) + table.bias[slot]
            low = x < LOW
            taken = np.cumsum(low, axis=1)
            x[low] = (x[low] << _32) | flow[(at[:, None] + taken - 1)[low]]
            at += taken[:, -1]
        if (at != [s[1] for s in starts[1:]]).any() or any((x[i] != np.frombuffer(s[2], "<u8")).any() for i, s in enumerate(starts[1:])):
            raise ValueError("a segment does not end at its checkpoint")
    t, at, raw = starts[-1]
    decode_steps(np.frombuffer(raw, "<u8").copy(), flow, at, t, steps, n, lanes, table, out)
    return out


def write(df: DataFrame, path: str, text: str = "text", row_id: str = "doc_id", file: str = "word_bpe_49k.json", end_id: int = 1) -> None:
    """Encodes df's texts in order of id and writes the token file at path."""
    t = whole_text(text)
    rows = df.select(F.col(row_id).cast("long").alias("doc_id"), t.alias("text"))
    put = rows.repartitionByRange(partitions_for(rows), F.col("doc_id"), F.xxhash64("text")).sortWithinPartitions("doc_id", F.xxhash64("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(tokenizer_file(file), False, 2 * MOST_CHUNKS, 2 * MOST_WORDS)
        docs, streams, lengths = [], [], []
        end = np.array([end_id], "<u2")
        for b in batches:
            for s in pieces(b.column(1), PIECE):
                for ids in bpe.encode_batch(b.column(1)[s].to_pylist()):
                    lengths.append(len(ids) + 1)
                    streams += [ids, end]
            docs += b.column(0).to_pylist()
        if not docs:
            return
        flat = np.concatenate(streams)
        del streams
        counts = np.bincount(flat, minlength=len(bpe.tokens))
        freq = scaled(counts)
        table, part = pack_table(freq), TaskContext.get().partitionId()
        ends = np.cumsum(lengths)
        first = block = 0
        while first < len(docs):
            begin = int(ends[first - 1]) if first else 0
            last = max(first + 1, int(np.searchsorted(ends, begin + BLOCK_TOKENS, "right")))
            ids = flat[begin : int(ends[last - 1])]
            lanes = lanes_for(len(ids))
            states, words, checks = encode_block(ids, freq, lanes)
            row = [part, block, last - first, sum(x is None for x in docs[first:last]), np.array([x or 0 for x in docs[first:last]], "<i8").tobytes(), np.array(lengths[first:last], "<i8").tobytes(), len(ids), lanes, table, states, words, checks, zlib.crc32(ids.astype("<u4").tobytes())]
            yield pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, KINDS)], names=NAMES)
            first, block = last, block + 1

    put.mapInArrow(run, SCHEMA).write.parquet(path)


NAMES = [x.split()[0] for x in SCHEMA.split(", ")]
KINDS = [{"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}[x.split()[1]] for x in SCHEMA.split(", ")]


def read(spark, path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 and, if wanted, ids (uint32, little-endian) of every document in the file."""
    blocks = spark.read.schema(SCHEMA).parquet(path)
    sums = blocks.groupBy("part", "block").agg(F.sum("n_tokens").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    # One row a part (tens of megabytes of text each) goes through one task here.
    parts = sums.groupBy("part").agg(F.sum("n").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("part_start"))
    inside = Window.partitionBy("part").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("part", "block", F.coalesce(F.sum("n").over(inside), F.lit(0)).alias("block_start")).join(parts, "part")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple[bytes, Table] = (b"", None)
        for b in batches:
            for r in range(b.num_rows):
                row = dict(zip(NAMES, (b.column(n)[r].as_py() for n in NAMES)))
                if row["table"] != last[0]:
                    last = (row["table"], Table(row["table"]))
                ids = decode_block(row["states"], row["words"], row["checkpoints"], row["n_tokens"], row["lanes"], last[1])
                raw = ids.astype("<u4").tobytes()
                if zlib.crc32(raw) != row["crc32"]:
                    raise ValueError(f"part {row['part']}, block {row['block']}: wrong checksum")
                ends = np.cumsum(np.frombuffer(row["lengths"], "<i8"))
                own = [raw[4 * i : 4 * j] for i, j in zip([0, *ends[:-1].tolist()], ends.tolist())]
                n = len(ends)
                made = [pa.array(np.frombuffer(row["doc_ids"], "<i8"), mask=np.arange(n) < row["null_ids"]), pa.array(np.full(n, row["part"], np.int32)), pa.array(np.full(n, row["block"], np.int32)), pa.array(np.concatenate([[0], ends[:-1]]).astype(np.int64)), pa.array(np.diff(ends, prepend=0).astype(np.int64)), pa.array([zlib.crc32(x) for x in own], pa.int64())]
                if with_ids:
                    made.append(pa.array(own, pa.binary()))
                yield pa.RecordBatch.from_arrays(made, names=names)

    names = ["doc_id", "part", "block", "within", "n_tokens", "ids_crc32", *["ids"] * with_ids]
    docs = blocks.mapInArrow(run, "doc_id long, part int, block int, within long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids)
    return docs.join(starts, ["part", "block"]).select("doc_id", (F.col("part_start") + F.col("block_start") + F.col("within")).alias("start"), *names[4:])
