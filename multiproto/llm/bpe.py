"""BPE encoding and decoding of documents (see wordbpe for the method).

Both are narrow maps over Arrow batches: no shuffle, memory bounded by the slice size
and the caches' entry counts.  A null text is empty; an empty text has no ids and the
empty decoding.  Very long texts are coded whole; equal rows get equal results; an empty table
gives an empty one.  Columns of any name may stand beside the text; one named as an output is
replaced.
"""

from __future__ import annotations

import functools
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fresh, hold, lean, pieces, tokenizer_file
from .wordbpe import WordBpe


#: Bytes of text that are cut into chunks at a time (they stay in the processor's cache), and entries of the caches of the
#: maps below, which workers also let go of after each task, as Spark may keep more of them than it has cores.
PIECE, MOST_CHUNKS, MOST_WORDS = 200_000, 200_000, 100_000


@functools.lru_cache(1)
def coder(path: str, speculate: bool = True, chunks: int = MOST_CHUNKS, words: int = MOST_WORDS) -> WordBpe:
    """One per Python worker, which Spark uses again for later tasks; those of other operators let go of it."""
    hold("bpe", coder.cache_clear)
    return WordBpe(path, chunks, words, speculate)


def encode(df: DataFrame, text: str = "text", out: str = "ids", file: str = "word_bpe_49k.json") -> DataFrame:
    """df with the column out: ids of the whole text."""
    plain = [F.col(f"`{c}`") for c in df.columns if c != out]
    src = df.select(*plain, F.col(text).alias(*fresh(df.columns, "text")))
    schema = df.select(*plain).schema.add(out, T.ArrayType(T.IntegerType()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(tokenizer_file(file))
        for b in batches:
            texts = b.column(b.num_columns - 1)
            for s in pieces(texts, PIECE):
                ids = bpe.encode_batch(texts[s].to_pylist())
                ends = np.cumsum([0, *map(len, ids)]).astype(np.int32)
                flat = pa.array(np.concatenate(ids).astype(np.int32) if ids else np.zeros(0, np.int32))
                cut = b.slice(s.start, s.stop - s.start)
                yield pa.RecordBatch.from_arrays([*cut.columns[:-1], pa.ListArray.from_arrays(pa.array(ends), flat)], names=[f.name for f in schema])
        bpe.forget()

    return src.mapInArrow(lean(run, "bpe"), schema)


def decode(df: DataFrame, ids: str = "ids", out: str = "decoded", file: str = "word_bpe_49k.json") -> DataFrame:
    """df with the column out: the text of the ids, special tokens kept; null ids give null."""
    plain = [F.col(f"`{c}`") for c in df.columns if c != out]
    src = df.select(*plain, F.col(ids).alias(*fresh(df.columns, "ids")))
    schema = df.select(*plain).schema.add(out, "string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(tokenizer_file(file))
        for b in batches:
            said = [None if x is None else bpe.decode(x) for x in b.column(b.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(said, pa.string())], names=[f.name for f in schema])

    return src.mapInArrow(lean(run, "bpe"), schema)


def digests(df: DataFrame, text: str = "text", row_id: str = "doc_id", file: str = "word_bpe_49k.json") -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256: encode and decode in one pass over each batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(tokenizer_file(file))
        number = [str(i) for i in range(len(bpe.tokens))].__getitem__
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        for b in batches:
            n, ids_sha, text_sha = [], [], []
            for s in pieces(texts := b.column(1), PIECE):
                for ids in bpe.encode_batch(texts[s].to_pylist()):
                    at = ids.tolist()
                    n.append(len(at))
                    ids_sha.append(sha(" ".join(map(number, at))))
                    text_sha.append(sha(bpe.decode(at)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
        bpe.forget()

    kind = df.schema[row_id].dataType.simpleString()
    return df.select(F.col(row_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(lean(run, "bpe"), f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
