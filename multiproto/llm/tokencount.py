"""Token counts by a digest cache.

The cache is a Parquet table (tokenizer digest, content digest, tokens), partitioned by
the tokenizer's digest.  The content digest is SHA-256 of the UTF-8 text; the vocabulary
has no normaliser, so normalising the content means only that a null text is empty.
Distinct contents are joined to the cache by digest, only misses are encoded, and their counts
are appended; rows then get their counts by a join with the cache.  Copies of a text are reduced
to one before the shuffle and after it, so a hot text costs one encoding, and Spark can split its
rows in the last join.  A failed append leaves no partial rows (Spark's committer) and
is simply run again.

A null text is empty and an empty text has no token; equal rows get equal results, null ids stay
null, very long texts are encoded whole, and an empty table gives an empty result.  Other columns
take no part, whatever their names.  Special strings inside a text are the tokens they name, as the library does by default.
"""

from __future__ import annotations

import functools
import hashlib
import json
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, pieces, tokenizer_file, whole_text


class ByteCounter:
    """Counts tokens of a byte-level BPE file.

    The compiled rank merger is used where the file allows it: the merges' products must
    be numbered in merge order.  It stops on some very long runs; the file's own library
    then takes over.
    """

    def __init__(self, path: str):
        from multiproto import _tokenizer_assets
        import tiktoken

        from .wordbpe import byte_alphabet

        with open(path, "rb") as f:
            raw = f.read()
        self.version, self._path, self._library = hashlib.sha256(raw).hexdigest(), path, None
        spec = json.loads(raw)
        vocab, special = spec["model"]["vocab"], {t["content"]: t["id"] for t in spec["added_tokens"]}
        byte = {c: bytes([b]) for b, c in enumerate(byte_alphabet())}
        products = [vocab["".join(m) if isinstance(m, list) else m.replace(" ", "")] for m in spec["model"]["merges"]]
        if products != list(range(256, 256 + len(products))):
            raise ValueError("merges are not numbered in order")
        ranks = {b"".join(map(byte.__getitem__, t)): i for t, i in vocab.items() if t not in special}
        self._merger = tiktoken.Encoding("counts", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)

    def count(self, text: str) -> int:
        try:
            return len(self._merger.encode(text, allowed_special="all"))
        except BaseException as e:  # noqa: BLE001  a panic of the compiled merger is no Exception
            if isinstance(e, KeyboardInterrupt | SystemExit | MemoryError):
                raise
            if self._library is None:
                from tokenizers import Tokenizer

                self._library = Tokenizer.from_file(self._path)
            return len(self._library.encode(text, add_special_tokens=False).ids)


@functools.lru_cache(2)
def counter(path: str) -> ByteCounter:
    return ByteCounter(path)


SCHEMA = "digest binary, n_tokens long, tokenizer string"


def _version(file: str) -> str:
    with open(tokenizer_file(file), "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()


def _held(spark: SparkSession, cache: str, version: str) -> DataFrame | None:
    """digest, n_tokens of the cache; None where there is no cache yet."""
    try:
        return spark.read.schema(SCHEMA).parquet(cache).filter(F.col("tokenizer") == version).select("digest", "n_tokens")
    except Exception as e:  # noqa: BLE001
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return None


def _digest(text: Column) -> Column:
    return F.unhex(F.sha2(text, 256))


def fill(df: DataFrame, cache: str, text: str = "text", file: str = "byte_bpe_50k.json") -> bool:
    """Appends the counts of the distinct contents that the cache folder does not hold; whether there were any."""
    spark, version = df.sparkSession, _version(file)
    t, held = whole_text(text), _held(df.sparkSession, cache, version)
    contents = df.select(_digest(t).alias("digest"), t.alias("text"))
    misses = None
    if held is not None:  # digests alone tell what is missing, so texts that the cache knows are not shuffled twice
        misses = contents.select("digest").distinct().join(held, "digest", "left_anti")
        if misses.isEmpty():
            return False
    distinct = contents.dropDuplicates(["digest"])
    distinct = distinct if misses is None else distinct.join(misses, "digest", "left_semi")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(tokenizer_file(file)).count
        for b in batches:
            n = []
            for s in pieces(texts := b.column("text")):
                n += [count(x) for x in texts[s].to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("digest"), pa.array(n, pa.int64())], ["digest", "n_tokens"])

    distinct.mapInArrow(encode, "digest binary, n_tokens long").withColumn("tokenizer", F.lit(version)).write.mode("append").partitionBy("tokenizer").parquet(cache)
    return True


def count_tokens(df: DataFrame, cache: str, scratch: Scratch, text: str = "text", row_id: str = "doc_id", file: str = "byte_bpe_50k.json") -> DataFrame:
    """doc_id, n_bytes, digest and n_tokens of every row; new counts are appended to the cache folder."""
    fill(df, cache, text, file)
    known = _held(df.sparkSession, cache, _version(file))
    t = whole_text(text)
    rows = df.select(F.col(row_id).alias("doc_id"), F.octet_length(t).cast("long").alias("n_bytes"), _digest(t).alias("digest"))
    # Written first, so that the join's sides are plain scans and Spark can split a hot digest's rows.
    once = scratch.table(known.dropDuplicates(["digest"]), "known")
    return rows.join(once, "digest").select("doc_id", "n_bytes", "n_tokens", "digest")
