"""A training-data pipeline of five operators over documents; part of the subpackage llm.

Each stage takes (spark, docs, sf_dir) and returns the rows that it keeps, with the columns
of documents; its output is written as Parquet and read as the next one's input.  Repeated
rows are one document to near-dedup, so ids are unique from there on if equal ids have equal
texts.  ``n_chars`` and other columns stay as they came; texts change where personal data is
masked.  The last stage returns each document's encoding.
"""

from __future__ import annotations

from multiproto.llm import bpe, decontam, langid, minhash, pii
from multiproto.llm.common import Scratch

#: Least score of a language decision that counts.
LEAST_SCORE = 0.1


def language_id(spark, docs, sf_dir):
    """Keeps documents in a language that the labelled ones have: not those without a letter or of no language's score."""
    model = langid.train(docs)
    pred, score = "__lang_pred", "__lang_score"
    found = langid.predict(docs, model, language=pred, score=score)
    return found.filter((found[pred] != langid.UNKNOWN) & (found[score] >= LEAST_SCORE)).select(*docs.columns)


def near_dedup(spark, docs, sf_dir):
    """Keeps one document, that of the smallest id, of each class of near duplicates."""
    return minhash.dedupe(docs, Scratch(spark, "dedup"))


def decontaminate(spark, docs, sf_dir):
    """Drops documents that hold a benchmark item."""
    return decontam.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), Scratch(spark, "clean"))


def mask_pii(spark, docs, sf_dir):
    """Replaces personal data by its kind."""
    return pii.mask(docs, Scratch(spark, "mask"))


def encode(spark, docs, sf_dir):
    """doc_id, n_tokens and digests of the ids and of the decoded text."""
    return bpe.digests(docs)


STAGES = [
    ("language_id", language_id),
    ("near_dedup", near_dedup),
    ("decontaminate", decontaminate),
    ("mask_pii", mask_pii),
    ("encode", encode),
]

#: SQL can express no stage of these (learned models, signatures, BPE); tests/llm holds run() against brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    """All stages over documents."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        out = scratch.table(stage(spark, docs, sf_dir), f"{i}-{name}")
        if i:
            scratch.drop(f"{i - 1}-{STAGES[i - 1][0]}")
        docs = out
    return docs
