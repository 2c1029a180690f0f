"""One query opN_<name> for each operator, over its whole table, and the pipeline."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontam, langid, minhash, pii, quality, rans, sharding, tokencount, topk
from .common import Scratch, documents


def op1_latent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.find(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), Scratch(spark, "leaks"))


def op2_bootstrapped(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.report(pii.detect(documents(spark, sf_dir), Scratch(spark, "pii")))


def op3_prob_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.classes(documents(spark, sf_dir), Scratch(spark, "near")).select("doc_id", "class_id")


def op4_digest_cache(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All misses are counted and stored first, so the rows' counts come from a warm cache."""
    scratch, docs = Scratch(spark, "counts"), documents(spark, sf_dir)
    cache = f"{scratch.path}/cache"
    tokencount.fill(docs, cache)
    n = tokencount.count_tokens(docs, cache, scratch)
    return n.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 512).alias("over_limit"))


def _remainder(n: int):
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % n


def op5_string_kernel(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = langid.train(docs.filter(_remainder(4) != 2))
    return langid.predict(docs.select("doc_id", (_remainder(4) == 2).alias("held_out"), "text"), model).drop("text")


def op6_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return topk.top_k(e.filter(F.col("vec_id") % 20 == 0), e, "vec_id", "embedding")


def op7_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(documents(spark, sf_dir))


def op8_attention(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").filter(_remainder(5) != 0)
    model = quality.train(docs, labels)
    scored = quality.score(docs.select("doc_id", (_remainder(5) == 0).alias("held_out"), "text"), model)
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op9_rans(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "tokens")
    rans.write(documents(spark, sf_dir), f"{scratch.path}/file")
    return rans.read(spark, f"{scratch.path}/file", with_ids=False)


def op10_longest_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(documents(spark, sf_dir))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_latent": op1_latent,
        "op2_bootstrapped": op2_bootstrapped,
        "op3_prob_minhash": op3_prob_minhash,
        "op4_digest_cache": op4_digest_cache,
        "op5_string_kernel": op5_string_kernel,
        "op6_top_k": op6_top_k,
        "op7_bpe": op7_bpe,
        "op8_attention": op8_attention,
        "op9_rans": op9_rans,
        "op10_longest_first": op10_longest_first,
        "pipeline": pipeline,
    }


OP6_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS DOUBLE)) AS e
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rk FROM s
)
SELECT query_id, CAST(rk AS INTEGER) AS rank, vec_id, score FROM r WHERE rk <= 20
"""


def oracle_sql() -> dict[str, str]:
    return {"op6_top_k": OP6_SQL}
