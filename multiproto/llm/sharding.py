"""Sharding by longest processing time.

Rows of a group (equal texts) stay together.  Items are laid, largest first, on the
least loaded shard by way of a heap.  The number of items is bounded whatever the
input: a group heavier than 1/``grain`` of all bytes is an item of its own (there are
fewer than ``grain``), all other groups are dealt by their digest into ``grain``
bundles.  So the driver sees at most 2 * grain sums, and a shard exceeds the mean by
about the largest item at most.  Slots are numbered within cells (shard, salt of the
row) whose offsets come from the cells' counts, so no shard or group meets in one task.

Null and empty texts are one group (empty text).  Rows that are equal in all columns
get different slots of the same shard.  An empty table gives an empty result.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, whole_text


def longest_first(sizes: dict, shards: int) -> dict:
    """Item -> shard: each item in order of size, then key, to the least loaded shard."""
    heap = [(0, s) for s in range(shards)]
    out = {}
    for key, size in sorted(sizes.items(), key=lambda x: (-x[1], str(x[0]))):
        load, s = heapq.heappop(heap)
        out[key] = s
        heapq.heappush(heap, (load + size, s))
    return out


def shard(df: DataFrame, text: str = "text", row_id: str = "doc_id", shards: int = 24, overhead: int = 8, grain: int = 6144) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard of every row."""
    spark = df.sparkSession
    scratch = Scratch(spark, "shards")
    t = whole_text(text)
    rows = scratch.table(
        df.select(
            F.col(row_id).alias("doc_id"),
            (F.octet_length(t).cast("long") + overhead).alias("size"),
            F.crc32(t.cast("binary")).alias("text_crc32"),
            F.unhex(F.sha2(t, 256)).alias("grp"),
        ),
        "rows",
    )
    bundle = F.pmod(F.xxhash64("grp"), F.lit(grain)).cast("int")
    groups = scratch.table(rows.groupBy("grp").agg(F.sum("size").alias("bytes"), F.count("*").alias("n")), "groups")
    total, count = groups.agg(F.sum("bytes"), F.sum("n")).first()
    limit = (total or 0) / grain
    heavy = groups.filter(F.col("bytes") > limit).select("grp", "bytes")  # fewer than grain groups can be over the limit
    light = groups.filter(F.col("bytes") <= limit).groupBy(bundle.alias("bundle")).agg(F.sum("bytes").alias("bytes"))
    items = {("g", bytes(r.grp)): r.bytes for r in heavy.toLocalIterator()} | {("b", r.bundle): r.bytes for r in light.collect()}
    placed = longest_first(items, shards)
    own = spark.createDataFrame([(bytearray(k[1]), s) for k, s in placed.items() if k[0] == "g"], "grp binary, own int")
    dealt = spark.createDataFrame([(k[1], s) for k, s in placed.items() if k[0] == "b"], "bundle int, dealt int")
    cells = max(16, -(-(count or 0) // (shards * 50_000)))
    put = rows.withColumn("bundle", bundle).join(F.broadcast(dealt), "bundle", "left").join(F.broadcast(own), "grp", "left").select(
        "doc_id", "size", "text_crc32",
        F.coalesce("own", "dealt").alias("shard"),
        F.pmod(F.xxhash64("doc_id", F.lit("slot")), F.lit(cells)).cast("int").alias("cell"),
    )
    put = scratch.table(put, "put")
    before, starts = dict.fromkeys(range(shards), 0), []
    for s, c, n in sorted(put.groupBy("shard", "cell").count().collect()):
        starts.append((s, c, before[s]))
        before[s] += n
    offsets = spark.createDataFrame(starts, "shard int, cell int, start long")
    within = Window.partitionBy("shard", "cell").orderBy("doc_id", "text_crc32", "size")
    out = put.withColumn("n", F.row_number().over(within)).join(F.broadcast(offsets), ["shard", "cell"]).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard",
        (F.col("start") + F.col("n") - 1).alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
    return out
