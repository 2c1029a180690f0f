"""Structured Streaming: event-time windows, sessions, deduplication, interval joins and scoring by a fitted model.

Sources are folders of Parquet files; runs here take what is there and stop (availableNow).  The same functions take
any streaming DataFrame.
"""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import engine


def read_events(spark: SparkSession, path: str) -> DataFrame:
    schema = spark.read.parquet(path).schema
    folder, _, name = path.rstrip("/").rpartition("/")
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    single = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isFile()
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4)
    source = reader.option("pathGlobFilter", name).parquet(folder) if single else reader.parquet(path)
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs df on what its sources hold and returns the result as a table under folder."""
    at = f"{folder}/{uuid.uuid4().hex}"
    spark = df.sparkSession
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    else:  # complete results replace each other, updates follow each other

        def put(batch: DataFrame, _: int) -> None:
            batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{at}/out")

        q = df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/out")


def tumbling(events: DataFrame, width: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"))


def sliding(events: DataFrame, width: str = "2 hours", slide: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("window")).agg(F.count("*").alias("n"))


def dedup(events: DataFrame, key: str = "event_id", late: str = "40 days") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def errors_after_purchase(events: DataFrame, within: str = "10 minutes", late: str = "40 days") -> DataFrame:
    a = events.filter("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("event_id").alias("purchase"), F.col("ts").alias("ta")).withWatermark("ta", late)
    b = events.filter("event_type = 'error'").select("user_id", F.col("event_id").alias("error"), F.col("ts").alias("tb")).withWatermark("tb", late)
    return a.join(b, F.expr(f"u = user_id AND tb > ta AND tb <= ta + INTERVAL {within}")).select("purchase", "error")


def score(points: DataFrame, model: engine.FitResult) -> DataFrame:
    """id, cluster of a stream of points (id, x): stateless, so no watermark."""
    return engine.assign(points, model)


def late(spark: SparkSession, events: DataFrame, folder: str, bound: str = "1 hour") -> DataFrame:
    """One row kept: how many events pass the watermark when the newer half of them comes first, then the older half."""
    at = f"{folder}/late"
    half = events.withColumn("ts", F.col("ts").cast("timestamp"))
    n = half.count()
    split = half.orderBy("ts", "event_id").limit(n // 2).agg(F.max(F.struct("ts", "event_id")).alias("k")).select("k.*").first() if n > 1 else None
    newer = F.lit(True) if split is None else (F.col("ts") > F.lit(split["ts"])) | (F.col("ts") == F.lit(split["ts"])) & (F.col("event_id") > F.lit(split["event_id"]))
    parts = [half.filter(newer), half.filter(~newer)]
    schema = half.select("event_id", "ts").schema
    state = {"checkpointLocation": f"{at}/state", "path": f"{at}/out"}
    for part in parts:  # the second run goes on from the first one's watermark
        part.select("event_id", "ts").coalesce(1).write.mode("append").parquet(f"{at}/in")
        rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{at}/in")
        kept = rows.withWatermark("ts", bound).dropDuplicatesWithinWatermark(["event_id"])
        kept.writeStream.format("parquet").options(**state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{at}/out").agg(F.count("*").alias("kept"))


def running(events: DataFrame) -> DataFrame:
    """user_id, n, mean of all values of the user so far, a row for each user of a micro-batch (update mode)."""

    def step(key, batches, state):
        n, total = state.get if state.exists else (0, 0.0)
        for b in batches:
            n, total = n + len(b), total + float(b["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "mean": [total / n]})

    kind = events.schema["user_id"].dataType.simpleString()
    return events.select("user_id", F.col("value").cast("double").alias("value")).groupBy("user_id").applyInPandasWithState(step, f"user_id {kind}, n long, mean double", "n long, total double", "update", "NoTimeout")
