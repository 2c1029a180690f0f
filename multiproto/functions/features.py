"""Feature builders: columns to vectors, scaling, one-hot, hashed n-grams, and the workloads' vectors."""

from __future__ import annotations

import zlib
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import table


def vectorize(df: DataFrame, cols: list[str] | None = None, id: str = "id", label: str | None = None) -> DataFrame:  # noqa: A002
    """id, x[, label] from numeric columns (all but id and label if none are named)."""
    numeric = ("tinyint", "smallint", "int", "bigint", "float", "double")
    cols = cols or [c for c, t in df.dtypes if (t in numeric or t.startswith("decimal")) and c not in (id, label)]
    x = F.array(*[F.col(c).cast("double") for c in cols])
    return df.select(F.col(id).cast("long").alias("id"), x.alias("x"), *([F.col(label).cast("string").alias("label")] if label else []))


def standardize(df: DataFrame, cols: list[str]) -> DataFrame:
    """(v - mean) / population deviation, by one aggregate of one row; a constant column becomes 0."""
    r = df.agg(*[F.avg(c).alias(f"m_{c}") for c in cols], *[F.stddev_pop(c).alias(f"s_{c}") for c in cols]).first()
    def one(c: str) -> Column:
        s = r[f"s_{c}"]
        return (F.lit(0.0) if not s else (F.col(c) - F.lit(float(r[f"m_{c}"]))) / F.lit(float(s))).alias(c)
    return df.select(*[one(c) if c in cols else F.col(c) for c in df.columns])


def minmax(df: DataFrame, cols: list[str]) -> DataFrame:
    r = df.agg(*[F.min(c).alias(f"a_{c}") for c in cols], *[F.max(c).alias(f"b_{c}") for c in cols]).first()
    span = lambda c: float(r[f"b_{c}"] or 0) - float(r[f"a_{c}"] or 0)
    return df.select(*[((F.col(c) - float(r[f"a_{c}"] or 0)) / (span(c) or 1.0)).alias(c) if c in cols else F.col(c) for c in df.columns])


def unit(x: Column) -> Column:
    from .vectors import norm

    n = norm(x)
    return F.transform(x, lambda v: F.when(n > 0, v / n).otherwise(0.0))


def one_hot(c: Column, levels: list) -> list[Column]:
    return [F.when(c == v, 1.0).otherwise(0.0) for v in levels]


def hash_ngrams(df: DataFrame, text: str, n: int, dim: int) -> DataFrame:
    """df with x: unit vector of hashed character n-grams of the whole lower-case text."""

    @F.pandas_udf("array<double>")
    def grams(t: pd.Series) -> pd.Series:
        def one(s):
            s = (s or "").lower()
            raw = np.zeros(dim)
            seen: dict[str, int] = {}
            for i in range(len(s) - n + 1):
                g = s[i : i + n]
                seen[g] = seen.get(g, 0) + 1
            for g, c in seen.items():
                raw[zlib.crc32(g.encode()) % dim] += c
            size = np.sqrt((raw**2).sum())
            return (raw / size if size else raw).tolist()

        return t.map(one)

    return df.withColumn("x", grams(F.col(text)))


def _rows(df: DataFrame, keys: list[str], per: int = 1_000_000) -> DataFrame:
    """df with id: position in the order of keys, the first of which is an integer.

    Ranges of the first key of about ``per`` rows are numbered each in a task of its own, from offsets by their counts.
    """
    first = F.col(keys[0])
    lo, hi, n = df.agg(F.min(first), F.max(first), F.count("*")).first()
    if not n:
        return df.withColumn("id", F.lit(0).cast("long"))
    parts = max(8, -(-n // per))
    ranged = df.withColumn("range", F.floor((first - F.lit(lo)) * F.lit(parts) / F.lit(hi - lo + 1)).cast("int"))
    starts, before = [], 0
    for r in sorted(ranged.groupBy("range").count().collect()):  # a row for each range
        starts.append((r["range"], before))
        before += r["count"]
    offsets = F.broadcast(df.sparkSession.createDataFrame(starts, "range int, start long"))
    within = F.row_number().over(Window.partitionBy("range").orderBy(*keys))
    return ranged.join(offsets, "range").withColumn("id", F.col("start") + within - 1).drop("range", "start")


#: Levels of a column that one-hot columns are made of.
MOST_LEVELS = 1000


def levels(df: DataFrame, c: str) -> list:
    """All values of a column in order; raises where there are over ``MOST_LEVELS``."""
    found = [r[0] for r in df.filter(F.col(c).isNotNull()).select(c).distinct().orderBy(c).limit(MOST_LEVELS + 1).collect()]
    if len(found) > MOST_LEVELS:
        raise ValueError(f"{c}: over {MOST_LEVELS} levels")
    return found


# -- workloads -----------------------------------------------------------------------------------
def arcs(spark: SparkSession, sf: str) -> DataFrame:
    """W0: two interleaved arcs from part keys."""
    p = table(spark, sf, "part", ["p_partkey"])
    n = p.count() // 2
    key = F.col("p_partkey")
    angle = F.lit(float(np.pi)) * (F.floor(key / 2) + 0.5) / F.lit(float(n))
    j, k = ((key * 7919) % 1000) / 1000 - 0.5, ((key * 104729) % 1000) / 1000 - 0.5
    odd = key % 2 == 1
    x = F.when(odd, 1 - F.cos(angle) + 0.2 * j).otherwise(F.cos(angle) + 0.2 * j)
    y = F.when(odd, 0.5 - F.sin(angle) + 0.2 * k).otherwise(F.sin(angle) + 0.2 * k)
    return p.select(key.alias("id"), F.array(x, y).alias("x"), (key % 2).cast("string").alias("label"))


def embeddings(spark: SparkSession, sf: str) -> DataFrame:
    """W1."""
    return table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x"), F.col("label").cast("string").alias("label"))


PART = ["p_size", "p_retailprice", "lines", "qty_mean", "qty_sd", "price_mean", "disc_mean", "tax_mean"]


def part_profile(spark: SparkSession, sf: str) -> DataFrame:
    """W2 before scaling: part and the profile of its line items."""
    p = table(spark, sf, "part", ["p_partkey", "p_brand", "p_size", "p_retailprice"])
    prof = table(spark, sf, "lineitem", ["l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax"]).groupBy("l_partkey").agg(
        F.count("*").cast("double").alias("lines"), F.avg("l_quantity").alias("qty_mean"), F.stddev_pop("l_quantity").alias("qty_sd"),
        F.avg("l_extendedprice").alias("price_mean"), F.avg("l_discount").alias("disc_mean"), F.avg("l_tax").alias("tax_mean"),
    )
    j = p.join(prof, p.p_partkey == prof.l_partkey, "left")
    return j.select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("label"), *[F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(c) for c in PART])


def part(spark: SparkSession, sf: str) -> DataFrame:
    return vectorize(standardize(part_profile(spark, sf), PART), PART, label="label")


def documents(spark: SparkSession, sf: str, n: int = 2, label: str = "lang", dim: int = 784) -> DataFrame:
    """W3."""
    return hash_ngrams(table(spark, sf, "documents", ["doc_id", "text", label]), "text", n, dim).select(F.col("doc_id").alias("id"), "x", F.col(label).alias("label"))


EVENTS = ["value", "log_value", "k", "hour_sin", "hour_cos", "minute", *[f"wd{i}" for i in range(7)], "day", "u_n", "u_mean", "u_sd", "u_min", "u_max", "u_k", "gap_before", "gap_after", "prev", "mean3", "max3", "n_hour", "sum_hour", "rank", "off_mean"]


def event_profile(spark: SparkSession, sf: str) -> DataFrame:
    """W4 before scaling: value, calendar, user and window terms of each event."""
    e = table(spark, sf, "events").withColumn("k", F.get_json_object("props", "$.k").cast("double")).withColumn("sec", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6)
    u = Window.partitionBy("user_id")
    o = u.orderBy("ts", "event_id")
    last3, hour = o.rowsBetween(-2, 0), u.orderBy("sec").rangeBetween(-3600, 0)
    h = F.lit(2 * float(np.pi)) * (F.hour("ts") + F.minute("ts") / 60) / 24
    zero = lambda c: F.coalesce(c, F.lit(0.0))
    cols = [
        F.col("value"), F.log1p("value").alias("log_value"), F.col("k"), F.sin(h).alias("hour_sin"), F.cos(h).alias("hour_cos"), ((F.hour("ts") * 60 + F.minute("ts")) / 1440).alias("minute"),
        *[c.alias(f"wd{i}") for i, c in enumerate(one_hot(F.weekday("ts"), list(range(7))))], F.dayofmonth("ts").cast("double").alias("day"),
        F.count("*").over(u).cast("double").alias("u_n"), F.avg("value").over(u).alias("u_mean"), zero(F.stddev_pop("value").over(u)).alias("u_sd"), F.min("value").over(u).alias("u_min"), F.max("value").over(u).alias("u_max"), F.avg("k").over(u).alias("u_k"),
        zero(F.log1p(F.col("sec") - F.lag("sec").over(o))).alias("gap_before"), zero(F.log1p(F.lead("sec").over(o) - F.col("sec"))).alias("gap_after"), zero(F.lag("value").over(o)).alias("prev"), F.avg("value").over(last3).alias("mean3"), F.max("value").over(last3).alias("max3"),
        F.count("*").over(hour).cast("double").alias("n_hour"), F.sum("value").over(hour).alias("sum_hour"), F.percent_rank().over(u.orderBy("value")).alias("rank"), (F.col("value") - F.avg("value").over(u)).alias("off_mean"),
    ]
    return e.select(F.col("event_id").alias("id"), F.col("event_type").alias("label"), *cols)


def events(spark: SparkSession, sf: str) -> DataFrame:
    return vectorize(standardize(event_profile(spark, sf), EVENTS), EVENTS, label="label")


ORDERS = ["total", "log_total", "lines", "qty_sum", "qty_mean", "qty_sd", "disc_mean", "tax_mean", "lag_min", "lag_mean", "lag_max", "month_sin", "month_cos", "acctbal"]


def order_profile(spark: SparkSession, sf: str) -> DataFrame:
    """W5 before scaling: orders, their line items and customers."""
    o = table(spark, sf, "orders")
    c = table(spark, sf, "customer", ["c_custkey", "c_acctbal"])
    li = table(spark, sf, "lineitem", ["l_orderkey", "l_quantity", "l_discount", "l_tax", "l_shipdate"])
    lag = F.date_diff("l_shipdate", "o_orderdate").cast("double")
    agg = li.join(o.select("o_orderkey", "o_orderdate"), li.l_orderkey == o.o_orderkey).groupBy("l_orderkey").agg(
        F.count("*").cast("double").alias("lines"), F.sum("l_quantity").alias("qty_sum"), F.avg("l_quantity").alias("qty_mean"), F.stddev_pop("l_quantity").alias("qty_sd"),
        F.avg("l_discount").alias("disc_mean"), F.avg("l_tax").alias("tax_mean"), F.min(lag).alias("lag_min"), F.avg(lag).alias("lag_mean"), F.max(lag).alias("lag_max"),
    )
    month = F.lit(2 * float(np.pi)) * F.month("o_orderdate") / 12
    j = o.join(agg, o.o_orderkey == agg.l_orderkey, "left").join(c, o.o_custkey == c.c_custkey, "left")
    named = j.select(F.col("o_orderkey").alias("id"), F.col("o_orderpriority").alias("label"), F.col("o_totalprice").alias("total"), F.log1p("o_totalprice").alias("log_total"), *ORDERS[2:11], F.sin(month).alias("month_sin"), F.cos(month).alias("month_cos"), F.col("c_acctbal").alias("acctbal"))
    return named.select("id", "label", *[F.coalesce(F.col(c), F.lit(0.0)).alias(c) for c in ORDERS])


def orders(spark: SparkSession, sf: str) -> DataFrame:
    return vectorize(standardize(order_profile(spark, sf), ORDERS), ORDERS, label="label")


def sources(spark: SparkSession, sf: str) -> DataFrame:
    """W6."""
    return documents(spark, sf, 3, "source")


LINE_KEYS = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice"]


def _lines(spark: SparkSession, sf: str) -> DataFrame:
    return _rows(table(spark, sf, "lineitem"), LINE_KEYS)


def lineitem_mixed(spark: SparkSession, sf: str) -> DataFrame:
    """W7: numbers and one-hot groups of line items with their orders, parts, customers and regions."""
    j = (
        _lines(spark, sf)
        .join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(table(spark, sf, "part", ["p_partkey", "p_type", "p_size"]), F.col("l_partkey") == F.col("p_partkey"))
        .join(table(spark, sf, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"]), F.col("o_custkey") == F.col("c_custkey"))
        .join(table(spark, sf, "nation", ["n_nationkey", "n_regionkey"]), F.col("c_nationkey") == F.col("n_nationkey"))
    )
    num = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "p_size", "o_totalprice"]
    kinds = {c: levels(table(spark, sf, t, [c]), c) for c, t in (("p_type", "part"), ("o_orderpriority", "orders"), ("c_mktsegment", "customer"), ("o_orderstatus", "orders"))}
    lab = F.concat("l_returnflag", "l_linestatus")
    s = standardize(j.withColumn("p_size", F.col("p_size").cast("double")).withColumn("log_price", F.log1p("l_extendedprice")), num)
    month = F.month("l_shipdate")
    hot = one_hot(month, list(range(1, 13))) + one_hot(F.quarter("l_shipdate"), [1, 2, 3, 4]) + one_hot(F.col("l_linenumber"), list(range(1, 8)))
    hot += reduce(lambda a, c: a + one_hot(F.col(c), kinds[c]), kinds, []) + one_hot(F.col("n_regionkey"), [0, 2, 3])
    return s.select("id", F.array(*[F.col(c) for c in num], F.col("log_price"), *hot).alias("x"), lab.alias("label"))


def lineitem_codes(spark: SparkSession, sf: str) -> DataFrame:
    """W8: ten ordinal codes of line items."""
    j = (
        _lines(spark, sf)
        .join(table(spark, sf, "part", ["p_partkey", "p_brand", "p_size"]), F.col("l_partkey") == F.col("p_partkey"))
        .join(table(spark, sf, "supplier", ["s_suppkey", "s_nationkey"]), F.col("l_suppkey") == F.col("s_suppkey"))
        .join(table(spark, sf, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(table(spark, sf, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey"))
    )
    edge = j.agg(F.percentile("l_extendedprice", [i / 10 for i in range(1, 10)])).first()[0] or [0.0] * 9
    decile = reduce(lambda a, v: a + F.when(F.col("l_extendedprice") > v, 1).otherwise(0), edge, F.lit(0))
    cols = [F.col("l_quantity"), F.round(F.col("l_discount") * 100), F.round(F.col("l_tax") * 100), decile, F.month("l_shipdate"), F.weekday("l_shipdate"), F.col("p_size"), F.regexp_extract("p_brand", "([0-9]+)", 1).cast("int"), F.col("s_nationkey"), F.col("c_nationkey")]
    return j.select("id", F.array(*[c.cast("double") + F.lit(0.0) for c in cols]).alias("x"), F.col("l_linenumber").cast("string").alias("label"))


WORKLOADS = {"arcs": (arcs, 2), "embeddings": (embeddings, 10), "part": (part, 25), "documents": (documents, 4), "events": (events, 5), "orders": (orders, 5), "sources": (sources, 20), "lineitem": (lineitem_mixed, 6), "lineitem_codes": (lineitem_codes, 7)}
