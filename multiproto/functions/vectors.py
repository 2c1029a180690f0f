"""Vector expressions on array columns, registered SQL functions and Python user-defined ones."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def dot(x: Column, y: Column) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def norm(x: Column) -> Column:
    return F.sqrt(dot(x, x))


def sq_l2(x: Column, y: Column) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)


@F.pandas_udf(T.DoubleType())
def norm_udf(x: pd.Series) -> pd.Series:
    return x.map(lambda v: None if v is None else float(np.sqrt(np.sum(np.square(np.asarray(v, np.float64))))))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def vec_mean(x: pd.Series) -> list:
    """Mean of vectors in a group."""
    return np.mean(np.stack([np.asarray(v, np.float64) for v in x]), axis=0).tolist()


@F.udtf(returnType=T.StructType().add("i", T.IntegerType()).add("j", T.IntegerType()).add("v", T.DoubleType()))
class LinkEdges:
    """All pairs i <= j of a row of links with the products of their weights."""

    def eval(self, protos, weights):
        n = len(protos)
        for a in range(n):
            for b in range(a, n):
                i, j = sorted((protos[a], protos[b]))
                yield i, j, weights[a] * weights[b]


def register(spark: SparkSession) -> None:
    """SQL names: sq_l2, dot, norm (pure SQL), vec_norm, vec_mean, link_edges (Python)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sq_l2(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(x, y, (a, b) -> (a - b) * (a - b)), CAST(0 AS DOUBLE), (s, v) -> s + v)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dot(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(x, y, (a, b) -> a * b), CAST(0 AS DOUBLE), (s, v) -> s + v)")
    spark.udf.register("vec_norm", norm_udf)
    spark.udf.register("vec_mean", vec_mean)
    spark.udtf.register("link_edges", LinkEdges)
