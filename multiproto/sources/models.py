"""Fitted models and their traces as Parquet tables."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..operators.engine import FitResult
from ..operators.kernel import State

PROTOTYPES = "proto_id int, x array<double>, cluster int, mass double"


def write_trace(result: FitResult, spark: SparkSession, path: str) -> None:
    """Appends a fit's passes to a table of traces, partitioned by run."""
    result.trace_frame(spark).write.mode("append").partitionBy("run").parquet(path)


def read_trace(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def save(result: FitResult, spark: SparkSession, path: str) -> None:
    """Prototypes (with cluster and mass), trace, parameters and basis; raises where there is a model already.

    What assign() needs, and no points.  Parameters come last, so that a save that was cut short does not load.
    """
    rows = zip(range(len(result.prototypes)), result.prototypes.tolist(), result.component.tolist(), result.mass.tolist())
    spark.createDataFrame(list(rows), PROTOTYPES).write.parquet(f"{path}/prototypes")
    result.trace_frame(spark).coalesce(1).write.parquet(f"{path}/trace")
    basis = None if result.state.basis is None else result.state.basis.tolist()
    spark.createDataFrame([(json.dumps(result.params), basis)], "params string, basis array<array<double>>").coalesce(1).write.parquet(f"{path}/params")


def load(spark: SparkSession, path: str) -> FitResult:
    """The saved model: its prototypes are as many as a broadcast may hold, so the driver can read them."""
    params, basis = spark.read.parquet(f"{path}/params").first()
    rows = spark.read.schema(PROTOTYPES).parquet(f"{path}/prototypes").orderBy("proto_id").collect()
    a = np.array([r.x for r in rows], np.float64)
    trace = [r.asDict() for r in spark.read.parquet(f"{path}/trace").orderBy("outer", "inner").collect()]
    state = State(a, None if basis is None else np.array(basis))
    state.project()
    state.beta = json.loads(params)["beta"]
    return FitResult(None, None, a, np.array([r.cluster for r in rows]), np.array([r.mass for r in rows]), trace, json.loads(params), state)
