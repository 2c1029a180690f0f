"""Queries over the given tables: methods, workloads, experiments and operators, with their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import methods, relational
from .functions import features
from .operators import engine


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, cluster of the two arcs, with the number of prototypes chosen by the data."""
    return engine.fit(features.arcs(spark, sf_dir), 2, seeding_kind="adaptive").clusters(spark)


def queries() -> dict:
    return methods.Q | relational.Q


def oracle_sql() -> dict[str, str]:
    return methods.SQL | relational.SQL
