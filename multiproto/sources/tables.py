"""Readers and writers, and a data source that generates the two arcs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """A Parquet table; columns are pruned in the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema else r).load(path)


def write(df: DataFrame, fmt: str, path: str, mode: str = "errorifexists", partition_by: list[str] | None = None, **options) -> None:
    w = df.write.format(fmt).mode(mode).options(**options)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


try:
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
except ImportError:  # Python data sources came with Spark 4
    DataSource = None

if DataSource is not None:

    class _Span(InputPartition):
        def __init__(self, start: int, stop: int):
            self.start, self.stop = start, stop

    class _ArcReader(DataSourceReader):
        def __init__(self, n: int, parts: int):
            self.n, self.parts = n, parts

        def partitions(self):
            step = -(-self.n // self.parts)
            return [_Span(i, min(self.n, i + step)) for i in range(0, self.n, step)]

        def read(self, span):
            import math

            for p in range(span.start, span.stop):
                angle = math.pi * (p // 2 + 0.5) / (self.n // 2)
                j, k = ((7919 * p) % 1000) / 1000 - 0.5, ((104729 * p) % 1000) / 1000 - 0.5
                if p % 2 == 0:
                    yield p, [math.cos(angle) + 0.2 * j, math.sin(angle) + 0.2 * k], "0"
                else:
                    yield p, [1 - math.cos(angle) + 0.2 * j, 0.5 - math.sin(angle) + 0.2 * k], "1"

    class ArcSource(DataSource):
        """spark.read.format("arcs").option("n", 1000): id, x, label of two interleaved arcs."""

        @classmethod
        def name(cls) -> str:
            return "arcs"

        def schema(self) -> str:
            return "id long, x array<double>, label string"

        def reader(self, schema):
            return _ArcReader(int(self.options.get("n", 1000)), int(self.options.get("parts", 4)))


def shared_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors share; a local one only where none is named and the master is local."""
    import re
    import tempfile

    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found:
        return found
    if not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return tempfile.mkdtemp(prefix="multiproto-")
