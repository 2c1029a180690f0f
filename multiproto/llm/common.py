"""What the operators share: scratch tables in the cluster's shared folder, and text columns."""

from __future__ import annotations

import atexit
import ctypes
import gc
import re
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Folders of scratch tables that are not released yet.
_open: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """The shared folder that the session names; a local one only where it names none and the master is local (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="multiproto-")
        spark.sparkContext.setCheckpointDir(found)
    return found


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


class Scratch:
    """A folder of written tables that cut lineage.

    Operators drop what later steps do not read.  What a result reads stays until release(), the end of a with block
    over the scratch, or the end of the program, whichever comes first; never until some object is collected.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.names = spark, []
        self.path = f"{shared_dir(spark)}/multiproto-{name}-{uuid.uuid4().hex}"
        _open[self.path] = spark

    def table(self, df: DataFrame, name: str) -> DataFrame:
        """df, written once and read back: later steps and lost executors start from the files."""
        at = f"{self.path}/{name}"
        df.write.parquet(at)
        self.names.append(name)
        return self.spark.read.schema(df.schema).parquet(at)

    def drop(self, *names: str) -> None:
        for n in names:
            remove(self.spark, f"{self.path}/{n}")
            self.names.remove(n)

    def keep_only(self, *names: str) -> None:
        """Drops all tables but these."""
        self.drop(*[n for n in self.names if n not in names])

    def release(self) -> None:
        """Removes the folder; results that read it end here."""
        self.names = []
        if _open.pop(self.path, None) is not None:
            remove(self.spark, self.path)

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_) -> None:
        self.release()


def _sweep() -> None:
    for path, spark in _open.items():
        try:
            remove(spark, path)
        except Exception:  # noqa: BLE001  the session may be gone by now
            return


atexit.register(_sweep)


def fresh(taken: Iterable[str], *wanted: str) -> list[str]:
    """The wanted names, changed where a column has them already (in any case of letters)."""
    held, out = {c.lower() for c in taken}, []
    for w in wanted:
        while w.lower() in held:
            w += "_"
        held.add(w.lower())
        out.append(w)
    return out


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def whole_text(c: str = "text") -> Column:
    return F.coalesce(F.col(c), F.lit(""))


def pieces(texts: pa.Array, most: int = 2_000_000) -> Iterator[slice]:
    """Slices of a batch of at most so many bytes (one text at least), so that memory is bounded."""
    start = size = 0
    for i, n in enumerate(pc.fill_null(pc.binary_length(texts), 0).to_pylist()):
        if i > start and size + n > most:
            yield slice(start, i)
            start, size = i, 0
        size += n
    if start < len(texts):
        yield slice(start, len(texts))


#: What a Python worker holds for later tasks of one operator: the operator's name, and what lets go of it.
_held: dict[str, Callable[[], None]] = {}


def hold(own: str, drop: Callable[[], None]) -> None:
    _held[own] = drop


def drop_others(own: str) -> None:
    """Lets go of what the tasks of other operators have left in this worker."""
    for name in [n for n in _held if n != own]:
        _held.pop(name)()


def trim() -> None:
    """Gives freed memory back to the system: an idle worker of one stage counts beside the JVM of the next."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not this library
        pass


def lean(run: Callable, own: str = "") -> Callable:
    """An Arrow map that begins without other operators' caches and leaves no freed memory in its worker."""

    def leaner(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_others(own)
        try:
            yield from run(batches)
        finally:
            trim()

    return leaner


def tokenizer_file(name: str) -> str:
    """Place of a public vocabulary file; resolved where it is read, on each executor."""
    from multiproto import _tokenizer_assets

    return _tokenizer_assets.path(name)


def partitions_for(df: DataFrame, size: int = 64 << 20) -> int:
    """Partitions of about so many bytes by the plan's own estimate, and the session's number at least."""
    spark = df.sparkSession
    estimate = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    estimate = 0 if estimate > 1 << 52 else estimate  # over four petabytes: a plan without statistics
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-estimate // size))
