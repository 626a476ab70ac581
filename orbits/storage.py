"""Intermediate tables in a folder that the driver and every executor share.

A table written here cuts lineage: losing an executor costs a re-read, never a
recomputation of what stands before it.
"""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

SWEEP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: How tables of numbers alone are written: differences of neighbours, packed into bits; positions take next to nothing.
PACKED = {"compression": "zstd", "parquet.writer.version": "PARQUET_2_0"}

_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a temporary folder only where that is unset on one machine."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return str(held.get()).rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
    made = f"file://{tempfile.mkdtemp(prefix='orbits-')}"
    spark.sparkContext.setCheckpointDir(made)
    return str(spark.sparkContext._jsc.sc().getCheckpointDir().get()).rstrip("/")


def delete(spark: SparkSession, path: str) -> None:
    """Removes a folder by Hadoop's file system, whatever store holds it."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@contextlib.contextmanager
def _swept_shuffles(spark: SparkSession):
    """Shuffle files of a write go when it ends: its plan is its own, so that nothing reads them again. Otherwise they
    stay until the driver happens to collect its garbage, in long chains of rounds all of them."""
    held = spark.conf.get(SWEEP, "false")
    spark.conf.set(SWEEP, "true")
    try:
        yield
    finally:
        spark.conf.set(SWEEP, held)


class Stored:
    """A written table: ``df`` reads it, ``drop()`` removes it once nothing needs it any more. count: a condition; seen
    tells how many of the rows written meet it, without another job."""

    def __init__(self, df: DataFrame, name: str = "part", count: Column | None = None):
        self.spark = df.sparkSession
        self.path = f"{shared_dir(self.spark)}/orbits-{name}-{uuid.uuid4().hex}"
        schema = df.schema
        self.seen = None
        how = PACKED if not any(k in schema.simpleString() for k in ("string", "binary")) else {}
        with _swept_shuffles(self.spark):
            if count is None:
                df.write.options(**how).parquet(self.path)
            else:
                seen = Observation()
                df.observe(seen, F.count_if(count).alias("n")).write.options(**how).parquet(self.path)
                self.seen = seen.get.get("n") or 0
        _written.append((self.spark, self.path))
        self.df = self.spark.read.schema(schema).parquet(self.path)

    def drop(self) -> None:
        delete(self.spark, self.path)
        with contextlib.suppress(ValueError):
            _written.remove((self.spark, self.path))


def store(df: DataFrame, name: str = "part") -> DataFrame:
    """Writes ``df`` to the shared folder and returns a reader of it; removed when the driver ends."""
    return Stored(df, name).df


@atexit.register
def _sweep() -> None:
    for spark, path in _written:
        with contextlib.suppress(Exception):  # the session may have ended first
            delete(spark, path)
