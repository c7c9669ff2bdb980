"""Shared plumbing: scratch tables in the cluster's shared folder, and column hygiene."""

from __future__ import annotations

import pickle
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from typing import Any

from pyspark import Broadcast, cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only where the session names none (local tests) a temporary folder is set up and used.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="edgecube-"))
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder; it goes when the driver's JVM ends."""
    path = f"{shared_dir(spark)}/edgecube-{tag}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def cut(df: DataFrame, tag: str, *partition_by: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends at files that outlive executors."""
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    schema = df.schema
    writer = df.write.option("compression", "zstd")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return spark.read.schema(schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


#: Bytes of a batch of rows on its way to Python.
BATCH_BYTES = 4 << 20


def small_batches(spark: SparkSession) -> None:
    """From now on rows go to Python at most ``BATCH_BYTES`` at a time, or as few as the session has set.

    Spark counts 10,000 rows to a batch; of long texts that is tens of megabytes, held several times by the JVM, outside its heap,
    and by each Python worker. The batch is set when a plan runs, after the code that made it, so the setting stays.
    """
    most = spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch()
    if not 0 < most <= BATCH_BYTES:
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def row_key(*cols: Column) -> list[Column]:
    """Two independent 64-bit hashes of the columns: a 128-bit identity that copes with nulls and hot values."""
    marked = [c.isNull() for c in cols]
    return [
        F.xxhash64(F.lit(11), *cols, *marked).alias("__k1"),
        F.xxhash64(F.lit(7919), *marked, *reversed(cols)).alias("__k2"),
    ]


def text_key(col: Column, prefix: str = "__t") -> list[Column]:
    """128-bit identity of a text; null differs from the empty string."""
    return [
        F.xxhash64(F.lit(3), col, col.isNull()).alias(f"{prefix}1"),
        F.xxhash64(col.isNull(), F.lit(104729), col).alias(f"{prefix}2"),
    ]


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def packed(docs: DataFrame, *derived: Column) -> DataFrame:
    """All columns of ``docs`` as one struct ``__doc``, beside derived ones: no name among them can clash. ``select("__doc.*")`` undoes it."""
    return docs.select(F.struct("*").alias("__doc"), *derived)


_scopes: list[list[Broadcast]] = []


@contextmanager
def broadcasts_end() -> Iterator[None]:
    """Destroys what is broadcast inside at the end; only around code whose results are written before that."""
    _scopes.append([])
    try:
        yield
    finally:
        for held in _scopes.pop():
            held.destroy()


def send(spark: SparkSession, value: Any) -> Broadcast:
    held = spark.sparkContext.broadcast(value)
    if _scopes:
        _scopes[-1].append(held)
    return held


def share(spark: SparkSession, value: Any) -> Callable[[], Any]:
    """Broadcast an object of this package's classes, pickled by value, so that executors need no copy of the package.

    Only for models and tables of a bounded size.
    """
    held = send(spark, cloudpickle.dumps(value))
    return lambda: pickle.loads(held.value)
