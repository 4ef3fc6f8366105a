"""Helpers that the corpus operators share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own_dir: str | None = None
_scratch: list[list[DataFrame]] = []

#: Spark deletes the shuffle files of a query at its end where this is set.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"

def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``; on one machine our own where it is unset."""
    global _own_dir
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if not set_dir:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        set_dir = found.get() if found.isDefined() else None
    if set_dir:
        return set_dir.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    if _own_dir is None:
        _own_dir = tempfile.mkdtemp(prefix="sharecube-")
        atexit.register(shutil.rmtree, _own_dir, True)
    return _own_dir


@contextmanager
def without_shuffle_files(spark: SparkSession) -> Iterator[None]:
    """Queries that run here delete their shuffle files at their end."""
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Python is sent so many rows at once by queries that run here: a batch is held by the JVM and by Python."""
    before = spark.conf.get(BATCH_ROWS, "10000")
    spark.conf.set(BATCH_ROWS, rows)
    try:
        yield
    finally:
        spark.conf.set(BATCH_ROWS, before)


def materialize(df: DataFrame, name: str, *, stays: bool = False) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back: cuts lineage, survives lost executors.

    The shuffle files of the write are deleted at its end: what follows reads the table. Within :func:`scratch` the
    table goes at its end, unless it ``stays``.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/sharecube/{name}-{uuid.uuid4().hex}"
    with without_shuffle_files(spark):
        df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    if _scratch and not stays:
        _scratch[-1].append(out)
    return out


@contextmanager
def scratch() -> Iterator[None]:
    """Tables that are materialized here are deleted at the end, so nothing that is returned may read them."""
    _scratch.append([])
    try:
        yield
    finally:
        release(*_scratch.pop())


def release(*tables: DataFrame | None) -> None:
    """Delete tables that :func:`materialize` returned and nothing reads any more."""
    for table in tables:
        if table is not None:
            spark = table.sparkSession
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(table._written_at)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def two_columns(df: DataFrame, key: str, value: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """Only the columns that an operator reads, as doc_id and text, so that others cannot clash with its own.

    ``keep`` names string columns that the result carries on; they must not have names of the operator's own.
    """
    return df.select(F.col(f"`{key}`").cast("long").alias("doc_id"), F.col(f"`{value}`").alias("text"), *[F.col(f"`{k}`").cast("string").alias(k) for k in keep])
