"""Tables that a loop of jobs uses again, and finished cubes on disk."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session, or on one machine a folder of our own where it is unset."""
    global _own
    if found := spark.conf.get("spark.checkpoint.dir", None):
        return found.rstrip("/")
    if spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    if _own is None:
        _own = tempfile.mkdtemp(prefix="sharecube-")
        atexit.register(shutil.rmtree, _own, True)
    return _own


def fresh_path(spark: SparkSession, kind: str) -> str:
    """A place of its own in the shared folder."""
    return f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"


class CuboidStore:
    """Parts and wholes by kind and code, written once, so that a lost executor loses nothing."""

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark = spark
        self.path = path or fresh_path(spark, "cuboids")
        self.tables: dict[tuple[str, int], DataFrame] = {}

    def put(self, kind: str, code: int, df: DataFrame) -> DataFrame:
        place = f"{self.path}/{kind}-{code}"
        df.write.mode("overwrite").parquet(place)
        self.tables[kind, code] = self.spark.read.schema(df.schema).parquet(place)
        return self.tables[kind, code]

    def get(self, kind: str, code: int) -> DataFrame:
        return self.tables[kind, code]

    def exists(self, kind: str, code: int) -> bool:
        return (kind, code) in self.tables

    def release(self, kind: str, code: int) -> None:
        """Forget a table and delete its files."""
        if self.tables.pop((kind, code), None) is not None:
            place = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{kind}-{code}")
            place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def write_cube(cube: DataFrame, path: str) -> None:
    """Partitioned by pair, so that a look at one pair reads only its files."""
    cube.repartition("g_code", "l_code").write.mode("overwrite").partitionBy("g_code", "l_code").parquet(path)


def write_bucketed(df: DataFrame, name: str, keys: Sequence[str], buckets: int = 8) -> DataFrame:
    """A table whose rows lie in buckets by ``keys``: joins and aggregates on them need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
    return df.sparkSession.table(name)


def read_cube(spark: SparkSession, path: str, *, l_code: int | None = None, g_code: int | None = None) -> DataFrame:
    cube = spark.read.parquet(path)
    if l_code is not None:
        cube = cube.where(F.col("l_code") == l_code)
    if g_code is not None:
        cube = cube.where(F.col("g_code") == g_code)
    return cube


def export(df: DataFrame, path: str, kind: str = "csv") -> None:
    """Rows for a chart tool: csv with a header, or json."""
    writer = df.write.mode("overwrite")
    if kind == "csv":
        writer.option("header", True).csv(path)
    else:
        writer.json(path)
