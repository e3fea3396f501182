"""Versioned tables and the trace of a chain."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def state_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the cluster names it; one of our own only on a single machine where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="chainframe-state-"))
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


class VersionedTable:
    """A table with one version per sweep, written as Parquet; only the newest ``keep`` versions stay."""

    def __init__(self, spark: SparkSession, name: str, keep: int = 2):
        self.spark, self.name, self.keep = spark, name, keep
        self.root = f"{state_dir(spark)}/{name}-{uuid.uuid4().hex}"
        self.versions: list[int] = []

    def path(self, i: int) -> str:
        return f"{self.root}/v{i}"

    def write(self, df: DataFrame, i: int) -> DataFrame:
        df.write.mode("overwrite").parquet(self.path(i))
        self.versions = [*[v for v in self.versions if v != i], i]
        out = self.read(i, df.schema)
        while len(self.versions) > self.keep:
            self._delete(self.versions.pop(0))
        out.createOrReplaceTempView(f"{self.name}_{i}")
        return out

    def read(self, i: int, schema=None) -> DataFrame:
        reader = self.spark.read.schema(schema) if schema is not None else self.spark.read
        return reader.parquet(self.path(i))

    def _delete(self, i: int) -> None:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path(i))
        where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _place(spark: SparkSession, path: str):
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), where


def write_text(spark: SparkSession, path: str, text: str) -> None:
    """A small file wherever Spark can write: written beside, then moved in place, so that a reader never sees half of it."""
    files, where = _place(spark, path)
    _, beside = _place(spark, f"{path}.new")
    out = files.create(beside, True)
    try:
        out.write(bytearray(text.encode()))
    finally:
        out.close()
    files.delete(where, False)
    files.rename(beside, where)


def read_text(spark: SparkSession, path: str) -> str | None:
    """The text of a small file, nothing if there is none."""
    files, where = _place(spark, path)
    if not files.exists(where):
        return None
    return spark.read.option("wholetext", True).text(path).first()["value"]


def write_trace(trace: DataFrame, path: str) -> None:
    """(chain, iter, param, idx, value) partitioned by chain and sweep."""
    trace.write.mode("append").partitionBy("chain", "iter").parquet(path)


def read_trace(spark: SparkSession, path: str, burn: int = 0, thin: int = 1) -> DataFrame:
    """A trace without its first ``burn`` sweeps, every ``thin``-th of the rest; partitions are pruned."""
    t = spark.read.parquet(path)
    return t.where((F.col("iter") > burn) & (F.pmod(F.col("iter") - burn - 1, F.lit(thin)) == 0))
