"""User functions in any style: the surface that the engine offers, each kind once, over the same small kernel (squared length)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def squared_length(x: Column) -> Column:
    """Native expression."""
    return F.aggregate(F.transform(x, lambda v: v * v), F.lit(0).cast("long"), lambda a, b: a + b)


def scalar(df: DataFrame) -> DataFrame:
    return df.select("id", F.udf(lambda x: int(sum(v * v for v in x)), "long")("q").alias("s"))


def vectorized(df: DataFrame) -> DataFrame:
    def f(x: pd.Series) -> pd.Series:
        return pd.Series([int(np.dot(v, v)) for v in x], dtype="int64")

    return df.select("id", F.pandas_udf(f, "long")("q").alias("s"))


def arrow(df: DataFrame) -> DataFrame:
    """Partition map over Arrow batches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column("q")
            squares = pc.multiply(lists.flatten(), lists.flatten()).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(squares.reshape(b.num_rows, -1).sum(1) if b.num_rows else [], pa.int64())], names=["id", "s"])

    return df.select("id", "q").mapInArrow(run, "id long, s long")


def grouped(df: DataFrame, n: int = 8) -> DataFrame:
    """Grouped map: groups by hash, so that no group is unbounded in practice; for kernels that need a block of rows."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"id": pdf["id"], "s": [int(np.dot(v, v)) for v in pdf["q"]]})

    return df.withColumn("g", F.pmod(F.xxhash64("id"), F.lit(n))).groupBy("g").applyInPandas(run, "id long, s long")


def aggregate(df: DataFrame) -> DataFrame:
    """Grouped aggregate: one number for each key of bounded groups (k, q)."""

    def total(x: pd.Series) -> int:
        return int(sum(int(np.dot(v, v)) for v in x))

    return df.groupBy("k").agg(F.pandas_udf(total, "long")("q").alias("s"))


def table(df: DataFrame) -> DataFrame:
    """Table function with a table argument, partitioned by key (without a partition all rows would meet in one task)."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="id: bigint, s: bigint")
    class SquaredLength:
        def eval(self, row):
            yield row["id"], int(sum(v * v for v in row["q"]))

    spark = df.sparkSession
    spark.udtf.register("chainframe_squared_length", SquaredLength)
    df.select("id", "q", F.pmod("id", F.lit(8)).alias("g")).createOrReplaceTempView("chainframe_udtf_in")
    return spark.sql("select * from chainframe_squared_length(table(chainframe_udtf_in) partition by g)")
