"""Tested helpers over the DataFrame API that users of the samplers need."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from chainframe.functions.rng import let

# --- predicates and scalars ------------------------------------------------------------------------------------------


def parity(pos: Column, i: int) -> Column:
    """Whether a position is drawn in sweep i."""
    return F.pmod(pos, F.lit(2)) == i % 2


def has_missing(x: Column) -> Column:
    return F.exists(x, lambda v: v.isNull())


def logsumexp(x: Column) -> Column:
    return let(F.array_max(x), lambda m: m + F.ln(F.aggregate(x, F.lit(0.0), lambda a, v: a + F.exp(v - m))))


def log_normal(x: Column, mean: Column, var: Column) -> Column:
    return -0.5 * (F.ln(var * (2.0 * math.pi)) + (x - mean) * (x - mean) / var)


# --- joins -----------------------------------------------------------------------------------------------------------


def join_model(df: DataFrame, model: DataFrame, on: str, hint: str = "broadcast") -> DataFrame:
    """Rows with the model's row of their key; ``hint``: broadcast, merge or shuffle_hash."""
    return df.join(model.hint(hint), on)


def cross_model(df: DataFrame, model: DataFrame, limit: int = 10_000) -> DataFrame:
    """Every row with every model row; the model's size is checked, as this is a product."""
    n = model.count()
    if n > limit:
        raise ValueError(f"{n} model rows; a product with more than {limit} is not made")
    return df.crossJoin(F.broadcast(model))


def neighbours(tokens: DataFrame, value: str, how: str = "window") -> DataFrame:
    """``tokens`` (doc_id, pos, ...) with ``before`` and ``after`` of a column, by a window or by joins on computed keys."""
    if how == "window":
        w = W.partitionBy("doc_id").orderBy("pos")
        return tokens.withColumn("before", F.lag(value).over(w)).withColumn("after", F.lead(value).over(w))
    left = tokens.select("doc_id", (F.col("pos") + 1).alias("pos"), F.col(value).alias("before"))
    right = tokens.select("doc_id", (F.col("pos") - 1).alias("pos"), F.col(value).alias("after"))
    return tokens.join(left, ["doc_id", "pos"], "left").join(right, ["doc_id", "pos"], "left")


def left_fill(grid: DataFrame, df: DataFrame, on: str, value: str, fill=0) -> DataFrame:
    """Every key of ``grid`` with its value, ``fill`` where there is none."""
    return grid.join(df, on, "left").select(on, F.coalesce(value, F.lit(fill)).alias(value))


def in_vocab(tokens: DataFrame, vocab: DataFrame) -> DataFrame:
    return tokens.join(vocab.select("word"), "word", "left_semi")


def out_of_vocab(tokens: DataFrame, vocab: DataFrame) -> DataFrame:
    return tokens.join(vocab.select("word"), "word", "left_anti")


def cdf_pick(u: DataFrame, table: DataFrame, group: str = "g") -> DataFrame:
    """The place whose range lo <= u < hi of cumulative weight holds a uniform: a range join inside each group."""
    w = W.partitionBy(group).orderBy("k")
    ranged = table.withColumn("hi", F.sum("w").over(w.rowsBetween(W.unboundedPreceding, 0))).withColumn("lo", F.col("hi") - F.col("w"))
    return u.join(ranged, group).where((F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).select("id", "k")


def asof(left: DataFrame, right: DataFrame, ts: str, version_ts: str, value: str) -> DataFrame:
    """Each left row with the right value in force at its time: both sides in one sorted stream per bucket, no range join.

    ``left`` and ``right`` have a column ``by``; the last value is carried forward by a window.
    """
    a = left.select("by", F.col(ts).alias("t"), F.lit(1).alias("side"), F.struct(*[F.col(c) for c in left.columns]).alias("row"), F.lit(None).cast(dict(right.dtypes)[value]).alias("v"))
    b = right.select("by", F.col(version_ts).alias("t"), F.lit(0).alias("side"), F.lit(None).cast(a.schema["row"].dataType).alias("row"), F.col(value).alias("v"))
    w = W.partitionBy("by").orderBy("t", "side").rowsBetween(W.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("v", F.last("v", ignorenulls=True).over(w)).where("side = 1").select("row.*", F.col("v").alias(value))


# --- aggregates and windows ------------------------------------------------------------------------------------------


def moments(df: DataFrame, by: list[str], value: str) -> DataFrame:
    x = F.col(value)
    return df.groupBy(*by).agg(F.count(x).alias("n"), F.sum(x).alias("s"), F.sum(x * x).alias("ss"))


def cumweight(df: DataFrame, by: list[str], order: list[str], value: str) -> DataFrame:
    return df.withColumn("cum", F.sum(value).over(W.partitionBy(*by).orderBy(*order).rowsBetween(W.unboundedPreceding, 0)))


def normalize(df: DataFrame, by: list[str], value: str) -> DataFrame:
    return df.withColumn("p", F.col(value) / F.sum(value).over(W.partitionBy(*by)))


def report(df: DataFrame, keys: list[str], value: str, how: str = "cube") -> DataFrame:
    """Sums by every subset (cube) or every prefix (rollup) of the keys."""
    return getattr(df, how)(*keys).agg(F.sum(value).alias(value), F.count(F.lit(1)).alias("n"))


def union_tagged(**parts: DataFrame) -> DataFrame:
    """Union of tables with a column ``kind`` that names the part."""
    out = None
    for name, df in parts.items():
        tagged = df.withColumn("kind", F.lit(name))
        out = tagged if out is None else out.unionByName(tagged, allowMissingColumns=True)
    return out


def salted(df: DataFrame, keys: list[str], aggs: dict[str, Column], final: dict[str, Column], salts: int = 16) -> DataFrame:
    """Two-level aggregate: by key and salt first, so that a hot key is summed by many tasks."""
    first = df.withColumn("salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(*keys, "salt").agg(*[c.alias(n) for n, c in aggs.items()])
    return first.groupBy(*keys).agg(*[c.alias(n) for n, c in final.items()])
