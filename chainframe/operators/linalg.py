"""Gram matrices and moments, five ways, all exact over integers (A1-A3).

Input: (id, q array of longs, r long).  Output of ``gram``: (i, j, v), i <= j, places from 1.  ``augmented`` appends the response and a
one to the regressors, so that one pass gives X'X, X'r, column sums, r'r, the sum of r and n.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainframe.functions.vectors import exact_sum, explode_vector, outer_packed


def augmented(df: DataFrame) -> DataFrame:
    return df.select("id", F.concat("q", F.array("r", F.lit(1).cast("long"))).alias("q"))


def _named(p: int) -> list[tuple[int, int]]:
    return [(i, j) for i in range(p) for j in range(i, p)]


def gram_native(df: DataFrame, p: int) -> DataFrame:
    """One wide aggregate with a column for each pair: for small p."""
    at = _named(p)
    sums = df.agg(*[F.sum(F.get("q", F.lit(i)) * F.get("q", F.lit(j))).alias(f"s{i}_{j}") for i, j in at])
    cells = F.array(*[F.struct(F.lit(i + 1).alias("i"), F.lit(j + 1).alias("j"), F.col(f"s{i}_{j}").alias("v")) for i, j in at])
    return sums.select(F.explode(cells).alias("c")).select("c.i", "c.j", F.coalesce("c.v", F.lit(0).cast("long")).alias("v"))


def gram_longform(df: DataFrame, p: int) -> DataFrame:
    """Self-join of the (id, d, v) form and GROUP BY of the pairs: a tuple for each entry."""
    a = explode_vector(df, "id", "q")
    b = a.select("id", F.col("d").alias("e"), F.col("v").alias("w"))
    return a.join(b, "id").where("d <= e").groupBy(F.col("d").alias("i"), F.col("e").alias("j")).agg(exact_sum(F.col("v") * F.col("w")).alias("v"))


def gram_rowouter(df: DataFrame, p: int) -> DataFrame:
    """Each row emits its products, keyed by pair, combined before the shuffle."""
    at = _named(p)
    i, j = (F.array(*[F.lit(x[k] + 1) for x in at]) for k in (0, 1))
    products = df.select(F.posexplode(outer_packed(F.col("q"))).alias("place", "v"))
    return products.groupBy("place").agg(exact_sum(F.col("v")).alias("v")).select(F.get(i, F.col("place")).alias("i"), F.get(j, F.col("place")).alias("j"), "v")


def gram_push(df: DataFrame, p: int) -> DataFrame:
    """Each row sends its tail of products to the vertex of each dimension; a vertex sums its row of the matrix."""
    rows = df.select(F.posexplode("q").alias("i", "a"), "q").select("i", F.transform(F.slice("q", F.col("i") + 1, F.lit(1 << 30)), lambda b: b * F.col("a")).alias("row"))
    sums = rows.select("i", F.posexplode("row").alias("o", "v")).groupBy("i", "o").agg(exact_sum(F.col("v")).alias("v"))
    return sums.select((F.col("i") + 1).alias("i"), (F.col("i") + F.col("o") + 1).alias("j"), "v")


def _matrix(column: pa.ListArray) -> np.ndarray:
    """A list column of equal lengths as a matrix."""
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).reshape(n, -1) if n else np.empty((0, 0))


def block_gram(q: np.ndarray) -> np.ndarray:
    """X'X of a block by matrix products of doubles, in runs short enough that every sum is a whole number below 2^53."""
    top = float(np.abs(q).max()) if q.size else 0.0
    run = int(max(1, min(8192, (1 << 53) // max(1.0, top * top))))
    out = np.zeros((q.shape[1], q.shape[1]), np.int64)
    for a in range(0, len(q), run):
        part = q[a : a + run].astype(np.float64)
        out += (part.T @ part).astype(np.int64)
    return out


def gram_blocked(df: DataFrame, p: int, two_level: int = 0) -> DataFrame:
    """Matrix product of each block, one triangle per task; ``two_level`` sums first by so many salts (for large p)."""

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for b in batches:
            g = block_gram(_matrix(b.column("q"))) if b.num_rows else None
            total = g if total is None else total + g if g is not None else total
        if total is not None:
            i, j = np.triu_indices(len(total))
            yield pa.RecordBatch.from_arrays([pa.array((i + 1).astype(np.int32)), pa.array((j + 1).astype(np.int32)), pa.array(total[i, j])], names=["i", "j", "v"])

    parts = df.select("q").mapInArrow(blocks, "i int, j int, v long")
    if two_level:
        parts = parts.groupBy("i", "j", F.pmod(F.spark_partition_id(), F.lit(two_level)).alias("salt")).agg(exact_sum(F.col("v")).alias("v"))
    return parts.groupBy("i", "j").agg(exact_sum(F.col("v")).alias("v"))


GRAMS = {"longform": gram_longform, "rowouter": gram_rowouter, "native": gram_native, "blocked": gram_blocked, "push": gram_push}


def gram(df: DataFrame, p: int, method: str = "blocked") -> DataFrame:
    return GRAMS[method](df, p)


def regression_data(df: DataFrame, p: int, method: str = "blocked", center_x: bool = False):
    """The exact integers of a regression, in one pass over (id, q, r)."""
    from chainframe.models.blasso import Data

    full = np.zeros((p + 2, p + 2), object)
    for r in gram(augmented(df), p + 2, method).collect():  # (p + 2)^2 / 2 rows
        full[r["i"] - 1, r["j"] - 1] = full[r["j"] - 1, r["i"] - 1] = int(r["v"])
    return Data(int(full[p + 1, p + 1]), int(full[p, p + 1]), full[:p, :p].tolist(), full[:p, p].tolist(), full[:p, p + 1].tolist(), int(full[p, p]), center_x)


def gram_product(df: DataFrame, v: np.ndarray) -> np.ndarray:
    """X'(X v) in one pass over blocks: p numbers a task, the Gram matrix is never made."""
    v = np.asarray(v, float)

    def products(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(v))
        for b in batches:
            if b.num_rows:
                x = _matrix(b.column("q")).astype(np.float64)
                total += x.T @ (x @ v)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(v)), pa.int64()), pa.array(total)], names=["i", "v"])

    rows = df.select("q").mapInArrow(products, "i long, v double").groupBy("i").agg(F.sum("v").alias("v")).collect()  # p rows
    out = np.zeros(len(v))
    for r in rows:
        out[r["i"]] = r["v"]
    return out


def column_moments(df: DataFrame) -> DataFrame:
    """(d, n, s, ss) of each column, exact."""
    long = explode_vector(df, "id", "q")
    return long.groupBy("d").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("s"), F.sum(F.col("v") * F.col("v")).alias("ss"))


def scatter_by_key(df: DataFrame, key: str, d: int, centre: list[list[int]] | None = None) -> DataFrame:
    """(k, i, j, v): raw sums of products by key, or scatter about given integer centres (one for each key from 0)."""
    q = F.col("q")
    if centre is not None:
        q = F.zip_with(q, F.get(F.lit(centre), F.col(key)), lambda x, m: x - m)
    at = _named(d)
    i, j = (F.array(*[F.lit(x[k] + 1) for x in at]) for k in (0, 1))
    moved = df.select(F.col(key).alias("k"), q.alias("moved"))
    parts = moved.select("k", F.posexplode(outer_packed(F.col("moved"))).alias("place", "v"))
    return parts.groupBy("k", "place").agg(exact_sum(F.col("v")).alias("v")).select("k", F.get(i, F.col("place")).alias("i"), F.get(j, F.col("place")).alias("j"), "v")


def conjugate_draw(matvec, b: np.ndarray, noise: np.ndarray, tol: float = 1e-10, limit: int = 1000) -> np.ndarray:
    """Solution of A x = b + noise by conjugate gradients, for Gram matrices beyond one machine: ``matvec`` may use ``gram_product``."""
    goal = b + noise
    x, r = np.zeros_like(goal), goal.copy()
    d, rs = r.copy(), r @ r
    for _ in range(limit):
        if rs <= tol * tol * (goal @ goal):
            break
        ad = matvec(d)
        a = rs / (d @ ad)
        x, r = x + a * d, r - a * ad
        rs, old = r @ r, rs
        d = r + rs / old * d
    return x
