"""Simpler methods and library codes to compare with."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainframe.functions.vectors import sum_arrays
from chainframe.models.blasso import Data


def ols(data: Data) -> np.ndarray:
    """Least squares from the exact Gram matrix, response centred."""
    return np.linalg.solve(data.gram, data.xty)


def kmeans_assign(points: DataFrame, centres: list[list[int]]) -> DataFrame:
    """``points`` with k, the nearest centre (exact integer distances, the first of equals)."""
    c = F.array(*[F.array(*[F.lit(int(v)).cast("long") for v in row]) for row in centres])
    distance = F.transform(c, lambda m: F.aggregate(F.zip_with("q", m, lambda a, b: (a - b) * (a - b)), F.lit(0).cast("long"), lambda s, x: s + x))
    return points.withColumn("ds", distance).withColumn("k", (F.array_position("ds", F.array_min("ds")) - 1).cast("int")).drop("ds")


def kmeans_step(points: DataFrame, centres: list[list[int]]) -> DataFrame:
    """(k, n, s): one step of Lloyd's method, counts and sums of the points of each centre."""
    parts = kmeans_assign(points, centres).select("k", F.concat(F.array(F.lit(1).cast("long")), "q").alias("m"))
    return sum_arrays(parts, ["k"], ["m"]).select("k", F.get("m", F.lit(0)).alias("n"), F.slice("m", 2, 1 << 20).alias("s"))


def kmeans(points: DataFrame, k: int, steps: int = 10, seed: int = 1) -> list[list[int]]:
    """Centres after Lloyd's method from k points of smallest hash; an empty centre stays where it is."""
    centres = [r["q"] for r in points.orderBy(F.xxhash64("id", F.lit(seed)), "id").limit(k).collect()]
    for _ in range(steps):
        new = [list(c) for c in centres]
        for r in kmeans_step(points, centres).collect():
            new[r["k"]] = [int(np.floor(s / r["n"] + 0.5)) for s in r["s"]]
        if new == centres:
            break
        centres = new
    return centres


def column_mean_imputation(censored: DataFrame) -> DataFrame:
    """(id, q, f): hidden cells at the mean of the observed ones of their column, rounded in fixed point."""
    means = censored.select(F.posexplode("q").alias("i", "v")).groupBy("i").agg(F.floor(F.sum("v") / F.count("v") + 0.5).cast("long").alias("m"))
    row = means.agg(F.sort_array(F.collect_list(F.struct("i", "m"))).alias("ms"))
    return censored.crossJoin(F.broadcast(row)).select("id", "q", F.transform("q", lambda v, i: F.coalesce(v, F.get("ms", i)["m"])).alias("f"))


def library_mixture(points: DataFrame, k: int, bits: int, seed: int = 1):
    """The library's mixture by expectation maximization, as a cross-check of means and proportions."""
    from pyspark.ml.clustering import GaussianMixture
    from pyspark.ml.functions import array_to_vector

    real = points.select("id", array_to_vector(F.transform("q", lambda v: v.cast("double") / float(1 << bits))).alias("features"))
    return GaussianMixture(k=k, seed=seed, maxIter=20).fit(real)


def library_topics(docs: DataFrame, t: int, v: int, seed: int = 1):
    """The library's topic model, as a cross-check of perplexity."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.linalg import Vectors, VectorUDT

    # one walk over a document's sorted words, then its counts as a sparse vector
    def sparse(words):
        at, n = np.unique(np.asarray(words, int), return_counts=True) if words else ([], [])
        return Vectors.sparse(v, [int(w) - 1 for w in at], [float(c) for c in n])

    return LDA(k=t, seed=seed, maxIter=10).fit(docs.select("doc_id", F.udf(sparse, VectorUDT())("words").alias("features")))
