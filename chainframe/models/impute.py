"""Gaussian mixture that imputes missing values (M5).

Each sweep fills the missing components of a point from the normal of its cluster given the observed ones, then draws the
cluster from the filled point, then the parameters as in the mixture.  Filled values are kept in fixed point.  The conditional
normals depend on (cluster, set of missing components) only; their factors are made on the driver for the sets present.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.functions.rng import pick_cdf
from chainframe.models import gmm

#: Pairs of cluster and missing set that the driver prepares; beyond, ``dataflow.impute_sweep`` takes the Arrow kernel, which makes factors batch by batch.
MAX_FACTORS = 200_000


def mask_of(q: Column) -> Column:
    """Missing components as bits."""
    return F.aggregate(F.transform(q, lambda v, i: F.when(v.isNull(), F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long"))), F.lit(0).cast("long"), lambda a, b: a + b)


def start(censored: DataFrame, h: gmm.Hyper, spec: gmm.Spec) -> DataFrame:
    """(id, q, mask, f, c): missing components at the column means, clusters uniform."""
    from chainframe.functions.rng import uniform

    means = F.array(*[F.lit(int(np.floor(m * (1 << spec.bits) + 0.5))).cast("long") for m in h.mean])
    c = F.floor(uniform(*spec.prefix(0, "c0"), F.col("id"), rng=spec.rng) * float(spec.k)).cast("int")
    return censored.select("id", "q", mask_of(F.col("q")).alias("mask"), F.transform("q", lambda v, i: F.coalesce(v, F.get(means, i))).alias("f"), c.alias("c"))


def hyper_observed(censored: DataFrame, spec: gmm.Spec) -> gmm.Hyper:
    """Means and variances of the observed values."""
    long = censored.select(F.posexplode("q").alias("i", "v")).where("v is not null")
    sums = long.groupBy("i").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("s"), F.sum(F.col("v").cast("decimal(19,0)") * F.col("v").cast("decimal(19,0)")).alias("ss"), F.max(F.abs("v")).alias("top")).orderBy("i").collect()  # d rows
    unit = float(1 << spec.bits)
    mean = np.array([r["s"] / r["n"] / unit for r in sums])
    # filled values may lie beyond the observed ones: eight times their size is allowed for
    return gmm.checked(gmm.Hyper(max(r["n"] for r in sums), mean, np.array([float(r["ss"]) / r["n"] / unit**2 - m * m for r, m in zip(sums, mean, strict=True)]), 8 * max(int(r["top"]) for r in sums)), spec)


def factor(mu: np.ndarray, sigma: np.ndarray, mask: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Missing and observed places, gain, and Cholesky factor of the conditional covariance."""
    d = len(mu)
    miss = np.array([i for i in range(d) if mask >> i & 1], int)
    seen = np.array([i for i in range(d) if not mask >> i & 1], int)
    gain = np.linalg.solve(sigma[np.ix_(seen, seen)], sigma[np.ix_(seen, miss)]).T if len(seen) else np.zeros((len(miss), 0))
    cond = sigma[np.ix_(miss, miss)] - gain @ sigma[np.ix_(seen, miss)]
    return miss, seen, gain, np.linalg.cholesky((cond + cond.T) / 2 + 1e-12 * np.eye(len(miss)))


def fill_block(ids: list, f: np.ndarray, mask: np.ndarray, c: np.ndarray, model: gmm.Model, spec: gmm.Spec, it: int) -> np.ndarray:
    """Filled points of a block, in fixed point; rows of one (cluster, mask) at a time."""
    unit = float(1 << spec.bits)
    out = f.copy()
    names = np.asarray(ids)
    for key in {(int(a), int(b)) for a, b in zip(c, mask, strict=True) if b}:
        rows = np.flatnonzero((c == key[0]) & (mask == key[1]))
        miss, seen, gain, chol = factor(model.mu[key[0]], model.sigma[key[0]], key[1])
        z = spec.draws(it, "x").normals(np.repeat(names[rows], len(miss)), np.tile(miss, len(rows))).reshape(len(rows), len(miss))
        x = model.mu[key[0]][miss] + (f[np.ix_(rows, seen)] / unit - model.mu[key[0]][seen]) @ gain.T + z @ chol.T
        out[np.ix_(rows, miss)] = np.floor(x * unit + 0.5).astype(np.int64)
    return out


def sweep_block(ids: list, f: np.ndarray, mask: np.ndarray, c: np.ndarray, model: gmm.Model, spec: gmm.Spec, it: int) -> tuple[np.ndarray, np.ndarray]:
    filled = fill_block(ids, f, mask, c, model, spec, it)
    new = pick_cdf(gmm.member_weights(filled / float(1 << spec.bits), model.weights()), spec.draws(it, "c").uniforms(ids))
    return filled, new


def kernel(model: gmm.Model, spec: gmm.Spec, it: int):
    """Arrow kernel over (id, q, mask, f, c): the same rows after a sweep."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            f = b.column("f").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, spec.d)
            filled, new = sweep_block(b.column("id").to_pylist(), f, b.column("mask").to_numpy(), b.column("c").to_numpy(), model, spec, it)
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("q"), b.column("mask"), pa.array(list(filled), pa.list_(pa.int64())), pa.array(new.astype(np.int32))], names=["id", "q", "mask", "f", "c"])

    return run


def state_ddl(df: DataFrame) -> str:
    return f"id {dict(df.dtypes)['id']}, q array<long>, mask long, f array<long>, c int"


def n_factors(state: DataFrame) -> int:
    """Pairs of cluster and missing set that occur."""
    return state.where("mask > 0").select("c", "mask").distinct().count()


def factor_table(state: DataFrame, model: gmm.Model, spec: gmm.Spec) -> DataFrame:
    """(c, mask, terms): for each missing place i the constant, the gains over all places and the factor over missing places.

    Only (cluster, set) pairs that occur; callers check their number first (``n_factors``).
    """
    pairs = state.where("mask > 0").select("c", "mask").distinct()
    rows = []
    for r in pairs.collect():
        miss, seen, gain, chol = factor(model.mu[r["c"]], model.sigma[r["c"]], r["mask"])
        terms = []
        for a, i in enumerate(miss):
            full, noise = np.zeros(spec.d), np.zeros(spec.d)
            full[seen], noise[miss] = gain[a], chol[a]
            terms.append((int(i), float(model.mu[r["c"]][i] - gain[a] @ model.mu[r["c"]][seen]), full.tolist(), noise.tolist()))
        rows.append((r["c"], r["mask"], terms))
    return state.sparkSession.createDataFrame(rows, "c int, mask long, terms array<struct<i:int,base:double,gain:array<double>,noise:array<double>>>")


def trace_rows(model: gmm.Model, spec: gmm.Spec, it: int) -> list[tuple]:
    return gmm.trace_rows(model, spec, it)
