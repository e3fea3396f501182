"""Gibbs sampler of the Bayesian Lasso (M2).

Once: the mean of the response, the Gram matrix and X'y, exact over integers.  Each sweep draws on the driver from p numbers; the only
distributed work is the residual sum of squares (``sse="pass"``), which the Gram matrix gives as well (``sse="gram"``).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainframe.functions.rng import Draws, inv_gaussian, normal


@dataclass(frozen=True)
class Spec:
    p: int
    lam: float = 1.0
    a0: float = 0.5
    b0: float = 1.0
    seed: int = 7
    chain: int = 0
    rng: str = "md5"

    def draws(self, it: int, site: str) -> Draws:
        return Draws("blasso", self.seed, self.chain, it, site, rng=self.rng)


@dataclass
class Data:
    """Exact integers: rows, sum of responses, X'X, X'r, column sums, r'r; derived reals with the response centred.

    The reference centres the response only; ``center_x`` centres the regressors too (then residuals come from the Gram matrix).
    """

    n: int
    sum_r: int
    gram_int: list[list[int]]
    xr_int: list[int]
    colsum: list[int]
    rr: int
    center_x: bool = False

    def __post_init__(self):
        self.mean = self.sum_r / self.n
        self.gram = np.array([[float(self.n * v - self.colsum[i] * self.colsum[j]) / self.n if self.center_x else float(v) for j, v in enumerate(row)] for i, row in enumerate(self.gram_int)])
        # X'(r - mean) and the centred r'r from exact integers over n
        self.xty = np.array([float(self.n * x - c * self.sum_r) / self.n for x, c in zip(self.xr_int, self.colsum, strict=True)])
        self.yty = float(self.n * self.rr - self.sum_r * self.sum_r) / self.n


@dataclass
class Model:
    beta: np.ndarray
    sigma2: float
    inv_tau2: np.ndarray


def init(data: Data, spec: Spec) -> Model:
    beta = np.linalg.solve(data.gram + np.eye(spec.p), data.xty)
    return Model(beta, data.yty / data.n, np.ones(spec.p))


def draw_inv_tau2(model: Model, spec: Spec, it: int) -> np.ndarray:
    """A zero coefficient has an infinite mean and draws from the limit."""
    with np.errstate(divide="ignore"):
        means = np.where(model.beta == 0, np.inf, spec.lam * np.sqrt(model.sigma2) / np.abs(np.where(model.beta == 0, 1.0, model.beta)))
    return spec.draws(it, "tau").inv_gaussians(means, spec.lam**2, np.arange(spec.p))


def inv_tau2_table(coefficients: DataFrame, sigma2: float, spec: Spec, it: int) -> DataFrame:
    """(j, v): the same draws for a table of coefficients (j, b)."""
    shape, zero, address = spec.lam**2, F.col("b") == 0, ("blasso", spec.seed, spec.chain, it, "tau", F.col("j"))
    mean = F.lit(float(spec.lam * np.sqrt(sigma2))) / F.abs(F.when(zero, 1.0).otherwise(F.col("b")))
    limit = F.lit(shape) / F.pow(normal(*address, "n", rng=spec.rng), F.lit(2.0))
    return coefficients.select("j", F.when(zero, limit).otherwise(inv_gaussian(mean, F.lit(shape), *address, rng=spec.rng)).alias("v"))


def draw_beta(data: Data, inv_tau2: np.ndarray, sigma2: float, spec: Spec, it: int) -> np.ndarray:
    return spec.draws(it, "beta").mvn_precision(data.gram + np.diag(inv_tau2), data.xty, float(np.sqrt(sigma2)), "b")


def draw_beta_conjugate(design, data: Data, inv_tau2: np.ndarray, sigma2: float, spec: Spec, it: int, tol: float = 1e-10) -> np.ndarray:
    """Coefficients of the same distribution without the Gram matrix: conjugate gradients on a perturbed right side, each product a pass over ``design``.

    The perturbation X'e + D^(-1/2) f with standard normals e by row and f by column has the covariance of the precision matrix.
    """
    import pyarrow as pa
    from pyspark.sql import functions as F

    from chainframe.functions import rng
    from chainframe.operators.linalg import _matrix, conjugate_draw, gram_product

    noisy = design.select("q", rng.normal("blasso", spec.seed, spec.chain, it, "beta_e", F.col("id"), rng=spec.rng).alias("e"))

    def sums(batches):
        total = np.zeros(spec.p)
        for b in batches:
            if b.num_rows:
                total += _matrix(b.column("q")).astype(np.float64).T @ b.column("e").to_numpy()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(spec.p), pa.int64()), pa.array(total)], names=["i", "v"])

    xe = np.zeros(spec.p)
    for r in noisy.mapInArrow(sums, "i long, v double").groupBy("i").agg(F.sum("v").alias("v")).collect():  # p rows
        xe[r["i"]] = r["v"]
    noise = float(np.sqrt(sigma2)) * (xe + np.sqrt(inv_tau2) * spec.draws(it, "beta").normals("f", np.arange(spec.p)))
    scale = 1.0 / np.sqrt(np.diag(data.gram) + inv_tau2) if len(data.gram_int) else np.ones(spec.p)  # the diagonal alone is cheap: it evens the columns out
    product = lambda x: scale * (gram_product(design, scale * x) + inv_tau2 * (scale * x))
    return scale * conjugate_draw(product, scale * data.xty, scale * noise, tol)


def sse_gram(data: Data, beta: np.ndarray) -> float:
    return float(data.yty - 2.0 * beta @ data.xty + beta @ data.gram @ beta)


def draw_sigma2(data: Data, beta: np.ndarray, inv_tau2: np.ndarray, sse: float, spec: Spec, it: int) -> float:
    shape = spec.a0 + (data.n + spec.p) / 2.0
    return spec.draws(it, "sigma").inv_gamma(shape, spec.b0 + (sse + float((beta**2 * inv_tau2).sum())) / 2.0, "s")


def sweep(data: Data, model: Model, spec: Spec, it: int, sse=None) -> Model:
    """One sweep; ``sse(beta)`` is the distributed pass, else the Gram matrix gives it unless that would cancel."""
    inv_tau2 = draw_inv_tau2(model, spec, it)
    beta = draw_beta(data, inv_tau2, model.sigma2, spec, it)
    residual = sse(beta) if sse else sse_gram(data, beta)
    return Model(beta, draw_sigma2(data, beta, inv_tau2, residual, spec, it), inv_tau2)


def save(m: Model) -> list:
    return [m.beta.tolist(), float(m.sigma2), m.inv_tau2.tolist()]


def load(s: list) -> Model:
    return Model(np.array(s[0]), s[1], np.array(s[2]))


def trace_rows(model: Model, spec: Spec, it: int) -> list[tuple]:
    return [(spec.chain, it, "beta", [j], float(v)) for j, v in enumerate(model.beta)] + [(spec.chain, it, "sigma2", [], float(model.sigma2))]
