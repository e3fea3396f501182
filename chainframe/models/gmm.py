"""Gibbs sampler of a Gaussian mixture (M1).

Given the model, the membership of a point depends on that point only and enters the parameters only through sums, so a sweep is one
aggregate over immutable points: score, draw the member, sum.  The log weight of a cluster is linear in the products of a point's
components, the components and 1; the model therefore travels as K vectors of weights over those features.

Priors: proportions Dirichlet(alpha), means normal about the data mean with the data's diagonal precision, covariances inverse
Wishart(d + 2, diagonal of the data variances).  Sums are exact in fixed point, so every style gives the same chain.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainframe.functions.rng import Draws, dirichlet


@dataclass(frozen=True)
class Spec:
    k: int
    d: int
    bits: int = 20
    alpha: float = 1.0
    order: str = "mean_first"
    seed: int = 7
    chain: int = 0
    rng: str = "md5"
    nu0: float | None = None
    #: Whether sums of products may exceed 63 bits; without it, data whose sums could are refused at the start of a chain.
    wide: bool = False

    def prefix(self, it: int, site: str) -> tuple:
        return ("gmm", self.seed, self.chain, it, site)

    def draws(self, it: int, site: str) -> Draws:
        return Draws(*self.prefix(it, site), rng=self.rng)


@dataclass
class Hyper:
    n: int
    mean: np.ndarray
    var: np.ndarray
    #: Largest fixed-point value in size.
    top: int = 0


@dataclass
class Model:
    pi: np.ndarray
    mu: np.ndarray
    sigma: np.ndarray
    _w: np.ndarray | None = field(default=None, repr=False)

    def weights(self) -> np.ndarray:
        """K vectors over the features: products i <= j row by row, components, 1."""
        if self._w is None:
            rows = []
            for k in range(len(self.pi)):
                p = np.linalg.inv(self.sigma[k])
                p = (p + p.T) / 2
                upper = [-(0.5 if i == j else 1.0) * p[i, j] for i in range(len(p)) for j in range(i, len(p))]
                pm = p @ self.mu[k]
                const = np.log(self.pi[k]) - 0.5 * np.linalg.slogdet(self.sigma[k])[1] - 0.5 * self.mu[k] @ pm
                rows.append([*upper, *pm, const])
            self._w = np.array(rows)
        return self._w


@dataclass
class Stats:
    """Counts, sums and upper triangles of sums of products by cluster, in fixed point."""

    n: np.ndarray
    s1: np.ndarray
    s2: np.ndarray


def triangle(d: int) -> list[tuple[int, int]]:
    return [(i, j) for i in range(d) for j in range(i, d)]


def hyper_table(points: DataFrame, d: int, bits: int) -> DataFrame:
    """(d, mean, var) of each dimension from exact sums; var is the population variance."""
    long = points.select(F.posexplode("q").alias("i", "v")).where(F.col("i") < d)
    sums = long.groupBy("i").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("s"), F.sum(F.col("v").cast("decimal(19,0)") * F.col("v").cast("decimal(19,0)")).alias("ss"), F.max(F.abs("v")).alias("top"))
    unit = float(1 << bits)
    mean = F.col("s").cast("double") / F.col("n") / unit
    var = (F.col("ss").cast("double") - F.col("s").cast("double") * F.col("s").cast("double") / F.col("n")) / F.col("n") / (unit * unit)
    return sums.select((F.col("i") + 1).alias("d"), "n", mean.alias("mean"), var.alias("var"), "top")


def hyper(points: DataFrame, spec: Spec) -> Hyper:
    rows = sorted(hyper_table(points, spec.d, spec.bits).collect(), key=lambda r: r["d"])  # d rows
    return checked(Hyper(rows[0]["n"], np.array([r["mean"] for r in rows]), np.array([r["var"] for r in rows]), max(int(r["top"]) for r in rows)), spec)


def checked(h: Hyper, spec: Spec) -> Hyper:
    """``h``, unless sums of its data might not fit 63 bits and the spec is not ``wide``."""
    if not spec.wide and h.n * h.top * h.top >= 1 << 63:
        raise ValueError(f"{h.n} values of up to {h.top} may have sums beyond 63 bits: use Spec(wide=True)")
    return h


def init(h: Hyper, spec: Spec, pi: str = "uniform") -> Model:
    """Means from N(mean, diag var), covariances from the prior, proportions equal or from Dirichlet(alpha)."""
    nu = spec.nu0 or spec.d + 2
    mu = np.array([spec.draws(0, "mu").mvn(h.mean, np.diag(np.sqrt(h.var)), k) for k in range(spec.k)])
    sigma = np.array([spec.draws(0, "sigma").inv_wishart(nu, np.diag(h.var), k) for k in range(spec.k)])
    p = np.full(spec.k, 1.0 / spec.k) if pi == "uniform" else spec.draws(0, "pi").dirichlets(np.full((1, spec.k), spec.alpha), "p")[0]
    return Model(p, mu, sigma)


def init_pis(chains: DataFrame, spec: Spec) -> DataFrame:
    """(chain, pi): the first proportions of each of a table of chains, as ``init`` draws them from Dirichlet(alpha) for the chain of a spec."""
    address = ("gmm", spec.seed, F.col("chain"), 0, "pi", "p", 0)
    return chains.select("chain", dirichlet(F.array_repeat(F.lit(float(spec.alpha)), spec.k), *address, rng=spec.rng).alias("pi"))


def fixed_model(k: int, d: int, seed: int = 19) -> Model:
    """A model given by a rule, for one-step checks."""
    dr = Draws("fixed", seed)
    mu = np.array([[v * 0.4 - 0.2 for v in dr.uniforms("mu", c, np.arange(d))] for c in range(k)])
    pi = np.array([(c + 1) / (k * (k + 1) / 2) for c in range(k)])
    sigma = np.array([np.linalg.inv(np.array([[(40.0 + c) if i == j else 1.0 / (1 + abs(i - j)) for j in range(d)] for i in range(d)])) for c in range(k)])
    return Model(pi, mu, sigma)


def features(x: np.ndarray) -> np.ndarray:
    i, j = zip(*triangle(x.shape[1]), strict=True)
    return np.hstack([x[:, i] * x[:, j], x, np.ones((len(x), 1))])


def member_weights(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Weights of the clusters for each row of ``x``, largest 1."""
    s = features(x) @ w.T
    return np.exp(s - s.max(1, keepdims=True))


#: Bits of the parts that large values are cut in, so that sums of products of parts stay whole numbers in doubles.
LIMB = 21


def exact_products(q: np.ndarray) -> np.ndarray:
    """q'q as Python integers, by matrix products of doubles over runs of rows short enough that every sum is a whole number below 2^53.

    Values beyond 2^22 are cut in parts of LIMB bits first; the products of parts are put together as integers of any size.
    """
    top = int(np.abs(q).max()) if q.size else 0
    if top <= 1 << 22:
        parts, run = [q.astype(np.float64)], int(min(8192, (1 << 53) // max(1, top * top)))
    else:
        low = (1 << LIMB) - 1
        parts, run = [(q & low).astype(np.float64), (q >> LIMB & low).astype(np.float64), (q >> 2 * LIMB).astype(np.float64)], 1 << 53 - 2 * LIMB
    out = np.zeros((q.shape[1], q.shape[1]), object)
    for a in range(0, len(q), run):
        for i, x in enumerate(parts):
            for j, y in enumerate(parts):
                out += (x[a : a + run].T @ y[a : a + run]).astype(np.int64).astype(object) << LIMB * (i + j)
    return out


def exact_sums(q: np.ndarray) -> np.ndarray:
    """Column sums as Python integers."""
    return ((q >> 32).sum(0).astype(object) << 32) + (q & 0xFFFFFFFF).sum(0).astype(object)


def block_stats(q: np.ndarray, k: np.ndarray, n_clusters: int) -> Stats:
    """Exact statistics of a block, as integers of any size."""
    d = q.shape[1]
    up = tuple(np.array(triangle(d)).T)
    out = Stats(np.zeros(n_clusters, object), np.zeros((n_clusters, d), object), np.zeros((n_clusters, len(up[0])), object))
    for c in np.unique(k):
        own = q[k == c]
        out.n[c], out.s1[c], out.s2[c] = len(own), exact_sums(own), exact_products(own)[up]
    return out


def collect_stats(table: DataFrame, spec: Spec) -> Stats:
    """From K rows (k, n, s1, s2); clusters without a point get zeros."""
    out = Stats(np.zeros(spec.k, object), np.zeros((spec.k, spec.d), object), np.zeros((spec.k, len(triangle(spec.d))), object))
    for r in table.collect():
        out.n[r["k"]], out.s1[r["k"]], out.s2[r["k"]] = int(r["n"]), [int(v) for v in r["s1"]], [int(v) for v in r["s2"]]
    return out


def draw_cluster(n: float, s1: np.ndarray, s2: np.ndarray, sigma: np.ndarray, mu_old: np.ndarray, h: Hyper, spec: Spec, it: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """New mean and covariance of cluster k from its real-valued moments."""
    lam0 = 1.0 / h.var
    p = np.linalg.inv(sigma)
    precision = np.diag(lam0) + n * (p + p.T) / 2
    mu = spec.draws(it, "mu").mvn_precision(precision, lam0 * h.mean + p @ s1, 1.0, k)
    centre = mu if spec.order == "mean_first" else mu_old
    scatter = s2 - np.outer(centre, s1) - np.outer(s1, centre) + n * np.outer(centre, centre)
    psi = np.diag(h.var) + (scatter + scatter.T) / 2
    return mu, spec.draws(it, "sigma").inv_wishart(n + (spec.nu0 or spec.d + 2), psi, k)


def draw_params(s: Stats, model: Model, h: Hyper, spec: Spec, it: int) -> Model:
    unit, d = float(1 << spec.bits), spec.d
    mu, sigma = np.empty_like(model.mu), np.empty_like(model.sigma)
    for k in range(spec.k):
        full = np.zeros((d, d))
        for (i, j), v in zip(triangle(d), s.s2[k], strict=True):
            full[i, j] = full[j, i] = float(int(v)) / (unit * unit)
        s1 = np.array([float(int(v)) / unit for v in s.s1[k]])
        mu[k], sigma[k] = draw_cluster(float(s.n[k]), s1, full, model.sigma[k], model.mu[k], h, spec, it, k)
    pi = spec.draws(it, "pi").dirichlets(spec.alpha + np.array([[float(v) for v in s.n]]), "p")[0]
    return Model(pi, mu, sigma)


def save(m: Model) -> list:
    return [m.pi.tolist(), m.mu.tolist(), m.sigma.tolist()]


def load(s: list) -> Model:
    return Model(*map(np.array, s))


def trace_rows(model: Model, spec: Spec, it: int) -> list[tuple]:
    out = [(spec.chain, it, "pi", [k], float(v)) for k, v in enumerate(model.pi)]
    out += [(spec.chain, it, "mu", [k, i], float(v)) for k, row in enumerate(model.mu) for i, v in enumerate(row)]
    return out + [(spec.chain, it, "sigma", [k, i, j], float(model.sigma[k, i, j])) for k in range(spec.k) for i, j in triangle(spec.d)]


def flat_stats(table: DataFrame, d: int) -> DataFrame:
    """(k, i, j, v) from (k, n, s1, s2): i = j = 0 the count, j = 0 the sums, else sums of products."""
    at = triangle(d)
    cells = F.concat(
        F.array(F.struct(F.lit(0).alias("i"), F.lit(0).alias("j"), F.col("n").cast("long").alias("v"))),
        F.transform("s1", lambda v, i: F.struct((i + 1).alias("i"), F.lit(0).alias("j"), v.cast("long").alias("v"))),
        F.transform("s2", lambda v, p: F.struct(F.get(F.array(*[F.lit(a + 1) for a, _ in at]), p).alias("i"), F.get(F.array(*[F.lit(b + 1) for _, b in at]), p).alias("j"), v.cast("long").alias("v"))),
    )
    return table.select("k", F.explode(cells).alias("c")).select("k", "c.i", "c.j", "c.v")


def model_table(spark, model: Model) -> DataFrame:
    """One row: ``w``, the weights of all clusters, to be broadcast."""
    from pyspark.sql import types as T

    return spark.createDataFrame([([list(map(float, r)) for r in model.weights()],)], T.StructType([T.StructField("w", T.ArrayType(T.ArrayType(T.DoubleType())))]))


def params_frame(spark, model: Model) -> DataFrame:
    """(k, pi, mu, sigma as upper triangle) of a model."""
    up = triangle(model.mu.shape[1])
    rows = [(k, float(model.pi[k]), list(map(float, model.mu[k])), [float(model.sigma[k][i, j]) for i, j in up]) for k in range(len(model.pi))]
    return spark.createDataFrame(rows, "k int, pi double, mu array<double>, sigma array<double>")
