"""Gibbs sampler of latent Dirichlet allocation, not collapsed (M4).

Given topic weights of documents and word weights of topics, the topic of a token depends on that token only, and it enters through counts.
Per document the topics are drawn, counted and the new topic weights drawn in the same row; only the counts of (topic, word)
leave it.  Topics are numbered from 0, words and positions from 1; the weight is theta * phi.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chainframe.functions.rng import DRIVER_CELLS, Draws, dirichlet, dirichlet_rows, pick_cdf
from chainframe.functions.vectors import ragged


@dataclass(frozen=True)
class Spec:
    t: int
    v: int
    alpha: float = 1.0
    beta: float = 1.0
    seed: int = 7
    chain: int = 0
    rng: str = "md5"

    def prefix(self, it: int, site: str) -> tuple:
        return ("lda", self.seed, self.chain, it, site)

    def draws(self, it: int, site: str) -> Draws:
        return Draws(*self.prefix(it, site), rng=self.rng)


def fixed_phi(t: int, v: int) -> np.ndarray:
    """Word weights by a rule, in binary fractions."""
    a, w = np.arange(t)[:, None], np.arange(1, v + 1)[None, :]
    return ((a * 11 + w * 7) % 13 + 1) / 16.0


def fixed_theta(doc_id: Column, t: int) -> Column:
    """Topic weights of a document by a rule, in binary fractions."""
    return F.transform(F.sequence(F.lit(0), F.lit(t - 1)), lambda k: ((F.pmod(doc_id * 5 + k * 3, F.lit(9)) + 1) / 16.0).cast("double"))


def init_theta(docs: DataFrame, spec: Spec) -> DataFrame:
    """``docs`` with topic weights from the prior."""
    return docs.withColumn("theta", dirichlet(F.array_repeat(F.lit(spec.alpha), spec.t), *spec.prefix(0, "theta"), F.col("doc_id"), rng=spec.rng))


def init_phi(spec: Spec) -> np.ndarray:
    return spec.draws(0, "phi").dirichlets(np.full((spec.t, spec.v), spec.beta), "phi")


def phi_row(spark: SparkSession, phi: np.ndarray) -> DataFrame:
    """One row: the word weights packed by word."""
    return spark.createDataFrame([([float(x) for x in phi.T.ravel()],)], "phi array<double>")


# --- numpy kernels ---------------------------------------------------------------------------------------------------


def token_keys(ids: list, n) -> tuple[np.ndarray, np.ndarray]:
    """Document and position (from 1) of every token of documents of these lengths."""
    n = np.asarray(n, np.int64)
    return np.repeat(np.asarray(ids), n), np.arange(1, n.sum() + 1) - np.repeat(np.cumsum(n) - n, n)


def topics_block(ids: list, words: list, theta: np.ndarray, phi: np.ndarray, spec: Spec, it: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Topics of all tokens of a block, their words and the row of their document."""
    words = ragged(words)
    w, n = words.flat, words.n
    doc = np.repeat(np.arange(len(ids)), n)
    if not len(w):
        return w, w, doc
    keys, draws, z, by_word = token_keys(ids, n), spec.draws(it, "z"), np.empty(len(w), np.int64), np.ascontiguousarray(phi.T)
    for a in range(0, len(w), 16384):  # weights of a run of tokens at a time
        s = slice(a, a + 16384)
        z[s] = pick_cdf(theta[doc[s]] * by_word[w[s] - 1], draws.uniforms(*[k[s] for k in keys]))
    return z, w, doc


def theta_block(ids: list, z: np.ndarray, doc: np.ndarray, spec: Spec, it: int) -> np.ndarray:
    f = np.bincount(doc * spec.t + z, minlength=len(ids) * spec.t).reshape(len(ids), spec.t)
    g = spec.draws(it, "theta").gammas((spec.alpha + f).ravel(), np.repeat(np.asarray(ids), spec.t), np.tile(np.arange(spec.t), len(ids))).reshape(f.shape)
    return g / np.cumsum(g, axis=1)[:, -1:]


def collect_g(counts: DataFrame, spec: Spec) -> np.ndarray:
    """(t, word, n) rows, T x V at most, as a matrix."""
    out = np.zeros((spec.t, spec.v))
    for r in counts.collect():
        out[r["t"], r["word"] - 1] = r["n"]
    return out


def draw_phi(g: np.ndarray, spec: Spec, it: int) -> np.ndarray:
    return spec.draws(it, "phi").dirichlets(spec.beta + g, "phi")


def next_phi(counts: DataFrame, spec: Spec, it: int) -> np.ndarray:
    """Word weights from the counts (t, word, n); a large table is drawn topic by topic on the executors."""
    if spec.t * spec.v <= DRIVER_CELLS:
        return draw_phi(collect_g(counts, spec), spec, it)
    return dirichlet_rows(counts.select(F.col("t").alias("r"), (F.col("word") - 1).alias("c"), "n"), spec.t, spec.v, spec.beta, spec.draws(it, "phi"), "phi")


def draw_phi_table(counts: DataFrame, spec: Spec, it: int) -> DataFrame:
    """(t, word, p): the same draw as a distributed table, for dictionaries beyond the driver: a gamma per cell, normalized by topic."""
    from pyspark.sql import Window as W

    from chainframe.functions.rng import gamma

    grid = counts.sparkSession.range(spec.t * spec.v).select(F.floor(F.col("id") / spec.v).cast("int").alias("t"), (F.pmod("id", F.lit(spec.v)) + 1).cast("int").alias("word"))
    cells = grid.join(counts, ["t", "word"], "left").withColumn("g", gamma(F.coalesce("n", F.lit(0)) + spec.beta, *spec.prefix(it, "phi"), "phi", F.col("t"), F.col("word") - 1, rng=spec.rng))
    return cells.select("t", "word", (F.col("g") / F.sum("g").over(W.partitionBy("t"))).alias("p"))


def top_words(phi: DataFrame, m: int) -> DataFrame:
    """(t, rank, word): the ``m`` words of largest weight of each topic."""
    from pyspark.sql import Window as W

    return phi.withColumn("rank", F.row_number().over(W.partitionBy("t").orderBy(F.desc("p"), "word"))).where(F.col("rank") <= m).select("t", "rank", "word")


def log_likelihood_block(words: list, theta: np.ndarray, phi: np.ndarray) -> tuple[float, int]:
    """Sum of the log likelihood of tokens, and their number."""
    total, n = 0.0, 0
    for w, th in zip(words, theta, strict=True):
        if len(w):
            total += float(np.log(th @ phi[:, np.array(w) - 1]).sum())
            n += len(w)
    return total, n


def collapsed_block(ids: list, words: list, z: list | None, g: np.ndarray | None, spec: Spec, it: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """New topics of all tokens of a block under frozen counts ``g``, their words and lengths of documents; without ``g``, the start."""
    n = np.array([len(w) for w in words], np.int64)
    w = np.fromiter((v for row in words for v in row), np.int64, n.sum())
    u = spec.draws(it, "zs").uniforms(*token_keys(ids, n))
    if g is None:
        return (u * spec.t).astype(np.int64), w, n
    old = np.fromiter((v for row in z for v in row), np.int64, len(w))
    doc, total, new = np.repeat(np.arange(len(n)), n), g.sum(1), np.empty(len(w), np.int64)
    f = np.bincount(doc * spec.t + old, minlength=len(n) * spec.t).reshape(len(n), spec.t)
    for a in range(0, len(w), 16384):  # weights of a run of tokens at a time
        s = slice(a, a + 16384)
        own = np.eye(spec.t)[old[s]]
        new[s] = pick_cdf((spec.alpha + f[doc[s]] - own) * (spec.beta + g[:, w[s] - 1].T - own) / (spec.beta * spec.v + total[None, :] - own), u[s])
    return new, w, n


def fit_collapsed_stale(docs: list[tuple[int, list[int]]], spec: Spec, n_iter: int) -> np.ndarray:
    """Collapsed sampler with counts frozen during a sweep: the common parallel short cut.  Not exact as a chain.

    The plain version over a list, with which tests compare ``fits.fit_lda_collapsed_stale``.
    """
    z = {i: (spec.draws(0, "zs").uniforms(i, np.arange(1, len(w) + 1)) * spec.t).astype(int) if w else np.empty(0, int) for i, w in docs}
    for it in range(1, n_iter + 1):
        g = np.zeros((spec.t, spec.v))
        for i, w in docs:
            np.add.at(g, (z[i], np.array(w, int) - 1), 1)
        total = g.sum(1)
        for i, w in docs:
            if not w:
                continue
            a = np.array(w) - 1
            f = np.bincount(z[i], minlength=spec.t)[None, :] - np.eye(spec.t)[z[i]]
            own = np.eye(spec.t)[z[i]]
            weights = (spec.alpha + f) * (spec.beta + g[:, a].T - own) / (spec.beta * spec.v + total[None, :] - own)
            z[i] = pick_cdf(weights, spec.draws(it, "zs").uniforms(i, np.arange(1, len(w) + 1)))
    return g
