"""Gibbs sampler of a hidden Markov model for token sequences (M3).

Positions of one parity are drawn in a sweep, those of the other are carried over; the neighbours of a drawn position are then constant,
so all documents and positions are drawn at once.  States are numbered from 0, words and positions from 1.  The
weight of a state is (left * emission) * right, multiplied in that order, and its running sum is taken in state order:
every style draws the same state to the bit.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from chainframe.functions.rng import DRIVER_CELLS, Draws, dirichlet_rows, pick_cdf, uniform
from chainframe.functions.vectors import ragged


@dataclass(frozen=True)
class Spec:
    k: int
    v: int
    alpha: float = 1.0
    beta: float = 1.0
    seed: int = 7
    chain: int = 0
    rng: str = "md5"

    def prefix(self, it: int, site: str) -> tuple:
        return ("hmm", self.seed, self.chain, it, site)

    def draws(self, it: int, site: str) -> Draws:
        return Draws(*self.prefix(it, site), rng=self.rng)


@dataclass
class Model:
    """Emissions (K x V), transitions (K x K), start (K); rows need not sum to 1."""

    emit: np.ndarray
    trans: np.ndarray
    start: np.ndarray


def fixed_model(k: int, v: int) -> Model:
    """Weights by a rule, in binary fractions, for one-step checks."""
    s, w = np.arange(k)[:, None], np.arange(1, v + 1)[None, :]
    return Model(((s * 7 + w * 13) % 11 + 1) / 16.0, ((s * 3 + np.arange(k)[None, :] * 5) % 7 + 1) / 8.0, ((np.arange(k) * 5) % 3 + 1) / 4.0)


def model_row(spark: SparkSession, m: Model) -> DataFrame:
    """One row of packed arrays: emissions by word, transitions by state before and by state after, start."""
    arr = lambda x: [float(v) for v in x.ravel()]
    fields = T.StructType([T.StructField(n, T.ArrayType(T.DoubleType())) for n in ("emit", "trans", "back", "start")])
    return spark.createDataFrame([(arr(m.emit.T), arr(m.trans), arr(m.trans.T), arr(m.start))], fields)


def init_states(docs: DataFrame, spec: Spec) -> DataFrame:
    """``docs`` (doc_id, words) with uniform random states."""
    p = spec.prefix(0, "y")
    return docs.select("doc_id", "words", F.transform("words", lambda _, i: F.floor(uniform(*p, F.col("doc_id"), i + 1, rng=spec.rng) * float(spec.k)).cast("int")).alias("states"))


def is_updated(pos: Column, it: int) -> Column:
    return F.pmod(pos, F.lit(2)) == it % 2


# --- numpy kernels ---------------------------------------------------------------------------------------------------


def flatten(words: list, states: list) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words, states, place in the document (from 1) and length, of all tokens of a block."""
    words = ragged(words)
    n = words.n
    pos = np.arange(1, n.sum() + 1) - np.repeat(np.cumsum(n) - n, n)
    return words.flat, ragged(states).flat, pos, np.repeat(n, n)


def step_block(ids: list, words: list, states: list, m: Model, spec: Spec, it: int) -> np.ndarray:
    """New states of all tokens of a block."""
    w, y, pos, n = flatten(words, states)
    at = np.flatnonzero(pos % 2 == it % 2)
    if not len(at):
        return y
    doc, draws, out = np.repeat(np.asarray(ids), ragged(words).n), spec.draws(it, "y"), y.copy()
    for a in range(0, len(at), 16384):  # weights of a run of tokens at a time
        s = at[a : a + 16384]
        left = np.where((pos[s] == 1)[:, None], m.start[None, :], m.trans[y[np.maximum(s - 1, 0)]])
        right = np.where((pos[s] == n[s])[:, None], 1.0, m.trans.T[y[np.minimum(s + 1, len(y) - 1)]])
        out[s] = pick_cdf(left * m.emit.T[w[s] - 1] * right, draws.uniforms(doc[s], pos[s]))
    return out


def count_block(words: list, states_flat: np.ndarray, spec: Spec) -> dict[str, np.ndarray]:
    """f (K x V), g (K), h (K x K) of a block."""
    w, _, pos, n = flatten(words, words)
    y = states_flat
    f = np.bincount(y * spec.v + w - 1, minlength=spec.k * spec.v).reshape(spec.k, spec.v)
    g = np.bincount(y[pos == 1], minlength=spec.k)
    inner = np.flatnonzero(pos < n)
    h = np.bincount(y[inner] * spec.k + y[inner + 1], minlength=spec.k * spec.k).reshape(spec.k, spec.k) if len(inner) else np.zeros((spec.k, spec.k), np.int64)
    return {"f": f, "g": g, "h": h}


def split(flat: np.ndarray, words: list) -> list[list[int]]:
    ends = np.cumsum([len(w) for w in words])
    return [part.tolist() for part in np.split(flat, ends[:-1])] if len(words) else []


# --- parameters ------------------------------------------------------------------------------------------------------


def collect_counts(counts: DataFrame, spec: Spec) -> dict[str, np.ndarray]:
    """From rows (kind, a, b, n): K (V + K + 1) numbers at most."""
    out = {"f": np.zeros((spec.k, spec.v)), "g": np.zeros(spec.k), "h": np.zeros((spec.k, spec.k))}
    for r in counts.collect():
        if r["kind"] == "f":
            out["f"][r["a"], r["b"] - 1] = r["n"]
        elif r["kind"] == "g":
            out["g"][r["a"]] = r["n"]
        else:
            out["h"][r["a"], r["b"]] = r["n"]
    return out


def next_params(counts: DataFrame, spec: Spec, it: int) -> Model:
    """Parameters from the table of counts (kind, a, b, n); a large emission table is drawn on the executors."""
    if spec.k * spec.v <= DRIVER_CELLS:
        return draw_params(collect_counts(counts, spec), spec, it)
    counts = counts.persist()
    small = collect_counts(counts.where("kind <> 'f'"), spec)
    dr = spec.draws(it, "p")
    emit = dirichlet_rows(counts.where("kind = 'f'").select(F.col("a").alias("r"), (F.col("b") - 1).alias("c"), "n"), spec.k, spec.v, spec.beta, dr, "emit")
    counts.unpersist()
    return Model(emit, dr.dirichlets(spec.alpha + small["h"], "trans"), dr.dirichlets(spec.alpha + small["g"][None, :], "start")[0])


def draw_params(c: dict[str, np.ndarray], spec: Spec, it: int) -> Model:
    dr = spec.draws(it, "p")
    return Model(dr.dirichlets(spec.beta + c["f"], "emit"), dr.dirichlets(spec.alpha + c["h"], "trans"), dr.dirichlets(spec.alpha + c["g"][None, :], "start")[0])


def trace_rows(m: Model, spec: Spec, it: int) -> list[tuple]:
    return [(spec.chain, it, "start", [s], float(v)) for s, v in enumerate(m.start)] + [(spec.chain, it, "trans", [s, t], float(m.trans[s, t])) for s in range(spec.k) for t in range(spec.k)]
