import hashlib
import math

import numpy as np
from pyspark.sql import functions as F

from chainframe.functions import rng
from chainframe.functions.rng import Draws, pick_cdf

N = 4000


def column(spark, c):
    return np.array([r[0] for r in spark.range(N).repartition(3).select(c.alias("v"), "id").orderBy("id").collect()])


def test_twins_agree(spark):
    ids = [str(i) for i in range(N)]
    k = F.col("id")
    for kind in ("md5", "xx", "counter"):
        d = Draws("t", 1, rng=kind)
        assert np.array_equal(column(spark, rng.uniform("t", 1, k, rng=kind)), d.uniforms(np.arange(N)))
        assert np.allclose(column(spark, rng.normal("t", 1, k, rng=kind)), d.normals(np.arange(N)), atol=1e-12)
        two = rng.normal("t", 1, k, F.pmod(k, F.lit(3)), "x", 5, rng=kind)
        assert np.allclose(column(spark, two), d.normals(np.arange(N), np.arange(N) % 3, "x", 5), atol=1e-12)
        shape = F.lit(0.3) + F.pmod(k, F.lit(7)).cast("double")
        assert np.allclose(column(spark, rng.gamma(shape, "t", 1, k, "g", rng=kind)), d.gammas(0.3 + np.arange(N) % 7, np.arange(N), "g"), rtol=1e-10)
    shapes = 0.3 + np.arange(N) % 7
    got = column(spark, rng.gamma(F.lit(0.3) + F.pmod(k, F.lit(7)).cast("double"), "t", 1, k))
    assert np.allclose(got, Draws("t", 1).gammas(shapes, ids), rtol=1e-10)
    mean = 0.5 + np.arange(N) % 5
    got = column(spark, rng.inv_gaussian(F.lit(0.5) + F.pmod(k, F.lit(5)).cast("double"), F.lit(1.5), "t", 1, k))
    assert np.allclose(got, Draws("t", 1).inv_gaussians(mean, 1.5, ids), rtol=1e-10)


def test_categorical_twin_and_distribution(spark):
    w = [1.0, 2.0, 3.0, 2.0]
    got = column(spark, rng.categorical_cdf(F.array(*map(F.lit, w)), "c", F.col("id")))
    u = Draws("c").uniforms([str(i) for i in range(N)])
    assert np.array_equal(got, pick_cdf(np.tile(w, (N, 1)), u))
    share = np.bincount(got, minlength=4) / N
    assert np.abs(share - np.array(w) / 8).max() < 0.03
    noisy = column(spark, rng.categorical_gumbel(F.array(*[F.ln(F.lit(x)) for x in w]), "g", F.col("id")))
    assert np.abs(np.bincount(noisy, minlength=4) / N - np.array(w) / 8).max() < 0.03


def test_moments_and_distance():
    d, ids = Draws("m"), [str(i) for i in range(20000)]
    z = np.sort(d.normals(ids))
    phi = np.array([0.5 * (1 + math.erf(x / math.sqrt(2))) for x in z])
    assert np.abs(phi - (np.arange(len(z)) + 0.5) / len(z)).max() < 1.63 / math.sqrt(len(z))  # Kolmogorov-Smirnov at 1 %
    for a in (0.3, 0.7, 1.0, 2.5, 9.0):
        g = d.gammas(np.full(20000, a), str(a), ids)
        assert abs(g.mean() - a) < 4 * math.sqrt(a / 20000) and abs(g.var() - a) < 0.12 * a + 0.03
    assert abs(d.inv_gaussians(np.full(20000, 1.7), 2.5, ids).mean() - 1.7) < 0.05
    psi = np.array([[2.0, 0.5], [0.5, 1.0]])
    mean = np.mean([d.inv_wishart(8.0, psi, i) for i in range(4000)], axis=0)
    assert np.abs(mean - psi / 5.0).max() < 0.03


def test_infinite_mean_of_inverse_gaussian():
    v = Draws("i").inv_gaussians(np.array([np.inf, 1.0]), 4.0, ["a", "b"])
    z = Draws("i").normals(["a"], "n")[0]
    assert v[0] == 4.0 / z**2 and np.isfinite(v).all()


def test_null_parts_do_not_collide(spark):
    df = spark.createDataFrame([(None, "a"), ("a", None)], "x string, y string")
    u = [r[0] for r in df.select(rng.uniform(F.col("x"), F.col("y"))).collect()]
    assert u[0] != u[1]


def test_many_digests_at_a_time_equal_one_by_one(monkeypatch):
    r, d = np.random.default_rng(1), Draws("lda", 7, 0, 1, "z")
    ids, at = r.integers(0, 10**6, 20000), r.integers(1, 20000, 20000)
    edges = np.array([0, 9, 10, 99, 100, 10**17, 10**18, (1 << 63) - 1] * 200)
    odd = [(np.arange(-3, 997), 1), (list(range(500)), "\u00e9"), ([str(i) for i in range(300)], np.arange(300)), (edges, edges, edges), (edges, "n", 0, "r"), (5, at.astype(np.int32)), (ids[:0], at[:0])]
    for parts in [(ids, at), *odd]:
        n = next(len(p) for p in parts if isinstance(p, (list, np.ndarray)))
        texts = ["|".join(["lda|7|0|1|z", *(str(p[k] if isinstance(p, (list, np.ndarray)) else p) for p in parts)]) for k in range(n)]
        want = [(int(hashlib.md5(t.encode()).hexdigest()[:13], 16) + 0.5) / 2**52 for t in texts]
        assert d.uniforms(*parts).tolist() == want
    calls = []
    monkeypatch.setattr(rng.hashlib, "md5", lambda b, f=hashlib.md5: calls.append(b) or f(b))
    d.uniforms(ids, at)
    assert len(calls) < 2000  # one by one only where few addresses have the same lengths
