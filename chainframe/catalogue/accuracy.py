"""Queries of accuracy measures on planted data, of chains at the published model sizes, and of measures over several chains."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from chainframe.catalogue.corpora import V, encoded
from chainframe.catalogue.registry import query
from chainframe.functions.vectors import blocks_for
from chainframe.models import blasso, gmm, hmm, lda
from chainframe.operators import baselines, linalg
from chainframe.plans import fits, metrics
from chainframe.sources import corpus, synth, versioned
from chainframe.sources.tables import load, points, regression4, user_sequences


def planted_points(spark, d, k: int, dims: int):
    """Planted points of all lines, with whole-number keys for the counter generator."""
    return synth.planted_mixture(synth.line_ids(spark, d).select(F.xxhash64("id").alias("id")), k, dims, rng_kind="counter")


@query("accuracy_ari")
def ari(spark, d):
    """Agreement of drawn and planted clusters after five sweeps from k-means centres, in hundredths."""
    p = planted_points(spark, d, 3, 4).persist()
    spec = gmm.Spec(3, 4, bits=synth.PLANT_BITS, rng="counter")
    h, unit, best = gmm.hyper(p, spec), float(1 << spec.bits), None
    for start in range(3):  # several starts, the likeliest counts
        model = gmm.Model(np.full(3, 1 / 3), np.array(baselines.kmeans(p, 3, 5, seed=start)) / unit, np.array([np.eye(4)] * 3))
        for i in range(1, 3):
            model = gmm.draw_params(gmm.collect_stats(fits.gmm_stats("dataflow", p, model, spec, i, "arrow"), spec), model, h, spec, i)
        found = (metrics.mixture_log_likelihood(p, model, spec.bits).first()["log_likelihood"], start, model)
        best = found if best is None or found[:2] > best[:2] else best
    from chainframe.styles import dataflow

    value = metrics.adjusted_rand(dataflow.gmm_assign(p, best[2], spec, 9, "arrow"), "k", "true_k")
    p.unpersist()
    return spark.createDataFrame([("adjusted_rand", int(round(value * 100)))], "measure string, hundredths int")


@query("accuracy_coverage")
def coverage(spark, d):
    """Share of planted coefficients within the central nine tenths of their draws, in hundredths."""
    design = synth.planted_regression(regression4(spark, d).select("id", "q", "r"), {0: 3, 2: -2}, noise=2.0)
    data, spec = linalg.regression_data(design, 4, center_x=True), blasso.Spec(4)
    m, rows = blasso.init(data, spec), []
    for i in range(1, 151):
        m = blasso.sweep(data, m, spec, i)
        rows += [r for r in blasso.trace_rows(m, spec, i) if i > 50 and r[2] == "beta"]
    trace = spark.createDataFrame(rows, "chain int, iter int, param string, idx array<int>, value double")
    truth = spark.createDataFrame([("beta", [j], v) for j, v in enumerate((3.0, 0.0, -2.0, 0.0))], "param string, idx array<int>, value double")
    return spark.createDataFrame([("coverage", int(round(100 * metrics.coverage(trace, truth))))], "measure string, hundredths int")


@query("accuracy_rmse")
def rmse(spark, d):
    """Error of filled cells over that of column means, for censored embeddings in ten dimensions, in hundredths."""
    hidden = synth.censor(points(spark, d, 10)).persist()
    r = fits.fit_impute(hidden.select("id", "q"), gmm.Spec(3, 10, rng="counter"), "superblock", n_iter=3)
    truth = hidden.select("id", "truth")
    own = metrics.imputation_rmse(r.state[0], truth, 20)
    mean = metrics.imputation_rmse(baselines.column_mean_imputation(hidden), truth, 20)
    hidden.unpersist()
    return spark.createDataFrame([("rmse_ratio", int(round(100 * own / mean)))], "measure string, hundredths int")


@query("accuracy_perplexity")
def perplexity(spark, d):
    """Perplexity of the documents under topics at the published size (100 topics, 10,000 words) after two sweeps."""
    r = fits.fit_lda(encoded(spark, d), lda.Spec(100, V, rng="counter"), "superblock", n_iter=2)
    ll, n = metrics.topics_log_likelihood(r.state[0], r.state[1])
    return spark.createDataFrame([(n, int(round(metrics.perplexity(ll, n))))], "tokens long, perplexity int")


def pairs(spark, d, m: int):
    """Spliced documents of two pieces of 105 words, the reference's way to a corpus of any size."""
    parts = corpus.pieces(encoded(spark, d)).persist()
    return corpus.splice_pairs(parts, m, parts.count()).select("doc_id", "words")


@query("hmm_pairs_block")
def hmm_pairs(spark, d):
    """A chain of 20 states over 10,000 words on 2,000 spliced documents: two sweeps of super-blocks, start weights in 10^-6."""
    r = fits.fit_hmm(pairs(spark, d, 2000), hmm.Spec(20, V, rng="counter"), "superblock", n_iter=2)
    return r.trace(spark).where("param = 'start'").select("iter", F.get("idx", F.lit(0)).alias("state"), F.round(F.col("value") * 1e6).cast("long").alias("p"))


@query("gmm_planted100_superblock")
def gmm100(spark, d):
    """The 100-dimensional workload on planted points of all customers: one sweep of super-blocks."""
    ids = load(spark, d, "customer").select(F.col("c_custkey").alias("id"))
    n = ids.count()
    ids = ids.repartition(blocks_for(n, 100 * n), "id")  # narrow keys in few files become many wide points
    p = synth.planted_mixture(ids, 10, 100, rng_kind="counter").select("id", "q")
    r = fits.fit_gmm(p, gmm.Spec(10, 100, bits=synth.PLANT_BITS, rng="counter"), "superblock", n_iter=1)
    return r.trace(spark).where("param = 'pi'").select(F.get("idx", F.lit(0)).alias("k"), F.round(F.col("value") * 1e6).cast("long").alias("pi"))


_PRODUCT = """with d as (
  select floor(l_quantity + 0.5::double)::bigint as x1, floor(l_discount * 100.0::double + 0.5::double)::bigint as x2, floor(l_tax * 100.0::double + 0.5::double)::bigint as x3, floor(o_totalprice * 0.001::double + 0.5::double)::bigint as x4
  from lineitem join orders on l_orderkey = o_orderkey), f as (select *, 3 * x1 - x2 + 2 * x3 + 5 * x4 as f from d)
""" + " union all ".join(f"select {j}::int as i, sum(x{j} * f)::bigint as v from f" for j in range(1, 5))


@query("gram_product", _PRODUCT)
def gram_product(spark, d):
    """X'(X v) by one pass over blocks: what conjugate gradients ask for where the Gram matrix is too large to hold."""
    out = linalg.gram_product(regression4(spark, d), np.array([3.0, -1.0, 2.0, 5.0]))
    return spark.createDataFrame([(j + 1, int(round(v))) for j, v in enumerate(out)], "i int, v long")


@query("measure_speedups")
def speedups(spark, d):
    """Speed-up of each style's block form over its plain form for one mixture sweep (times differ from run to run)."""
    p, rows = points(spark, d, 10).persist(), []
    for style in ("dataflow", "relational", "pullgraph", "pushgraph"):
        for form in ("point", "block"):
            rows.append((style, form, fits.fit_gmm(p, gmm.Spec(5, 10, rng="counter"), style, granularity=form, n_iter=1).seconds(1)[1]))
    p.unpersist()
    return metrics.ratio_table(spark.createDataFrame(rows, "workload string, name string, seconds double"), "block", "point")


@query("measure_observed_rows", "select 'events' as name, count(*)::bigint as n from events")
def observed(spark, d):
    """Rows that pass an action, observed while it runs."""
    n, _ = metrics.observed_rows(load(spark, d, "events"))
    return spark.createDataFrame([("events", int(n))], "name string, n long")


@query("trace_store")
def trace_store(spark, d):
    """A trace written by sweep and read again without its first two sweeps, every second of the rest: rows by sweep."""
    trace = fits.fit_blasso(regression4(spark, d), blasso.Spec(4), "superblock", "gram", n_iter=8).trace(spark)
    path = f"{versioned.state_dir(spark)}/trace-{spark.sparkContext.applicationId}-{np.random.default_rng().integers(1 << 62)}"
    versioned.write_trace(trace, path)
    return versioned.read_trace(spark, path, burn=2, thin=2).groupBy("iter").agg(F.count(F.lit(1)).alias("n"))


@query("hmm_users_recovery")
def recovery(spark, d):
    """Share of positions whose drawn state is the planted one, best of the relabellings, on chains planted over the users' lengths, in hundredths."""
    from itertools import permutations

    planted = synth.planted_chain(user_sequences(spark, d)).persist()
    spec = hmm.Spec(3, 12, rng="counter", beta=0.2)
    df = fits.fit_hmm(planted.select("doc_id", "words"), spec, "superblock", n_iter=20).state[0]
    drawn = df.where("kind = 'y'").select("doc_id", "states") if "kind" in df.columns else df.select("doc_id", "states")
    both = drawn.join(planted.select("doc_id", F.col("states").alias("true")), "doc_id").select(F.explode(F.arrays_zip("states", "true")).alias("x"))
    table = {(r["s"], r["t"]): r["n"] for r in both.groupBy(F.col("x.states").alias("s"), F.col("x.true").alias("t")).agg(F.count(F.lit(1)).alias("n")).collect()}  # K x K rows
    planted.unpersist()
    best = max(sum(table.get((s, t), 0) for s, t in enumerate(p)) for p in permutations(range(3)))
    return spark.createDataFrame([("states", int(round(100 * best / max(1, sum(table.values())))))], "measure string, hundredths int")
