import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from chainframe.functions.rng import Draws
from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.operators import baselines, linalg
from chainframe.plans import fits, metrics
from chainframe.sources import corpus, synth, tables
from chainframe.styles import dataflow, pullgraph, pushgraph, relational, superblock


PLATFORMS = (dataflow, relational, pullgraph, pushgraph)


def stats_of(table, spec):
    s = gmm.collect_stats(table, spec)
    return s.n.tolist(), s.s1.tolist(), s.s2.tolist()


def counts_of(df):
    return sorted(map(tuple, df.select("kind", "a", "b", "n").collect()))


def test_mixture_sweep_is_equal_in_all_styles_and_partitions(spark, sf):
    spec, m = gmm.Spec(4, 3), gmm.fixed_model(4, 3)
    p = tables.points(spark, sf, 3).persist()
    first = stats_of(dataflow.gmm_sweep(p, m, spec, 1, "native"), spec)
    for table in (
        dataflow.gmm_sweep(p, m, spec, 1, "arrow"), dataflow.gmm_sweep(p, m, spec, 1, "python"), relational.gmm_sweep(p, m, spec, 1), pullgraph.gmm_sweep(p, m, spec, 1),
        pushgraph.gmm_sweep(p, m, spec, 1), pushgraph.gmm_sweep(p, m, spec, 1, combiner=False), superblock.gmm_sweep(superblock.pack(p, 3), m, spec, 1), superblock.gmm_sweep(p, m, spec, 1, "arrow"),
        *[s.gmm_sweep_blocks(superblock.pack(p, 3), m, spec, 1) for s in PLATFORMS], pullgraph.gmm_sweep_stale(p, [m, m], spec, 1, 1), dataflow.gmm_sweep(p.repartition(8), m, spec, 1), dataflow.gmm_sweep(p.orderBy(F.rand(1)).coalesce(1), m, spec, 1),
    ):
        assert stats_of(table, spec) == first
    protocol = pushgraph.gmm_protocol(p, m, spec, 1)
    assert protocol["triples"].count() == 4 and sorted((r["k"], r["n"]) for r in protocol["counts"].collect()) == [(k, n) for k, n in enumerate(first[0]) if n]


def test_statistics_are_exact_or_refused(spark):
    r = random.Random(5)
    rows = [(i, [r.randrange(-(1 << 40), 1 << 40), r.choice([-1, 1]) * ((1 << 40) - 1), r.randrange(-5, 5)]) for i in range(3000)]
    p = spark.createDataFrame(rows, "id long, q array<long>").repartition(3).persist()
    spec, m = gmm.Spec(2, 3, bits=38, wide=True), gmm.fixed_model(2, 3)
    member = {x["id"]: x["k"] for x in dataflow.gmm_assign(p, m, spec, 1).collect()}
    want = ([0, 0], [[0] * 3 for _ in range(2)], [[0] * 6 for _ in range(2)])
    for i, q in rows:
        k = member[i]
        want[0][k] += 1
        for a in range(3):
            want[1][k][a] += q[a]
        for at, (a, b) in enumerate(gmm.triangle(3)):
            want[2][k][at] += q[a] * q[b]
    assert max(abs(v) for row in want[2] for v in row) > 1 << 80
    blocks = superblock.pack(p, 4)
    for table in (
        dataflow.gmm_sweep(p, m, spec, 1), dataflow.gmm_sweep(p, m, spec, 1, "arrow"), relational.gmm_sweep(p, m, spec, 1), pullgraph.gmm_sweep(p, m, spec, 1), pushgraph.gmm_sweep(p, m, spec, 1),
        superblock.gmm_sweep(blocks, m, spec, 1), superblock.gmm_sweep(p, m, spec, 1, "arrow"), *[s.gmm_sweep_blocks(blocks, m, spec, 1) for s in PLATFORMS],
    ):
        assert stats_of(table, spec) == want
    narrow = gmm.Spec(2, 3, bits=38)
    with pytest.raises(ValueError):
        fits.fit_gmm(p, narrow, n_iter=1)
    with pytest.raises(Exception, match="(?i)overflow|63 bits"):
        superblock.gmm_sweep(blocks, m, narrow, 1).collect()
    assert fits.fit_gmm(p, spec, "superblock", n_iter=1).state.mu.shape == (2, 3)
    # ten million rows of one value, and every value of one size
    big = np.full((10_000, 2), (1 << 40) - 1, np.int64)
    s = gmm.block_stats(big, np.zeros(len(big), int), 1)
    assert s.s2[0].tolist() == [10_000 * ((1 << 40) - 1) ** 2] * 3 and s.s1[0].tolist() == [10_000 * ((1 << 40) - 1)] * 2
    x = np.array([[r.randrange(-(1 << 62), 1 << 62), r.randrange(-(1 << 31), 1 << 31)] for _ in range(5000)], np.int64)
    assert (gmm.exact_products(x) == np.array([[sum(int(u[a]) * int(u[b]) for u in x) for b in range(2)] for a in range(2)], object)).all()


@pytest.mark.parametrize("style", fits.STYLES[1:])
def test_chains_are_equal_in_all_styles(spark, sf, style):
    p = tables.points(spark, sf, 2).where("id < 120").persist()
    spec = gmm.Spec(2, 2)
    run = lambda s: fits.fit_gmm(p, spec, s, n_iter=2).state
    a, b = run("dataflow"), run(style)
    assert np.allclose(a.mu, b.mu, atol=1e-12) and np.allclose(a.sigma, b.sigma, atol=1e-12) and np.allclose(a.pi, b.pi)


def test_empty_cluster_draws_from_its_prior():
    spec = gmm.Spec(2, 2)
    h = gmm.Hyper(10, np.zeros(2), np.ones(2))
    s = gmm.Stats(np.array([5, 0], object), np.zeros((2, 2), object), np.zeros((2, 3), object))
    m = gmm.draw_params(s, gmm.fixed_model(2, 2), h, spec, 1)
    assert m.mu.shape == (2, 2) and np.isfinite(m.sigma).all() and abs(m.pi.sum() - 1) < 1e-12


def test_one_dimension_one_cluster(spark, sf):
    r = fits.fit_gmm(tables.balances(spark, sf), gmm.Spec(1, 1, bits=7), n_iter=2)
    x = np.array([row["c_acctbal"] for row in tables.load(spark, sf, "customer").collect()]) * 100 / 128
    assert abs(r.state.mu[0, 0] - x.mean()) < 5 * x.std() / np.sqrt(len(x))  # a draw about the mean, not the mean


def test_planted_mixture_is_recovered(spark, sf):
    m = synth.planted_mixture(synth.line_ids(spark, sf).limit(2000), k=3, d=4).persist()
    spec = gmm.Spec(3, 4, bits=synth.PLANT_BITS, rng="xx")
    h = gmm.hyper(m, spec)
    unit, fits_of = float(1 << spec.bits), []
    for start in range(4):  # several starts, the likeliest counts
        model = gmm.Model(np.full(3, 1 / 3), np.array(baselines.kmeans(m, 3, 8, seed=start)) / unit, np.array([np.eye(4)] * 3))
        for i in range(1, 4):
            model = gmm.draw_params(gmm.collect_stats(dataflow.gmm_sweep(m, model, spec, i, "arrow"), spec), model, h, spec, i)
        fits_of.append((metrics.mixture_log_likelihood(m, model, spec.bits).first()["log_likelihood"], start, model))
    model = max(fits_of, key=lambda f: f[:2])[2]
    found = dataflow.gmm_assign(m, model, spec, 9, "arrow")
    truth = np.array([[float(synth_mean(spark, k, i)) for i in range(4)] for k in range(3)])
    assert metrics.adjusted_rand(found, "k", "true_k") >= 0.95 or len({tuple(t) for t in truth}) < 3
    assert metrics.match_means(model.mu, truth) < 0.5


def synth_mean(spark, k, i):
    return spark.range(1).select(synth.planted_mean(k, i)).first()[0]


def test_gram_five_ways_and_sums_of_squares(spark, sf):
    d = tables.regression4(spark, sf).persist()
    rows = [(np.array(r["q"], object), r["r"]) for r in d.collect()]
    want = sorted((i + 1, j + 1, int(sum(q[i] * q[j] for q, _ in rows))) for i in range(4) for j in range(i, 4))
    for method in linalg.GRAMS:
        assert sorted(map(tuple, linalg.gram(d, 4, method).collect())) == want
    assert sorted(map(tuple, linalg.gram_blocked(d, 4, two_level=3).collect())) == want
    data = linalg.regression_data(d, 4)
    beta = np.array([1.0, -2.0, 0.5, 0.01])
    direct = sum((r - data.mean - float(q @ beta)) ** 2 for q, r in rows)
    for style in (dataflow, relational, pullgraph, pushgraph, superblock):
        assert np.isclose(style.blasso_sse(d, data, beta).first()["sse"], direct, rtol=1e-9)
    packed = superblock.pack_design(d, 5).persist()
    for style in PLATFORMS:
        assert np.isclose(style.blasso_sse_blocks(packed, data, beta).first()["sse"], direct, rtol=1e-9)
    assert np.isclose(dataflow.blasso_sse(d, data, beta, "python").first()["sse"], direct, rtol=1e-9)
    y = pullgraph.centred(d).agg(F.avg("y").alias("m"), F.sum(F.col("y") * F.col("y")).alias("s")).first()
    assert abs(y["m"]) < 1e-6 and np.isclose(y["s"], data.yty, rtol=1e-9)
    assert np.isclose(blasso.sse_gram(data, beta), direct, rtol=1e-9)
    a = data.gram + np.eye(4)
    b = np.ones(4)
    assert np.allclose(linalg.conjugate_draw(lambda v: a @ v, data.xty, b), np.linalg.solve(a, data.xty + b), rtol=1e-6)


def test_lasso_recovers_planted_and_shrinks_null(spark, sf):
    d = tables.regression4(spark, sf)
    planted = synth.planted_regression(d, {0: 3, 2: -2}, noise=2.0).persist()
    betas = []
    data = linalg.regression_data(planted, 4, center_x=True)
    spec = blasso.Spec(4)
    m = blasso.init(data, spec)
    for i in range(1, 200):
        m = blasso.sweep(data, m, spec, i)
        betas.append(m.beta)
    mean, sd = np.mean(betas[50:], axis=0), np.std(betas[50:], axis=0)
    assert np.abs(mean - [3, 0, -2, 0]).max() < 0.1 and (np.abs(mean[[1, 3]]) < 4 * sd[[1, 3]] + 0.02).all()
    null = linalg.regression_data(d, 4)
    m = blasso.init(null, spec)
    assert np.abs(baselines.ols(null)).max() < 100
    zero = blasso.draw_inv_tau2(blasso.Model(np.zeros(4), 1.0, np.ones(4)), spec, 1)
    assert np.isfinite(zero).all() and (zero > 0).all()


def docs_of(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, words array<int>")


def test_hmm_step_is_equal_in_all_styles(spark, sf):
    base = tables.load(spark, sf, "documents").where("doc_id < 40")
    docs = corpus.encode(base, corpus.vocabulary(base, 40)).union(docs_of(spark, [(1000, []), (1001, [3]), (1002, [1, 2]), (1003, [5, 4, 3])]))
    spec, m = hmm.Spec(3, 40), hmm.fixed_model(3, 40)
    s = hmm.init_states(docs, spec).persist()
    t = dataflow.hmm_tokens(s).persist()
    for it in (1, 2):
        want = counts_of(dataflow.hmm_counts(dataflow.hmm_step(s, m, spec, it)))
        assert counts_of(dataflow.hmm_counts(dataflow.hmm_step(s, m, spec, it, "arrow"))) == want
        assert counts_of(dataflow.hmm_counts_word(dataflow.hmm_step_word(t, m, spec, it))) == want
        assert counts_of(superblock.hmm_step(s.repartition(3), m, spec, it)[1]) == want
        for how in ("stored", "arith", "window"):
            assert counts_of(dataflow.hmm_counts_word(relational.hmm_step(t, m, spec, it, how))) == want
        assert counts_of(dataflow.hmm_counts(pullgraph.hmm_step(s, m, spec, it))) == want
        assert counts_of(pullgraph.hmm_counts(pullgraph.hmm_step(s, m, spec, it), spec)) == want
        assert counts_of(dataflow.hmm_counts(dataflow.hmm_step(s, m, spec, it, "python"))) == want
        assert counts_of(relational.hmm_counts(relational.hmm_step_docs(t, m, spec, it))) == want
        assert counts_of(pushgraph.hmm_counts_docs(pushgraph.hmm_step_docs(s, m, spec, it), spec)) == want
        for style in PLATFORMS:
            assert counts_of(style.hmm_counts_blocks(style.hmm_step_blocks(superblock.pack_docs(s, 3), m, spec, it))) == want
        assert counts_of(pushgraph.hmm_counts(pushgraph.hmm_step(t, m, spec, it), combiner=False)) == want


def test_hmm_sampler_meets_enumerated_posterior():
    words, spec = [1, 2, 3, 1, 2, 3], hmm.Spec(2, 3, rng="xx")
    m = hmm.Model(np.array([[0.7, 0.2, 0.1], [0.1, 0.3, 0.6]]), np.array([[0.8, 0.2], [0.3, 0.7]]), np.array([0.6, 0.4]))
    want = metrics.exact_states(words, m.emit, m.trans, m.start)
    n = 400  # chains side by side, as documents
    y = np.zeros((n, 6), int).tolist()
    seen = np.zeros((6, 2))
    for it in range(1, 61):
        flat = hmm.step_block(list(range(n)), [words] * n, y, m, spec, it)
        y = flat.reshape(n, 6).tolist()
        if it > 10:
            seen += np.array([np.bincount(np.array(y)[:, p], minlength=2) for p in range(6)])
    assert np.abs(seen / seen.sum(1, keepdims=True) - want).max() < 0.03


def test_lda_topics_are_equal_in_all_styles(spark, sf):
    base = tables.load(spark, sf, "documents").where("doc_id < 40")
    docs = corpus.encode(base, corpus.vocabulary(base, 40)).union(docs_of(spark, [(1000, []), (1001, [3])]))
    spec, phi = lda.Spec(4, 40), lda.fixed_phi(4, 40)
    w = docs.withColumn("theta", lda.fixed_theta(F.col("doc_id"), 4)).persist()
    tokens = w.select("doc_id", F.posexplode("words").alias("p", "word")).select("doc_id", (F.col("p") + 1).alias("pos"), "word")
    rows = lambda df: sorted(map(tuple, df.select("t", "word", "n").collect()))
    pairs = lambda z: rows(z.groupBy(F.col("z").alias("t"), F.col("word").cast("int").alias("word")).agg(F.count(F.lit(1)).alias("n")))
    want = rows(dataflow.lda_counts_g(dataflow.lda_topics(w, phi, spec, 1)))
    tagged = superblock.lda_step(w, phi, spec, 1).persist()
    assert rows(superblock.lda_counts_g(tagged)) == want
    assert pairs(dataflow.lda_topics_word(tokens, w, phi, spec, 1)) == want
    assert pairs(relational.lda_topics(tokens, w.select("doc_id", F.posexplode("theta").alias("t", "p")), phi, spec, 1)) == want
    assert rows(dataflow.lda_counts_g(pullgraph.lda_topics(w, phi, spec, 1))) == want
    assert rows(pullgraph.lda_counts_g(pullgraph.lda_topics(w, phi, spec, 1))) == want
    assert rows(dataflow.lda_counts_g(dataflow.lda_topics(w, phi, spec, 1, "python"))) == want
    assert rows(pushgraph.lda_counts_g(pushgraph.lda_step_docs(w, phi, spec, 1), spec)) == want
    z = pushgraph.lda_topics_word(tokens, w, phi, spec, 1).persist()
    assert rows(pushgraph.lda_counts_word(z, spec)) == want
    zd = relational.lda_topics_docs(tokens, w.select("doc_id", F.posexplode("theta").alias("t", "p")), phi, spec, 1).persist()
    assert rows(relational.lda_counts_g(zd)) == want
    moved = [s.lda_step_blocks(superblock.pack_docs(w, 3), phi, spec, 1).persist() for s in PLATFORMS]
    for style, b in zip(PLATFORMS, moved, strict=True):
        assert rows(style.lda_counts_blocks(b, spec) if style is pushgraph else style.lda_counts_blocks(b)) == want
    theta = {r["doc_id"]: r["theta"] for r in tagged.where("kind = 'd'").collect()}
    opened = lambda b: b.select(F.explode(F.arrays_zip("ids", "theta")).alias("s")).select(F.col("s.ids").alias("doc_id"), "s.theta")
    ways = [dataflow.lda_theta(dataflow.lda_topics(w, phi, spec, 1), spec, 1), pullgraph.lda_theta(pullgraph.lda_topics(w, phi, spec, 1), spec, 1), pushgraph.lda_theta_word(z, docs, spec, 1), *map(opened, moved)]
    ways.append(relational.lda_theta(zd, docs, spec, 1).groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("t", "p"))).alias("s")).select("doc_id", F.transform("s", lambda x: x["p"]).alias("theta")))
    for way in ways:
        got = way.collect()
        assert len(got) == len(theta) and all(np.allclose(r["theta"], theta[r["doc_id"]], atol=1e-12) for r in got)
    assert sum(n for _, _, n in want) == sum(len(r["words"]) for r in docs.collect())


def test_topics_raise_the_likelihood(spark, sf):
    docs = [(i, ([1, 2, 3] if i % 2 else [4, 5, 6]) * 8) for i in range(30)]
    r = fits.fit_lda(docs_of(spark, docs), lda.Spec(2, 6, rng="xx", alpha=0.5, beta=0.5), "superblock", n_iter=12)
    theta = {x["doc_id"]: x["theta"] for x in r.state[0].collect()}
    words = [w for _, w in docs]
    ll, n = lda.log_likelihood_block(words, np.array([theta[i] for i, _ in docs]), r.state[1])
    assert metrics.perplexity(ll, n) < 5.0  # 6 for a flat model, 3 for two pure topics


def test_imputation_styles_edges_and_error(spark, sf, monkeypatch):
    spec, m = gmm.Spec(2, 3), gmm.fixed_model(2, 3)
    base = tables.points(spark, sf, 3).where("id < 60")
    c = synth.censor(base).persist()
    s = impute.start(c, impute.hyper_observed(c, spec), spec).persist()
    rows = lambda df: sorted((r["id"], r["c"], tuple(r["f"])) for r in df.collect())
    want = rows(dataflow.impute_sweep(s, m, spec, 1))
    for got in (dataflow.impute_sweep(s, m, spec, 1, "arrow"), relational.impute_sweep(s, m, spec, 1), pullgraph.impute_sweep(s, m, spec, 1), pushgraph.impute_sweep(s, m, spec, 1), superblock.impute_sweep(s, m, spec, 1), dataflow.impute_sweep(s, m, spec, 1, "python")):
        assert rows(got) == want
    sums = stats_of(dataflow.impute_stats(dataflow.impute_sweep(s, m, spec, 1), spec), spec)
    for style in PLATFORMS:
        moved = style.impute_sweep_blocks(superblock.pack_state(s, 3), m, spec, 1).persist()
        assert rows(superblock.unpack_state(moved)) == want
        assert stats_of(style.cells_sums(moved, spec), spec) == sums
        assert stats_of(style.impute_stats(style.impute_sweep(s, m, spec, 1), spec), spec) == sums
    monkeypatch.setattr(impute, "MAX_FACTORS", 0)  # more factors than the driver takes: the kernel makes them
    assert rows(dataflow.impute_sweep(s, m, spec, 1)) == want
    seen = {r["id"]: r["q"] for r in c.collect()}
    assert any(all(v is None for v in q) for q in seen.values()) and any(None not in q for q in seen.values())
    for i, _, f in want:  # observed cells are untouched
        assert all(v is None or v == f[k] for k, v in enumerate(seen[i]))


def test_imputation_beats_column_means_on_correlated_data(spark):
    d = Draws("corr")
    x = [float(v) for v in d.normals([f"x{i}" for i in range(400)])]
    e = [float(v) for v in d.normals([f"e{i}" for i in range(400)])]
    rows = [(i, [int(a * 65536), int((0.95 * a + 0.2 * b) * 65536)]) for i, (a, b) in enumerate(zip(x, e, strict=True))]
    base = spark.createDataFrame(rows, "id long, q array<long>")
    hidden = base.withColumn("truth", F.col("q")).withColumn("q", F.when(F.col("id") % 3 == 0, F.array(F.get("q", F.lit(0)), F.lit(None).cast("long"))).otherwise(F.col("q"))).persist()
    spec = gmm.Spec(1, 2, bits=16, rng="xx")
    r = fits.fit_impute(hidden, spec, "superblock", n_iter=15)
    mean = baselines.column_mean_imputation(hidden)
    truth = hidden.select("id", "truth")
    assert metrics.imputation_rmse(r.state[0], truth, 16) < metrics.imputation_rmse(mean, truth, 16)


def test_contract_errors(spark):
    with pytest.raises(ValueError):
        fits.fit_gmm(None, gmm.Spec(1, 1), "other")
    for model, style, granularity in (("hmm", "pullgraph", "element"), ("lda", "superblock", "document"), ("gmm", "dataflow", "document")):
        with pytest.raises(ValueError, match="runs at granularity"):
            fits.form(model, style, granularity)
    with pytest.raises(ValueError):
        fits.fit_hmm(None, hmm.Spec(2, 3), "pullgraph", "element")
    chain = relational.RelationalChain(spark)
    with pytest.raises(ValueError):
        chain.define("a", {"b": 0}, lambda p, i: p["b"])
    chain.define("b", {"b": 1}, lambda p, i: p["b"].select((F.col("v") + i).alias("v")))
    assert chain.run({"b": spark.range(1).select(F.col("id").alias("v"))}, 3)["b"].first()["v"] == 6


def test_collapsed_topics_take_every_sequence(spark, tmp_path):
    from datetime import datetime, timedelta

    from chainframe import catalogue

    kinds = ("click", "view", "purchase", "signup", "error")
    rows = [(k, k % 700, kinds[(k * 7 + k // 700) % 5], datetime(2024, 1, 1) + timedelta(seconds=k)) for k in range(3500)]
    spark.createDataFrame(rows, "event_id long, user_id long, event_type string, ts timestamp").write.parquet(str(tmp_path / "events.parquet"))
    docs = tables.user_sequences(spark, str(tmp_path))
    want = lda.fit_collapsed_stale([(r["doc_id"], r["words"]) for r in docs.collect()], lda.Spec(3, 5), 3)
    got = catalogue.queries()["lda_collapsed_stale"](spark, str(tmp_path)).collect()
    assert sum(r["n"] for r in got) == 3500  # 700 users, five events each
    assert all(r["n"] == want[r["t"], r["word"] - 1] for r in got)
    odd = spark.createDataFrame([(1, [1, 2, 5]), (2, []), (3, [4])], "doc_id long, words array<int>")
    assert (fits.fit_lda_collapsed_stale(odd, lda.Spec(3, 5), 3) == lda.fit_collapsed_stale([(1, [1, 2, 5]), (2, []), (3, [4])], lda.Spec(3, 5), 3)).all()
    assert not fits.fit_lda_collapsed_stale(odd.limit(0), lda.Spec(3, 5), 2).any()


SMALL = [(1, [1, 2, 3, 1]), (2, [3]), (3, []), (4, [2, 2, 1, 3, 3, 1, 2])]


def test_chains_are_equal_in_every_form(spark, sf):
    docs = docs_of(spark, SMALL)
    flat = lambda r: sorted((p, tuple(i), round(v, 9)) for _, _, p, i, v in r.rows)
    for model, run in (("hmm", lambda s, g: fits.fit_hmm(docs, hmm.Spec(2, 3, rng="counter"), s, g, n_iter=1)), ("lda", lambda s, g: fits.fit_lda(docs, lda.Spec(2, 3, rng="counter"), s, g, n_iter=1))):
        want = flat(run("dataflow", "document"))
        assert want
        for style, forms in fits.FORMS[model].items():
            for granularity in forms:
                assert flat(run(style, granularity)) == want, (model, style, granularity)


def test_imputation_chains_are_equal_in_two_styles(spark, sf):
    c = synth.censor(tables.points(spark, sf, 2).where("id < 40")).select("id", "q").persist()
    spec = gmm.Spec(2, 2, rng="counter")
    state = lambda s, g: fits.fit_impute(c, spec, s, n_iter=2, granularity=g).state[1]
    want = state("dataflow", "point")
    for style, granularity in (("superblock", "block"), ("pushgraph", "block")):
        got = state(style, granularity)
        assert np.allclose(got.mu, want.mu, atol=1e-9) and np.allclose(got.sigma, want.sigma, atol=1e-9), (style, granularity)


def test_every_chain_resumes(spark, sf, tmp_path):
    docs = docs_of(spark, SMALL)
    points = tables.points(spark, sf, 2).where("id < 60").persist()
    c = synth.censor(points).select("id", "q").persist()
    d = tables.regression4(spark, sf).limit(300).persist()
    runs = {
        "gmm": lambda n, **r: fits.fit_gmm(points, gmm.Spec(2, 2), "superblock", n_iter=n, **r), "blasso": lambda n, **r: fits.fit_blasso(d, blasso.Spec(4), "pushgraph", granularity="block", n_iter=n, **r),
        "hmm": lambda n, **r: fits.fit_hmm(docs, hmm.Spec(2, 3), "superblock", n_iter=n, **r), "lda": lambda n, **r: fits.fit_lda(docs, lda.Spec(2, 3), "superblock", n_iter=n, **r),
        "impute": lambda n, **r: fits.fit_impute(c, gmm.Spec(2, 2), n_iter=n, **r),
    }
    for name, run in runs.items():
        whole = run(3).rows
        at = f"{tmp_path}/{name}.json"
        run(2, checkpoint=at, checkpoint_every=1)
        again = run(3, checkpoint=at, checkpoint_every=1)
        assert [p for p, _, _ in again.timings] == ["init", "iter"], name  # only the third sweep ran
        assert np.allclose([r[4] for r in again.rows], [r[4] for r in whole], atol=1e-12) and len(again.rows) == len(whole), name


def test_parameters_drawn_on_the_executors_are_the_same(spark, monkeypatch):
    from chainframe.functions import rng

    counts = spark.createDataFrame([("f", 0, 2, 5), ("f", 2, 1, 3), ("g", 1, 0, 4), ("h", 0, 1, 2)], "kind string, a int, b int, n long")
    spec = hmm.Spec(3, 6, rng="counter")
    a = hmm.next_params(counts, spec, 1)
    monkeypatch.setattr(hmm, "DRIVER_CELLS", 0)
    b = hmm.next_params(counts, spec, 1)
    assert np.array_equal(a.emit, b.emit) and np.array_equal(a.trans, b.trans) and np.array_equal(a.start, b.start)
    g = spark.createDataFrame([(0, 2, 5), (1, 6, 1)], "t int, word int, n long")
    t = lda.Spec(2, 6, beta=0.3)
    p = lda.next_phi(g, t, 2)
    monkeypatch.setattr(lda, "DRIVER_CELLS", 0)
    assert np.array_equal(p, lda.next_phi(g, t, 2))
    table = {(r["t"], r["word"]): r["p"] for r in lda.draw_phi_table(g, t, 2).collect()}
    assert all(abs(table[k, w + 1] - p[k, w]) < 1e-12 for k in range(2) for w in range(6)) and rng.ATTEMPTS > 8


def test_initial_membership_of_graph_styles(spark, sf):
    p = tables.points(spark, sf, 2).where("id < 80")
    spec, m = gmm.Spec(3, 2), gmm.fixed_model(3, 2)
    sampled = {r["id"]: r["k"] for r in pullgraph.init_membership(p, m, spec).collect()}
    assert sampled == {r["id"]: r["k"] for r in dataflow.gmm_assign(p, m, spec, 0).collect()}
    flat = {r["id"]: r["k"] for r in pullgraph.init_membership(p, m, spec, "uniform").collect()}
    assert set(flat.values()) == {0, 1, 2} and flat.keys() == sampled.keys()


def test_conjugate_draw_has_the_mean_and_spread_of_the_direct_one(spark, sf):
    d = tables.regression4(spark, sf).select(F.xxhash64("id").alias("id"), "q", "r").limit(400).persist()
    data, spec = linalg.regression_data(d, 4), blasso.Spec(4, rng="counter")
    tau = np.array([1.0, 2.0, 0.5, 1.0])
    a = data.gram + np.diag(tau)
    v = np.array([0.5, -1.0, 2.0, 0.25])
    assert np.allclose(linalg.gram_product(d, v), data.gram @ v, rtol=1e-12)
    assert np.allclose(blasso.draw_beta_conjugate(d, data, tau, 0.0, spec, 1), np.linalg.solve(a, data.xty), rtol=1e-6)
    draws = np.array([blasso.draw_beta_conjugate(d, data, tau, 4.0, spec, i) for i in range(1, 13)])
    z = (draws - np.linalg.solve(a, data.xty)) / np.sqrt(4.0 * np.diag(np.linalg.inv(a)))
    assert np.abs(z.mean(0)).max() < 1.3 and 0.4 < z.std() < 1.7


def test_pieces_are_numbered_without_one_sort(spark):
    rows = [(10 * i - 500, [1] * ((7 * i) % 23)) for i in range(200)]
    docs = docs_of(spark, rows)
    got = corpus.running_before(docs.select("doc_id", F.size("words").cast("long").alias("n")), "doc_id", "n", rows_per_range=9).collect()
    want, total = {}, 0
    for i, w in rows:
        want[i], total = total, total + len(w)
    assert {r["doc_id"]: r["before"] for r in got} == want
    parts = corpus.pieces(docs, 5).collect()
    assert sorted(r["piece_id"] for r in parts) == list(range(sum(len(w) // 5 for _, w in rows)))
    assert corpus.running_before(docs.limit(0).select("doc_id", F.lit(1).alias("n")), "doc_id", "n").count() == 0


def _ranks(a, b):
    """Standard score of the difference of two means; the second sample is a chain, so its spread comes from batch means."""
    batches = np.array([x.mean() for x in np.array_split(b, 40)])
    return abs(a.mean() - b.mean()) / np.sqrt(a.var() / len(a) + batches.var(ddof=1) / len(batches))


def test_joint_distribution_of_the_mixture():
    """Parameters drawn from the prior, and those of a chain that also redraws its data, have the same distribution."""
    spec, h, n = gmm.Spec(2, 1, bits=20, rng="counter"), gmm.Hyper(6, np.array([0.3]), np.array([1.5])), 6
    shown = lambda m: (m.pi[0], np.tanh(m.mu[0, 0]), np.log(m.sigma[0, 0, 0]), np.tanh(m.mu[0, 0] * m.mu[1, 0]))
    prior = np.array([shown(gmm.init(h, gmm.Spec(2, 1, rng="counter", chain=1000 + k), pi="dirichlet")) for k in range(1200)])
    r, rows = np.random.default_rng(3), []
    m = gmm.init(h, spec, pi="dirichlet")
    for it in range(1, 2501):
        c = r.choice(2, n, p=m.pi)
        q = np.floor((m.mu[c, 0] + np.sqrt(m.sigma[c, 0, 0]) * r.standard_normal(n)) * (1 << 20) + 0.5).astype(np.int64)[:, None]
        for step in (0, 1):  # data are redrawn, then clusters and parameters twice given them
            k = rng_pick(gmm.member_weights(q / float(1 << 20), m.weights()), r.random(n))
            m = gmm.draw_params(gmm.block_stats(q, k, 2), m, h, spec, 2 * it + step)
        rows.append(shown(m))
    chain = np.array(rows)[200:]
    assert all(_ranks(prior[:, j], chain[:, j]) < 4.5 for j in range(4))


def rng_pick(weights, u):
    from chainframe.functions.rng import pick_cdf

    return pick_cdf(weights, u)


def test_joint_distribution_of_the_hidden_markov_model():
    spec, words_n = hmm.Spec(2, 3, rng="counter"), 5
    shown = lambda m: (m.start[0], m.trans[0, 0], m.trans[1, 0], m.emit[0, 0], m.emit[0, 0] * m.trans[0, 0])
    none = {"f": np.zeros((2, 3)), "g": np.zeros(2), "h": np.zeros((2, 2))}
    prior = np.array([shown(hmm.draw_params(none, hmm.Spec(2, 3, rng="counter", chain=500 + k), 1)) for k in range(1200)])
    r, rows = np.random.default_rng(4), []
    m = hmm.draw_params(none, spec, 0)
    for it in range(1, 1801):
        y = [int(r.random() >= m.start[0])]
        for _ in range(words_n - 1):
            y.append(int(r.random() >= m.trans[y[-1], 0]))
        w = [int(r.choice(3, p=m.emit[s])) + 1 for s in y]
        for step in (0, 1):  # both parities
            y = hmm.step_block([it], [w], [y], m, spec, 2 * it + step).tolist()
        m = hmm.draw_params(hmm.count_block([w], np.array(y), spec), spec, 2 * it)
        rows.append(shown(m))
    chain = np.array(rows)[200:]
    assert all(_ranks(prior[:, j], chain[:, j]) < 4.5 for j in range(5))


def test_tables_of_first_draws_equal_the_driver(spark):
    j = spark.createDataFrame([(0, 1.5), (1, -2.0), (2, 0.0), (3, 0.25)], "j long, b double")
    spec = blasso.Spec(4)
    want = blasso.draw_inv_tau2(blasso.Model(np.array([1.5, -2.0, 0.0, 0.25]), 4.0, np.ones(4)), spec, 1)
    got = {r["j"]: r["v"] for r in blasso.inv_tau2_table(j, 4.0, spec, 1).collect()}
    assert np.allclose([got[k] for k in range(4)], want, rtol=1e-12)
    pis = {r["chain"]: r["pi"] for r in gmm.init_pis(j.select(F.col("j").alias("chain")), gmm.Spec(5, 2)).collect()}
    for c, pi in pis.items():
        spec = gmm.Spec(5, 2, chain=c)
        assert np.allclose(pi, gmm.init(gmm.Hyper(1, np.zeros(2), np.ones(2)), spec, pi="dirichlet").pi, rtol=1e-12)


def test_topic_counts_and_whole_documents(spark, monkeypatch):
    z = spark.createDataFrame([(0, [3, 0, 3, 1]), (1, []), (2, [2])], "doc_id long, z array<int>")
    plan = dataflow.lda_counts_f(z, 4)
    assert "filter(" not in plan._jdf.queryExecution().toString()
    assert {r["doc_id"]: r["f"] for r in plan.collect()} == {0: [1, 1, 0, 2], 1: [0, 0, 0, 0], 2: [0, 0, 1, 0]}
    r = np.random.default_rng(2)
    docs = docs_of(spark, [(i, r.integers(1, 6, n).tolist()) for i, n in enumerate(r.integers(0, 40, 60))])
    spec, m = hmm.Spec(3, 5), hmm.fixed_model(3, 5)
    s = hmm.init_states(docs, spec).persist()
    t, want = dataflow.hmm_tokens(s).persist(), counts_of(dataflow.hmm_counts(dataflow.hmm_step(s, m, spec, 1)))
    monkeypatch.setattr(relational, "TUPLES", 50)  # documents go on over several batches
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        step = relational.hmm_step_docs(t, m, spec, 1)
        assert "FlatMapGroupsInPandas" not in step._jdf.queryExecution().toString()
        assert counts_of(relational.hmm_counts(step)) == want
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    for how in ("stored", "arith", "window"):  # no tuple for each token and state, which would be sorted
        step = relational.hmm_step(t, m, spec, 1, how)
        assert "cum" not in step._jdf.queryExecution().toString() and counts_of(dataflow.hmm_counts_word(step)) == want
    assert counts_of(pushgraph.hmm_counts(pushgraph.hmm_step(t, m, spec, 1), combiner=False)) == want


def test_topics_of_documents_are_drawn_once(spark, sf):
    base = tables.load(spark, sf, "documents").where("doc_id < 40")
    docs = corpus.encode(base, corpus.vocabulary(base, 40)).union(docs_of(spark, [(1000, []), (1001, [3])]))
    spec, phi = lda.Spec(4, 40), lda.fixed_phi(4, 40)
    w = docs.withColumn("theta", lda.fixed_theta(F.col("doc_id"), 4))
    native, arrow = dataflow.lda_topics(w, phi, spec, 1), dataflow.lda_topics(w, phi, spec, 1, "arrow")
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "zip_with(lambda" in text(native) and "zip_with(transform" not in text(native)  # topic weights are not made again for each token
    assert "categorical" not in text(arrow) and "md5" not in text(arrow) and arrow.schema == native.schema
    drawn = {r["doc_id"]: r for r in native.collect()}
    assert {r["doc_id"]: r for r in arrow.collect()} == drawn and drawn[1000]["z"] == []
    names = w.select(F.concat(F.lit("d"), "doc_id").alias("doc_id"), "words", "theta")  # keys that are texts
    assert sorted(dataflow.lda_topics(names, phi, spec, 1, "arrow").collect()) == sorted(dataflow.lda_topics(names, phi, spec, 1).collect())


def test_query_counts_topics_once(spark, sf):
    from chainframe import catalogue

    for name in ("lda_counts_f", "lda_theta_draw"):
        plan = catalogue.queries()[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert plan.count("sort_array(") == 1  # not once more for a filter of empty arrays
