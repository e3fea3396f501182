import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from chainframe.functions import vectors
from chainframe.models import blasso, gmm
from chainframe.operators import ops
from chainframe.plans import chain, fits, metrics
from chainframe.sources import corpus, tables, versioned
from chainframe.streaming import streams
from chainframe.styles import dataflow, superblock


def plan_of(df):
    return df._jdf.queryExecution().toString()


def test_plans_have_no_product_and_one_exchange(spark, sf):
    p = tables.points(spark, sf, 4)
    spec, m = gmm.Spec(3, 4), gmm.fixed_model(3, 4)
    sweep = dataflow.gmm_sweep(p, m, spec, 1)
    assert "CartesianProduct" not in plan_of(sweep)
    assert metrics.shuffles(sweep) == 1 and "partial_sum" in plan_of(sweep)
    later = dataflow.gmm_sweep(p, m, spec, 400)
    assert abs(plan_of(sweep).count("\n") - plan_of(later).count("\n")) <= 1  # does not grow with the sweep
    assert "ReadSchema: struct<vec_id:bigint,embedding:array<float>>" in plan_of(sweep)


def test_resume_gives_the_same_chain(spark, sf, tmp_path):
    p = tables.points(spark, sf, 2).persist()
    spec, at = gmm.Spec(2, 2), str(tmp_path / "chain.json")
    whole = fits.fit_gmm(p, spec, n_iter=4)
    fits.fit_gmm(p, spec, n_iter=2, checkpoint=at, checkpoint_every=2)
    rest = fits.fit_gmm(p, spec, n_iter=4, checkpoint=at, checkpoint_every=2)
    assert np.array_equal(whole.state.mu, rest.state.mu) and whole.rows == rest.rows
    assert [i for phase, i, _ in rest.timings if phase == "iter"] == [3, 4]


def test_burn_thin_stop_and_several_chains(spark, sf):
    p = tables.points(spark, sf, 2).persist()
    r = fits.fit_gmm(p, gmm.Spec(2, 2), n_iter=5, burn=1, thin=2)
    assert sorted({row[1] for row in r.rows}) == [2, 4]
    r = fits.fit_gmm(p, gmm.Spec(2, 2), n_iter=9, stop=lambda rows, i: i == 2)
    assert len([1 for phase, _, _ in r.timings if phase == "iter"]) == 2
    a, b = (fits.fit_gmm(p, gmm.Spec(2, 2, chain=c), n_iter=1).state.mu for c in (0, 1))
    assert not np.allclose(a, b)


def test_guard_reports_time_and_errors(spark):
    g = metrics.guard(spark, lambda: spark.range(1 << 40).selectExpr("sum(sqrt(id))").collect(), 1.0)
    assert (g.status, g.cause) == ("fail", "time") and g.seconds < 30
    assert metrics.guard(spark, lambda: 1 / 0, 5).cause == "ZeroDivisionError"
    assert metrics.guard(spark, lambda: 7, 5).value == 7


def test_versions_and_planner(spark):
    t = versioned.VersionedTable(spark, "state")
    for i in range(4):
        out = t.write(spark.range(i + 1), i)
        assert out.count() == i + 1
    assert t.versions == [2, 3]
    with pytest.raises(Exception):
        t.read(0).count()
    assert chain.decide_materialization(spark.range(10), 1) == "none"
    assert chain.decide_materialization(spark.range(10**9), 5, memory_bytes=1 << 20) == "parquet"
    assert chain.runtime_for(10, 5) == "native" and chain.runtime_for(64, 10) == "arrow"
    assert chain.broadcast_or_partition(1 << 40) == "partition"


def test_trace_diagnostics(spark):
    rows = [(c, i, "x", [0], float(np.sin(i * 1.7 + c))) for c in range(2) for i in range(1, 41)]
    t = spark.createDataFrame(rows, chain.TRACE)
    assert abs(metrics.split_rhat(t).first()["rhat"] - 1) < 0.2
    e = metrics.ess(t, 5).first()
    assert e["n"] == 80 and e["ess"] > 10
    s = metrics.posterior_summary(t).first()
    assert abs(s["mean"]) < 0.2 and s["q05"] < s["q50"] < s["q95"]
    z = metrics.geweke(t).collect()
    assert len(z) == 2
    truth = spark.createDataFrame([("x", [0], 0.0)], "param string, idx array<int>, value double")
    assert metrics.coverage(t, truth) == 1.0


def test_measures(spark):
    from chainframe.styles import pushgraph, superblock

    assert metrics.loc(superblock) > 30 and metrics.loc(pushgraph) > 40
    made, sent = metrics.blowup("gmm", "pullgraph", n=1000, d=10, k=5)
    assert made == sent == 1000 * 5 * 110
    assert metrics.blowup("gmm", "superblock", d=10, k=5, b=8)[0] < made
    df = spark.createDataFrame([(0, 0), (0, 0), (1, 1), (1, 1)], "a int, b int")
    assert metrics.adjusted_rand(df, "a", "b") == 1.0
    mean, sd = metrics.variability(lambda: time.sleep(0.01), 3)
    assert mean > 0.009 and sd >= 0


def test_likelihood_and_library_cross_checks(spark, sf):
    from chainframe.operators import baselines

    p = tables.points(spark, sf, 2).persist()
    m = gmm.fixed_model(2, 2)
    got = metrics.mixture_log_likelihood(p, m, 20).first()
    x = np.array([r["q"] for r in p.collect()]) / (1 << 20)
    dens = sum(m.pi[k] * np.exp(-0.5 * np.einsum("ni,ij,nj->n", x - m.mu[k], np.linalg.inv(m.sigma[k]), x - m.mu[k])) / (2 * np.pi * np.sqrt(np.linalg.det(m.sigma[k]))) for k in range(2))
    assert got["n"] == len(x) and np.isclose(got["log_likelihood"], np.log(dens).sum(), rtol=1e-9)
    assert np.isfinite(metrics.log_prior_mixture(m, gmm.hyper(p, gmm.Spec(2, 2))))
    assert len(baselines.library_mixture(p, 2, 20).weights) == 2
    docs = spark.createDataFrame([(i, ([1, 2] if i % 2 else [3, 4]) * 5) for i in range(20)], "doc_id long, words array<int>")
    assert baselines.library_topics(docs, 2, 4).vocabSize() == 4


def test_vectors_round_trip(spark):
    df = spark.createDataFrame([(1, [1, -2, 3]), (2, [4, 5, 6])], "id long, q array<long>")
    assert sorted(map(tuple, vectors.implode_vector(vectors.explode_vector(df, "id", "q")).collect())) == sorted(map(tuple, df.collect()))
    assert sorted(map(tuple, vectors.unpack_blocks(vectors.pack_blocks(df, 2, "id", "q")).collect())) == sorted(map(tuple, df.collect()))
    r = vectors.sum_arrays(df.withColumn("k", F.lit(1)), ["k"], ["q"]).first()
    assert r["q"] == [5, 3, 9]
    assert df.select(vectors.outer_packed(F.col("q"))).first()[0] == [1, -2, 3, 4, -6, 9]
    assert df.select(vectors.shift(F.col("q"), 1)).first()[0] == [None, 1, -2]


def test_corpus_forms_agree(spark, sf):
    base = tables.load(spark, sf, "documents")
    v = corpus.vocabulary(base, 50).persist()
    a = {r["doc_id"]: r["words"] for r in corpus.encode(base, v).collect()}
    b = {r["doc_id"]: r["words"] for r in corpus.pack_tokens(corpus.token_table(base, v)).collect()}
    assert {k: w for k, w in a.items() if w} == b
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "The THE the, x9y")], "doc_id long, text string")
    assert [r[0] for r in odd.orderBy("doc_id").select(corpus.tokenize(F.col("text"))).collect()] == [[], [], ["the", "the", "the", "x", "y"]]
    s = corpus.segments(spark.createDataFrame([(1, list(range(1, 11)))], "doc_id long, words array<int>"), 4).orderBy("segment").collect()
    assert [(r["words"], r["before"], r["after"]) for r in s] == [([1, 2, 3, 4], None, 5), ([5, 6, 7, 8], 4, 9), ([9, 10], 8, None)]


def test_text_source(spark, tmp_path):
    (tmp_path / "a.txt").write_text("1 2 3\n4  5 6\n")
    got = tables.read_lines(spark, str(tmp_path), tables.number_line).collect()
    assert sorted(r["x"] for r in got) == [[1.0, 2.0, 3.0], [4.0, 5.0, 6.0]]


def test_cross_model_checks_its_size(spark):
    with pytest.raises(ValueError):
        ops.cross_model(spark.range(3), spark.range(50), limit=10)


def test_contract_of_points(spark, tmp_path):
    spark.createDataFrame([(1, [1.0], 0)], "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    with pytest.raises(Exception, match="contract"):
        tables.points(spark, str(tmp_path), 3).collect()


def test_stream_equals_table(spark, sf, tmp_path):
    src = str(tmp_path / "events")
    events = tables.load(spark, sf, "events")
    events.repartition(3).write.parquet(src)
    out = str(tmp_path / "out")
    q = streams.windowed_stats(streams.clean(streams.read_events(spark, src, 10)), delay=None).writeStream.format("memory").queryName("win").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", out).start()
    q.awaitTermination()
    want = sorted(map(tuple, streams.windowed_stats(events).collect()))
    assert sorted(map(tuple, spark.table("win").collect())) == want


def test_stateful_filter(spark, sf, tmp_path):
    src = str(tmp_path / "events")
    rows = [(i, 1 + i % 2, 1 + i % 3) for i in range(24)]
    spark.createDataFrame([(u, i, i, w) for i, u, w in rows], "user_id long, ts long, event_id long, w int").coalesce(1).write.parquet(src)
    emit, trans, start = np.array([[0.7, 0.2, 0.1], [0.1, 0.3, 0.6]]), np.array([[0.8, 0.2], [0.3, 0.7]]), np.array([0.5, 0.5])
    q = streams.hmm_filter(streams.read_events(spark, src), emit, trans, start).writeStream.format("memory").queryName("flt").outputMode("update").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    q.awaitTermination()
    for r in spark.table("flt").collect():
        p = None
        for _, u, w in rows:
            if u == r["user_id"]:
                p = (start if p is None else p @ trans) * emit[:, w - 1]
                p = p / p.sum()
        assert np.allclose(r["probs"], p)


def test_online_chain_sees_every_point(spark, sf, tmp_path):
    src, spec = str(tmp_path / "points"), gmm.Spec(2, 2)
    p = tables.points(spark, sf, 2)
    p.repartition(3).write.parquet(src)
    models = []
    q = streams.online_chain(streams.read_events(spark, src), spec, gmm.hyper(p, spec), gmm.fixed_model(2, 2), lambda m, i: models.append(m), str(tmp_path / "c"))
    q.awaitTermination()
    assert len(models) == 3


def test_lasso_start_and_sweeps_are_timed(spark, sf):
    r = fits.fit_blasso(tables.regression4(spark, sf), blasso.Spec(4), "superblock", n_iter=2)
    init, sweep = r.seconds()
    assert init > 0 and sweep > 0 and metrics.end_to_end(r) > init
    assert metrics.timing_table(spark, {"x": r}).count() == 3


def test_blocks_follow_the_numbers_in_them(spark, monkeypatch):
    monkeypatch.setattr(vectors, "VALUES_PER_BLOCK", 500)
    docs = spark.createDataFrame([(i, [1] * 1000, [0] * 1000) for i in range(40)], "doc_id long, words array<int>, states array<int>")
    assert vectors.blocks_of(docs, "words", even=False) == 80 == vectors.blocks_of(docs, "words")
    assert superblock.pack_docs(docs).count() > 8  # few rows, but long ones
    points = docs.select(F.col("doc_id").alias("id"), F.transform("words", lambda w: w.cast("long")).alias("q"))
    assert superblock.pack(points).count() > 8
    assert vectors.blocks_of(docs.where("doc_id < 0"), "words") == vectors.blocks_of(docs.where("doc_id < 0"), "words", even=False) == 8


def test_features_are_made_for_a_run_of_points_at_a_time(monkeypatch):
    from chainframe.models import gmm
    from chainframe.styles import kernels

    spec, w, q = gmm.Spec(3, 4), gmm.fixed_model(3, 4).weights(), np.random.default_rng(1).integers(-1000, 1000, (501, 4))
    whole, seen, features = kernels.gmm_members(list(range(501)), q, w, spec, 1), [], gmm.features
    monkeypatch.setattr(kernels, "FEATURE_CELLS", 1500)
    monkeypatch.setattr(gmm, "features", lambda x: seen.append(len(x)) or features(x))
    assert (kernels.gmm_members(list(range(501)), q, w, spec, 1) == whole).all() and max(seen) == 100


def test_token_runs_equal_the_expression(spark, sf, monkeypatch):
    odd = [None, "", "zz", "Zz9a", "9", "\n", "a\nb", "\u0130stanbul \u212a \u00e9t\u00e9", "x" * 70, "", None]
    base = tables.load(spark, sf, "documents").select("doc_id", "text").union(spark.createDataFrame([(10**6 + i, t) for i, t in enumerate(odd)], "doc_id long, text string"))
    want = {r["doc_id"]: r["w"] for r in base.select("doc_id", corpus.tokenize(F.col("text")).alias("w")).collect()}
    rows = base.collect()
    monkeypatch.setattr(corpus, "TOKEN_RUN", 50)  # many runs
    for texts in ([r["text"] for r in rows], odd, [None], []):
        n, tokens = [], []
        for k, t in corpus.token_runs(texts):
            n, tokens = n + k.tolist(), tokens + t.to_pylist()
        assert len(n) == len(texts) and sum(n) == len(tokens)
        if len(texts) == len(rows):
            assert tokens == [w for r in rows for w in want[r["doc_id"]]] and n == [len(want[r["doc_id"]]) for r in rows]
    v = corpus.vocabulary(base, 10**6)
    assert "regexp_extract_all" not in v._jdf.queryExecution().toString()  # counted in the kernel, not by a regular expression for each row
    counts = {}
    for words in want.values():
        for w in words:
            counts[w] = counts.get(w, 0) + 1
    assert {r["word"]: r["n"] for r in v.collect()} == counts
