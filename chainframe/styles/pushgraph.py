"""Push graph (S4): super-steps of receive, compute, send; combiners, aggregators and broadcasts; edges are implied.

Messages are rows (dst, payload).  With a combiner, messages to one vertex are summed per task before the shuffle; without one every message travels.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from chainframe.functions import rng
from chainframe.functions.vectors import exact_sum, sum_arrays
from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.styles import kernels
from chainframe.styles.dataflow import gmm_assign, hmm_draw_word, moments_packed, residual


#: Parts of a vertex that gets messages without a combiner.
PARTS = 16


def superstep(vertices: DataFrame, messages: DataFrame | None, compute: Callable[[DataFrame], DataFrame], combine: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Vertices after one step: messages are combined by destination and joined, then ``compute`` runs on each vertex."""
    if messages is None:
        return compute(vertices)
    inbox = combine(messages) if combine else messages.groupBy(F.col("dst").alias("vid")).agg(F.collect_list("payload").alias("inbox"))
    return compute(vertices.join(inbox, "vid", "left"))


def aggregator(vertices: DataFrame, **values) -> DataFrame:
    """Global values of a super-step, one row."""
    return vertices.agg(*[c.alias(n) for n, c in values.items()])


def _summed(messages: DataFrame, spec: gmm.Spec, combiner: bool = True) -> DataFrame:
    """(k, n, s1, s2): cluster vertices add the arrays that they are sent."""
    d = spec.d
    clusters = messages.sparkSession.createDataFrame([(k,) for k in range(spec.k)], "vid int")

    def combined(m: DataFrame) -> DataFrame:
        return sum_arrays(m.select(F.col("dst").alias("vid"), "payload"), ["vid"], ["payload"], spec.wide)

    def summed(v: DataFrame) -> DataFrame:
        if not combiner:  # every message reaches its vertex and is summed there
            width = 1 + d + d * (d + 1) // 2
            parts = v.select("vid", F.explode("inbox").alias("payload"))
            v = parts.groupBy("vid").agg(F.array(*[exact_sum(F.col("payload")[i], spec.wide) for i in range(width)]).alias("payload")) if width < 200 else sum_arrays(parts, ["vid"], ["payload"], spec.wide)
        return kernels.unpacked_sums(v.where("payload is not null").select(F.col("vid").alias("k"), F.col("payload").alias("m")), d)

    return superstep(clusters, messages, summed, combined if combiner else None)


def _answered(members: DataFrame, spec: gmm.Spec, combiner: bool = True) -> DataFrame:
    return _summed(members.select(F.col("k").alias("dst"), moments_packed(F.col("q"), spec.wide).alias("payload")), spec, combiner)


def gmm_protocol(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, combiner: bool = True) -> dict[str, DataFrame]:
    """The super-steps of a sweep by name: proportions go to clusters, clusters send their triples to every point, points answer the cluster
    that they draw, clusters add up (``stats``), and send their counts back to the vertex of the proportions (``counts``)."""
    spark = points.sparkSession
    clusters = spark.createDataFrame([(k, [float(v) for v in model.mu[k]], [float(v) for v in model.sigma[k].ravel()]) for k in range(spec.k)], "vid int, mu array<double>, sigma array<double>")
    shares = spark.createDataFrame([(k, float(v)) for k, v in enumerate(model.pi)], "dst int, payload double")
    triples = superstep(clusters, shares, lambda v: v, lambda m: m.groupBy(F.col("dst").alias("vid")).agg(F.first("payload").alias("pi")))
    answered = superstep(points, None, lambda v: gmm_assign(v, model, spec, it, "native"))
    stats = _answered(answered, spec, combiner)
    back = superstep(spark.createDataFrame([(0,)], "vid int"), stats.select(F.lit(0).alias("dst"), F.struct("k", "n").alias("payload")), lambda v: v.select(F.explode("inbox").alias("c")).select("c.k", "c.n"))
    return {"triples": triples, "members": answered, "stats": stats, "counts": back}


def gmm_sweep(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, combiner: bool = True) -> DataFrame:
    """(k, n, s1, s2) of a sweep."""
    return gmm_protocol(points, model, spec, it, combiner)["stats"]


def gmm_message_counts(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """(dst, n): messages that each cluster vertex is sent in a sweep."""
    return gmm_assign(points, model, spec, it, "native").groupBy(F.col("k").alias("dst")).agg(F.count(F.lit(1)).alias("n"))


def blasso_sse(design: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    """The model vertex broadcasts the coefficients; data vertices answer with their squared residual, combined on the way."""
    messages = design.select(F.lit(0).alias("dst"), residual(F.col("q"), F.col("r"), beta.tolist(), data.mean).alias("e")).select("dst", (F.col("e") * F.col("e")).alias("payload"))
    model = design.sparkSession.createDataFrame([(0,)], "vid int")
    return superstep(model, messages, lambda v: v.select(F.col("sse")), lambda m: m.groupBy(F.col("dst").alias("vid")).agg(F.sum("payload").alias("sse")))


def hmm_step(tokens: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Element form: each word vertex sends its state to both neighbours, and those to be drawn compute from what they got."""
    key = F.concat_ws(":", "doc_id", "pos")
    vertices = tokens.select(key.alias("vid"), "doc_id", "pos", "word", "state")
    to = lambda by, side: tokens.select(F.concat_ws(":", "doc_id", (F.col("pos") + by).cast("string")).alias("dst"), *[(F.col("state") if s == side else F.lit(None).cast("int")).alias(s) for s in ("before", "after")])
    messages = to(1, "before").union(to(-1, "after"))
    combined = lambda ms: ms.groupBy(F.col("dst").alias("vid")).agg(F.max("before").alias("before"), F.max("after").alias("after"))
    return superstep(vertices, messages, lambda v: hmm_draw_word(v.drop("vid"), m, spec, it), combined).select("doc_id", "pos", "word", "state")


def hmm_counts(tokens: DataFrame, combiner: bool = True) -> DataFrame:
    """(kind, a, b, n): words send their counts to state vertices, transitions along with the state got from the neighbour."""
    # the state that the next word of the document sends; tokens are made once, not for both sides of a join
    near = tokens.withColumn("after", F.lead("state").over(W.partitionBy("doc_id").orderBy("pos")))
    sent = near.select(F.col("state").alias("dst"), F.explode(F.array(
        F.struct(F.lit("f").alias("kind"), F.col("word").cast("int").alias("b")),
        F.struct(F.when(F.col("pos") == 1, "g").alias("kind"), F.lit(0).alias("b")),
        F.struct(F.when(F.col("after").isNotNull(), "h").alias("kind"), F.col("after").alias("b")),
    )).alias("m")).where("m.kind is not null").select("dst", "m.kind", "m.b")
    if combiner:
        return sent.groupBy("kind", F.col("dst").alias("a"), "b").agg(F.count(F.lit(1)).alias("n"))
    # every message travels; a state vertex is cut in parts, so that more than K tasks get them
    return sent.repartition("dst", F.pmod("b", F.lit(PARTS))).groupBy("dst", "kind", "b").agg(F.count(F.lit(1)).alias("n")).select("kind", F.col("dst").alias("a"), "b", "n")


def hmm_step_docs(docs: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Document form: the states' parameters are broadcast to every document vertex, which draws for all its words at once."""
    return superstep(docs, None, lambda v: v.mapInArrow(kernels.hmm_docs(m, spec, it), "doc_id long, words array<int>, states array<int>"))


def hmm_counts_docs(docs: DataFrame, spec: hmm.Spec) -> DataFrame:
    """(kind, a, b, n): document vertices send one message for each kind of count to its state vertex; combiners add them on the way."""
    words = F.transform("words", lambda w, i: F.struct(F.lit("f").alias("kind"), F.get("states", i).alias("dst"), w.alias("b")))
    first = F.transform(F.slice("states", 1, 1), lambda s: F.struct(F.lit("g").alias("kind"), s.alias("dst"), F.lit(0).alias("b")))
    moves = F.transform(F.slice("states", 2, 1 << 30), lambda t, i: F.struct(F.lit("h").alias("kind"), F.get("states", i).alias("dst"), t.alias("b")))
    messages = docs.select(F.explode(F.concat(words, first, moves)).alias("m")).select("m.dst", F.struct("m.kind", "m.b").alias("payload"))
    states = docs.sparkSession.range(spec.k).select(F.col("id").cast("int").alias("vid"))
    combined = lambda ms: ms.groupBy(F.col("dst").alias("vid"), "payload").agg(F.count(F.lit(1)).alias("n"))
    return superstep(states, messages, lambda v: v.where("n is not null").select("payload.kind", F.col("vid").alias("a"), "payload.b", "n"), combined)


def lda_step_docs(docs: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Tagged rows of one super-step of document vertices: the documents with new weights (kind d), and their messages to topics (kind g)."""
    return superstep(docs.select("doc_id", "words", "theta"), None, lambda v: v.mapInArrow(kernels.lda_docs(phi, spec, it), kernels.LDA_TAGGED))


def lda_counts_g(tagged: DataFrame, spec: lda.Spec) -> DataFrame:
    """(t, word, n): topic vertices add the messages that they get, combined on the way."""
    messages = tagged.where("kind = 'g'").select(F.col("t").alias("dst"), "word", "n")
    topics = tagged.sparkSession.range(spec.t).select(F.col("id").cast("int").alias("vid"))
    combined = lambda ms: ms.groupBy(F.col("dst").alias("vid"), "word").agg(F.sum("n").alias("n"))
    return superstep(topics, messages, lambda v: v.where("n is not null").select(F.col("vid").alias("t"), "word", "n"), combined)


def lda_topics_word(tokens: DataFrame, theta: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Element form (doc_id, pos, word, z): document vertices send their weights to their words, word types theirs to their occurrences."""
    vertices = tokens.select(F.concat_ws(":", "doc_id", "pos").alias("vid"), "doc_id", "pos", F.col("word").cast("int").alias("word"))
    types = tokens.sparkSession.createDataFrame([(w + 1, [float(x) for x in phi[:, w]]) for w in range(spec.v)], "word int, phi array<double>")
    to = vertices.select(F.col("vid").alias("dst"), "doc_id", "word")
    messages = to.join(theta.select("doc_id", "theta"), "doc_id").join(F.broadcast(types), "word").select("dst", F.struct("theta", "phi").alias("payload"))  # V rows of T numbers: the model
    z = rng.categorical_cdf(F.zip_with("got.theta", "got.phi", lambda a, b: a * b), *spec.prefix(it, "z"), F.col("doc_id"), F.col("pos"), rng=spec.rng)
    # one message for each vertex, so the combiner only names it
    return superstep(vertices, messages, lambda v: v.select("doc_id", "pos", "word", z.alias("z")), lambda ms: ms.select(F.col("dst").alias("vid"), F.col("payload").alias("got")))


def lda_counts_word(z: DataFrame, spec: lda.Spec) -> DataFrame:
    return lda_counts_g(z.select(F.lit("g").alias("kind"), F.col("z").alias("t"), "word", F.lit(1).cast("long").alias("n")), spec)


def lda_theta_word(z: DataFrame, docs: DataFrame, spec: lda.Spec, it: int) -> DataFrame:
    """(doc_id, words, theta): words send their topic to their document, which adds the messages and draws."""
    messages = z.select(F.col("doc_id").alias("dst"), F.col("z").alias("payload"))
    combined = lambda ms: ms.groupBy(F.col("dst").alias("vid"), "payload").agg(F.count(F.lit(1)).alias("n")).groupBy("vid").agg(F.map_from_entries(F.collect_list(F.struct("payload", "n"))).alias("f"))
    weights = F.transform(F.sequence(F.lit(0), F.lit(spec.t - 1)), lambda t: F.coalesce(F.try_element_at("f", t), F.lit(0)) + F.lit(spec.alpha))
    return superstep(docs.select(F.col("doc_id").alias("vid"), "doc_id", "words"), messages, lambda v: v.select("doc_id", "words", rng.dirichlet(weights, *spec.prefix(it, "theta"), F.col("doc_id"), rng=spec.rng).alias("theta")), combined)


def impute_sweep(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """Clusters broadcast their triples; each point fills itself from the one it chose and draws anew."""
    return superstep(state.select("id", "q", "mask", "f", "c"), None, lambda v: v.mapInArrow(impute.kernel(model, spec, it), impute.state_ddl(state)))


def impute_stats(state: DataFrame, spec: gmm.Spec) -> DataFrame:
    """Points answer the cluster that they drew with their moments; clusters add them, combined on the way."""
    return _answered(state.select(F.col("c").alias("k"), F.col("f").alias("q")), spec)


# --- blocks: the model is broadcast to block vertices, which answer with one message for each centre -------------------------


def broadcast_to(blocks: DataFrame, payload: DataFrame, compute: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Block vertices after a super-step in which each gets the one-row ``payload`` of the model vertex."""
    vertices = blocks.select(F.col("block_id").alias("vid"), "*")
    messages = blocks.select(F.col("block_id").alias("dst")).crossJoin(F.broadcast(payload))  # one row
    return superstep(vertices, messages, compute, lambda ms: ms.withColumnRenamed("dst", "vid"))


def cells_sums(moved: DataFrame, spec: gmm.Spec) -> DataFrame:
    messages = moved.select(F.explode("cells").alias("c")).select(F.col("c.k").alias("dst"), F.col("c.m").alias("payload"))
    return _summed(messages, spec)


def gmm_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    payload = gmm.model_table(blocks.sparkSession, model)
    draw = kernels.block_udf(lambda ids, xs, w: kernels.gmm_cells(ids, xs, kernels.nested(w, np.float64), spec, it), kernels.cells_ddl(spec))
    return cells_sums(broadcast_to(blocks, payload, lambda v: v.select("block_id", draw("ids", "xs", "w").alias("cells"))), spec)


def blasso_sse_blocks(blocks: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    mean = data.mean
    payload = blocks.sparkSession.createDataFrame([([float(v) for v in beta],)], "beta array<double>")
    square = kernels.block_udf(lambda xs, rs, b: kernels.block_sse(xs, rs, np.asarray(b, np.float64), mean), "double")
    messages = broadcast_to(blocks, payload, lambda v: v.select(F.lit(0).alias("dst"), square("xs", "rs", "beta").alias("payload")))
    model = blocks.sparkSession.createDataFrame([(0,)], "vid int")
    return superstep(model, messages, lambda v: v.select("sse"), lambda m: m.groupBy(F.col("dst").alias("vid")).agg(F.sum("payload").alias("sse")))


def hmm_step_blocks(blocks: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Blocks with new states, and ``counts`` of each block."""

    def step(ids, words, states, emit, trans, start):
        own = hmm.Model(np.asarray(emit).reshape(spec.v, spec.k).T, np.asarray(trans).reshape(spec.k, spec.k), np.asarray(start))
        return kernels.hmm_moved(ids, words, states, own, spec, it)

    udf = kernels.block_udf(step, kernels.HMM_MOVED)
    moved = broadcast_to(blocks, hmm.model_row(blocks.sparkSession, m).drop("back"), lambda v: v.select("block_id", "ids", "words", udf("ids", "words", "states", "emit", "trans", "start").alias("new")))
    return moved.select("block_id", "ids", "words", "new.*")


def hmm_counts_blocks(moved: DataFrame) -> DataFrame:
    """Blocks send counts to state vertices, combined on the way."""
    sent = moved.select(F.explode("counts").alias("c")).select(F.col("c.a").alias("dst"), F.struct("c.kind", "c.b").alias("payload"), "c.n")
    states = sent.select(F.col("dst").alias("vid")).distinct()
    combined = lambda ms: ms.groupBy(F.col("dst").alias("vid"), "payload").agg(F.sum("n").alias("n"))
    return superstep(states, sent, lambda v: v.select("payload.kind", F.col("vid").alias("a"), "payload.b", "n"), combined)


def lda_step_blocks(blocks: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Blocks with new topic weights, and ``counts`` of each block."""
    udf = kernels.block_udf(lambda ids, words, theta, p: kernels.lda_moved(ids, words, theta, np.asarray(p).reshape(spec.v, spec.t).T, spec, it), kernels.LDA_MOVED)
    moved = broadcast_to(blocks, lda.phi_row(blocks.sparkSession, phi), lambda v: v.select("block_id", "ids", "words", udf("ids", "words", "theta", "phi").alias("new")))
    return moved.select("block_id", "ids", "words", "new.*")


def lda_counts_blocks(moved: DataFrame, spec: lda.Spec) -> DataFrame:
    return lda_counts_g(moved.select(F.explode("counts").alias("c")).select(F.lit("g").alias("kind"), "c.t", "c.word", "c.n"), spec)


def impute_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """Blocks with new values and clusters, and ``cells`` of statistics."""
    payload = blocks.sparkSession.createDataFrame([([float(v) for v in model.pi], [float(v) for v in model.mu.ravel()], [float(v) for v in model.sigma.ravel()])], "pi array<double>, mu array<double>, sigma array<double>")

    def sweep(ids, masks, fs, cs, pi, mu, sigma):
        own = gmm.Model(np.asarray(pi), np.asarray(mu).reshape(spec.k, spec.d), np.asarray(sigma).reshape(spec.k, spec.d, spec.d))
        return kernels.impute_moved(ids, masks, fs, cs, own, spec, it)

    udf = kernels.block_udf(sweep, kernels.impute_ddl(spec))
    moved = broadcast_to(blocks, payload, lambda v: v.select("block_id", "ids", "masks", udf("ids", "masks", "fs", "cs", "pi", "mu", "sigma").alias("new")))
    return moved.select("block_id", "ids", "masks", "new.*")
