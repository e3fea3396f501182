"""Dataflow style (S1): map every row with the broadcast model, combine by key, draw parameters on the driver.

Runtimes: ``native`` (expressions), ``arrow`` (vectorized), ``python`` (row at a time).
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from chainframe.functions import rng
from chainframe.functions.rng import let, pick_cdf
from chainframe.functions.vectors import dot, exact_sum, outer_packed, sum_arrays, widened
from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.styles import kernels

#: Terms of all clusters' densities up to which they are written out as column arithmetic.
UNROLLED_TERMS = 1500
#: Dimensions up to which the moments are one wide aggregate with a column for each.
WIDE_AGGREGATE = 16


def gmm_features(q: Column, bits: int) -> Column:
    unit = float(1 << bits)
    return let(F.transform(q, lambda v: v.cast("double") / unit), lambda x: F.concat(outer_packed(x), x, F.array(F.lit(1.0))))


def gmm_log_weights(w: Column, q: Column, bits: int) -> Column:
    """Log weights of the clusters from their feature weights."""
    return let(gmm_features(q, bits), lambda z: F.transform(w, lambda row: dot(row, z)))


def _assign_unrolled(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """``points`` with k, by plain arithmetic on columns: compiled code instead of functions over arrays.

    The model is one row of non-null numbers, so the generated code does not depend on the sweep.  Terms are added in the order of the features.
    """
    d, w = spec.d, model.weights()
    names = [[f"w{k}_{f}" for f in range(w.shape[1])] for k in range(len(w))]
    schema = T.StructType([T.StructField(n, T.DoubleType(), False) for row in names for n in row])
    row = points.sparkSession.createDataFrame([tuple(float(v) for v in w.ravel())], schema)
    kept = points.columns
    x = points.select("*", *[(F.col("q")[i].cast("double") / float(1 << spec.bits)).alias(f"x{i}") for i in range(d)]).crossJoin(F.broadcast(row))
    factors = [F.col(f"x{i}") * F.col(f"x{j}") for i, j in gmm.triangle(d)] + [F.col(f"x{i}") for i in range(d)] + [F.lit(1.0)]
    scores = x.select(*kept, *[reduce(lambda a, b: a + b, [F.col(n) * z for n, z in zip(row_names, factors, strict=True)]).alias(f"s{k}") for k, row_names in enumerate(names)])
    n = len(w)
    top = F.greatest(*[F.col(f"s{k}") for k in range(n)]) if n > 1 else F.col("s0")
    weights = scores.withColumn("top", top).select(*kept, *[F.exp(F.col(f"s{k}") - F.col("top")).alias(f"e{k}") for k in range(n)])
    sums = weights
    for k in range(n):
        sums = sums.withColumn(f"c{k}", F.col(f"e{k}") + (F.col(f"c{k - 1}") if k else F.lit(0.0)))
    goal = sums.withColumn("goal", rng.uniform(*spec.prefix(it, "c"), F.col("id"), rng=spec.rng) * F.col(f"c{n - 1}"))
    passed = reduce(lambda a, b: a + b, [F.when(F.col(f"c{k}") <= F.col("goal"), 1).otherwise(0) for k in range(n)])
    return goal.select(*kept, F.least(passed, F.lit(n - 1)).alias("k"))


def gmm_assign(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, runtime: str = "native") -> DataFrame:
    """``points`` with k, the member drawn for each."""
    if runtime == "native" and len(model.pi) * (spec.d + 1) * (spec.d + 2) // 2 <= UNROLLED_TERMS:
        return _assign_unrolled(points, model, spec, it)
    if runtime == "native":
        # one row: the model
        both = points.crossJoin(F.broadcast(gmm.model_table(points.sparkSession, model)))
        weights = let(gmm_log_weights(F.col("w"), F.col("q"), spec.bits), lambda s: let(F.array_max(s), lambda m: F.transform(s, lambda v: F.exp(v - m))))
        return both.withColumn("k", rng.categorical_cdf(weights, *spec.prefix(it, "c"), F.col("id"), rng=spec.rng)).drop("w")
    w = model.weights()
    if runtime == "arrow":

        def members(ids: pd.Series, q: pd.Series) -> pd.Series:
            return pd.Series(kernels.gmm_members(ids.tolist(), np.stack(q.to_numpy()), w, spec, it) if len(q) else [], dtype="int32")

        return points.withColumn("k", F.pandas_udf(members, "int")("id", "q"))

    def member(row_id, q):
        x = np.array(q, np.float64)[None, :] / float(1 << spec.bits)
        return int(pick_cdf(gmm.member_weights(x, w), spec.draws(it, "c").uniforms([row_id]))[0])

    return points.withColumn("k", F.udf(member, "int")("id", "q"))


def moments_packed(q: Column, wide: bool = False) -> Column:
    """1, the components and their products, as one array of longs (of decimals if ``wide``)."""
    x = widened(q, wide)
    return F.concat(F.array(F.lit(1).cast("decimal(19,0)" if wide else "long")), x, outer_packed(x))


def moments(members: DataFrame, d: int, wide: bool = False) -> DataFrame:
    """(k, n, s1, s2) of points with k: partial sums per task, then one shuffle of K rows each."""
    if d > WIDE_AGGREGATE:
        return sum_arrays(members.select("k", moments_packed(F.col("q"), wide).alias("m")), ["k"], ["m"], wide).select("k", F.get("m", F.lit(0)).cast("long").alias("n"), F.slice("m", 2, d).alias("s1"), F.slice("m", d + 2, d * (d + 1) // 2).alias("s2"))
    at = gmm.triangle(d)
    named = [F.col("q")[i].alias(f"q{i}") for i in range(d)]
    if wide:
        named = [F.col("q")[i].cast("decimal(19,0)").alias(f"q{i}") for i in range(d)]
    flat = members.select("k", *named)
    sums = flat.groupBy("k").agg(F.count(F.lit(1)).alias("n"), *[exact_sum(F.col(f"q{i}"), wide).alias(f"a{i}") for i in range(d)], *[exact_sum(F.col(f"q{i}") * F.col(f"q{j}"), wide).alias(f"b{i}_{j}") for i, j in at])
    return sums.select("k", "n", F.array(*[F.col(f"a{i}") for i in range(d)]).alias("s1"), F.array(*[F.col(f"b{i}_{j}") for i, j in at]).alias("s2"))


def gmm_sweep(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, runtime: str = "native") -> DataFrame:
    """Statistics (k, n, s1, s2) of one sweep."""
    return moments(gmm_assign(points, model, spec, it, runtime), spec.d, spec.wide)


def residual(q: Column, r: Column, beta: list[float], mean: float) -> Column:
    return r.cast("double") - F.lit(mean) - dot(F.transform(q, lambda v: v.cast("double")), F.array(*[F.lit(float(b)) for b in beta]))


def blasso_sse(design: DataFrame, data: blasso.Data, beta: np.ndarray, runtime: str = "native") -> DataFrame:
    """One row: the residual sum of squares by a pass over the data."""
    if runtime == "python":
        return blasso_sse_python(design, data, beta)
    e = design.select(residual(F.col("q"), F.col("r"), beta.tolist(), data.mean).alias("e"))
    return e.agg(F.sum(F.col("e") * F.col("e")).alias("sse"))


# --- hidden Markov model ---------------------------------------------------------------------------------------------


def state_weights(left: Column, emission: Column, right: Column) -> Column:
    return F.zip_with(F.zip_with(left, emission, lambda a, b: a * b), right, lambda a, b: a * b)


def with_model(docs: DataFrame, row: DataFrame) -> DataFrame:
    """``docs`` with the columns of the one-row model, as scalar subqueries: evaluated once, not joined to every row."""
    return docs.select("*", *[row.select(c).scalar().alias(c) for c in row.columns])


def hmm_step(docs: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int, runtime: str = "native") -> DataFrame:
    """Document form (doc_id, words, states) after a sweep: nothing is shuffled."""
    if runtime == "python":
        return hmm_step_python(docs, m, spec, it)
    if runtime != "native":
        return docs.mapInArrow(kernels.hmm_docs(m, spec, it), "doc_id long, words array<int>, states array<int>")
    k, p = spec.k, spec.prefix(it, "y")

    def one(w, i):
        left = F.when(i == 0, F.col("start")).otherwise(F.slice("trans", F.coalesce(F.get("states", i - 1), F.lit(0)) * k + 1, k))
        right = F.when(i == F.size("states") - 1, F.array_repeat(F.lit(1.0), k)).otherwise(F.slice("back", F.coalesce(F.get("states", i + 1), F.lit(0)) * k + 1, k))
        pick = rng.categorical_cdf(state_weights(left, F.slice("emit", (w - 1) * k + 1, k), right), *p, F.col("doc_id"), i + 1, rng=spec.rng)
        return F.when(hmm.is_updated(i + 1, it), pick).otherwise(F.get("states", i))

    both = with_model(docs, hmm.model_row(docs.sparkSession, m))
    return both.select("doc_id", "words", F.transform("words", one).alias("states"))


def hmm_counts(docs: DataFrame) -> DataFrame:
    """(kind, a, b, n): f by state and word, g by first state, h by state and next state."""
    pairs = docs.select("doc_id", F.posexplode(F.transform("words", lambda w, i: F.struct(w.alias("w"), F.get("states", i).alias("s"), F.get("states", i + 1).alias("t")))).alias("i", "x")).select("i", "x.w", "x.s", "x.t")
    return hmm_counts_of(pairs)


def hmm_counts_of(pairs: DataFrame) -> DataFrame:
    """The three counts in one pass over tokens (i from 0, w, s, next state t)."""
    tags = F.array(
        F.struct(F.lit("f").alias("kind"), F.col("s").alias("a"), F.col("w").cast("int").alias("b")),
        F.struct(F.when(F.col("i") == 0, "g").alias("kind"), F.col("s").alias("a"), F.lit(0).alias("b")),
        F.struct(F.when(F.col("t").isNotNull(), "h").alias("kind"), F.col("s").alias("a"), F.col("t").alias("b")),
    )
    return pairs.select(F.explode(tags).alias("c")).where("c.kind is not null").groupBy("c.kind", "c.a", "c.b").agg(F.count(F.lit(1)).alias("n"))


def hmm_tokens(docs: DataFrame) -> DataFrame:
    """Element form (doc_id, pos, word, state) of the document form."""
    z = docs.select("doc_id", F.posexplode(F.arrays_zip("words", "states")).alias("i", "x"))
    return z.select("doc_id", (F.col("i") + 1).alias("pos"), F.col("x.words").alias("word"), F.col("x.states").alias("state"))


def with_neighbours(tokens: DataFrame) -> DataFrame:
    """Tokens with the states before and after, by a window over the document."""
    w = W.partitionBy("doc_id").orderBy("pos")
    return tokens.withColumn("before", F.lag("state").over(w)).withColumn("after", F.lead("state").over(w))


def hmm_step_word(tokens: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Element form: neighbours by window, the model joined to each token by word and by state."""
    return hmm_draw_word(with_neighbours(tokens), m, spec, it).select("doc_id", "pos", "word", "state")


def hmm_draw_word(near: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Draws for tokens with ``before`` and ``after``; model tables have a row for each word and state."""
    spark = near.sparkSession
    table = lambda name, key, x: spark.createDataFrame([(k, list(map(float, r))) for k, r in x], f"{key} int, {name} array<double>")
    emit = table("e", "word", ((w + 1, m.emit[:, w]) for w in range(spec.v)))
    trans, back = table("l", "before", enumerate(m.trans)), table("r", "after", enumerate(m.trans.T))
    # K rows, K rows and V rows of K numbers: the model
    rows = near.withColumn("word", F.col("word").cast("int")).join(F.broadcast(emit), "word").join(F.broadcast(trans), "before", "left").join(F.broadcast(back), "after", "left")
    left = F.coalesce("l", F.array(*[F.lit(float(v)) for v in m.start]))
    right = F.coalesce("r", F.array_repeat(F.lit(1.0), spec.k))
    pick = rng.categorical_cdf(state_weights(left, F.col("e"), right), *spec.prefix(it, "y"), F.col("doc_id"), F.col("pos"), rng=spec.rng)
    return rows.withColumn("state", F.when(hmm.is_updated(F.col("pos"), it), pick).otherwise(F.col("state")))


def hmm_counts_word(tokens: DataFrame) -> DataFrame:
    """Counts of the element form by GROUPING SETS in one pass."""
    near = tokens.withColumn("after", F.lead("state").over(W.partitionBy("doc_id").orderBy("pos"))).withColumn("first", F.col("pos") == 1)
    near.createOrReplaceTempView("hmm_near")
    g = near.sparkSession.sql("""
        select state, word, after, first, grouping(word) gw, grouping(after) ga, grouping(first) gf, count(*) n
        from hmm_near group by grouping sets ((state, word), (state, after), (state, first))""")
    kind = F.when(F.col("gw") == 0, "f").when((F.col("ga") == 0) & F.col("after").isNotNull(), "h").when((F.col("gf") == 0) & F.col("first"), "g")
    return g.select(kind.alias("kind"), F.col("state").alias("a"), F.when(F.col("gw") == 0, F.col("word").cast("int")).when(F.col("ga") == 0, F.col("after")).otherwise(0).alias("b"), "n").where("kind is not null")


# --- topics ----------------------------------------------------------------------------------------------------------


def lda_topics(docs: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int, runtime: str = "native") -> DataFrame:
    """(doc_id, words, theta, z): document form with the topics drawn, by expressions unless ``runtime`` names kernels."""
    if runtime == "python":
        return lda_topics_python(docs, phi, spec, it)
    if runtime != "native":
        given = docs.select("doc_id", "words", "theta")
        return given.mapInArrow(kernels.lda_drawn(phi, spec, it), T.StructType([*given.schema, T.StructField("z", T.ArrayType(T.IntegerType()))]))
    t, p = spec.t, spec.prefix(it, "z")
    weights = lambda theta, w: F.zip_with(theta, F.slice("phi", (w - 1) * t + 1, t), lambda a, b: a * b)
    # bound once for the document: inside the inner function the optimizer would make the topic weights again for each token
    z = let(F.col("theta"), lambda theta: F.transform("words", lambda w, i: rng.categorical_cdf(weights(theta, w), *p, F.col("doc_id"), i + 1, rng=spec.rng)))
    return with_model(docs, lda.phi_row(docs.sparkSession, phi)).select("doc_id", "words", "theta", z.alias("z"))


def lda_counts_f(drawn: DataFrame, t: int) -> DataFrame:
    """(doc_id, f): topic counts of each document, in the row."""
    return drawn.select("doc_id", topic_counts(F.col("z"), t).alias("f"))


def topic_counts(z: Column, t: int) -> Column:
    """Tokens of each topic in an array of topics: the way between the first places of a topic and of the next in the sorted array, to which each
    topic is added once.  A function called for every token and topic would cost more than the draws."""
    ordered = F.sort_array(F.concat(z, F.sequence(F.lit(0), F.lit(t))))
    return let(ordered, lambda s: F.transform(F.sequence(F.lit(0), F.lit(t - 1)), lambda k: F.array_position(s, k + 1) - F.array_position(s, k) - 1))


def lda_counts_g(drawn: DataFrame) -> DataFrame:
    """(t, word, n)."""
    pairs = drawn.select(F.explode(F.arrays_zip("z", "words")).alias("x"))
    return pairs.groupBy(F.col("x.z").alias("t"), F.col("x.words").alias("word")).agg(F.count(F.lit(1)).alias("n"))


def lda_theta(drawn: DataFrame, spec: lda.Spec, it: int) -> DataFrame:
    """(doc_id, words, theta) with new topic weights drawn in the row."""
    f = F.transform(topic_counts(F.col("z"), spec.t), lambda n: n + F.lit(spec.alpha))
    return drawn.select("doc_id", "words", rng.dirichlet(f, *spec.prefix(it, "theta"), F.col("doc_id"), rng=spec.rng).alias("theta"))


def lda_topics_word(tokens: DataFrame, theta: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Element form (doc_id, pos, word, z): each token meets its document's weights by a join and its word's by another."""
    words = tokens.sparkSession.createDataFrame([(w + 1, list(map(float, phi[:, w]))) for w in range(spec.v)], "word int, ph array<double>")
    both = tokens.withColumn("word", F.col("word").cast("int")).join(F.broadcast(words), "word").join(theta.select("doc_id", "theta"), "doc_id")
    z = rng.categorical_cdf(F.zip_with("theta", "ph", lambda a, b: a * b), *spec.prefix(it, "z"), F.col("doc_id"), F.col("pos"), rng=spec.rng)
    return both.select("doc_id", "pos", "word", z.alias("z"))


# --- imputation ------------------------------------------------------------------------------------------------------


def impute_fill(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """``state`` with f filled: rows meet the factors of their (cluster, missing set)."""
    unit = float(1 << spec.bits)
    table = impute.factor_table(state, model, spec)
    both = state.join(F.broadcast(table), ["c", "mask"], "left")  # pairs that occur, bounded by MAX_FACTORS
    z = F.transform("f", lambda _, i: F.when(F.get("q", i).isNull(), rng.normal(*spec.prefix(it, "x"), F.col("id"), i, rng=spec.rng)).otherwise(0.0))

    def filled(zz):
        def cell(v, i):
            t = F.get(F.filter("terms", lambda s: s["i"] == i), F.lit(0))
            x = t["base"] + dot(t["gain"], F.transform("f", lambda y: y.cast("double") / unit)) + dot(t["noise"], zz)
            return F.when(F.get("q", i).isNull(), F.floor(x * unit + 0.5).cast("long")).otherwise(v)

        return F.transform("f", cell)

    return both.select("id", "q", "mask", F.when(F.col("mask") == 0, F.col("f")).otherwise(let(z, filled)).alias("f"), "c")


def impute_sweep(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, runtime: str = "native") -> DataFrame:
    """(id, q, mask, f, c) after a sweep: filled, then the cluster drawn."""
    if runtime == "python":
        return impute_sweep_python(state, model, spec, it)
    if runtime == "native" and impute.n_factors(state) > impute.MAX_FACTORS:
        runtime = "arrow"  # the same rows, with the factors made batch by batch
    if runtime != "native":
        return state.select("id", "q", "mask", "f", "c").mapInArrow(impute.kernel(model, spec, it), impute.state_ddl(state))
    filled = impute_fill(state, model, spec, it).select("id", F.col("q").alias("seen"), "mask", F.col("f").alias("q"))
    return gmm_assign(filled, model, spec, it, "native").select("id", F.col("seen").alias("q"), "mask", F.col("q").alias("f"), F.col("k").alias("c"))


def impute_stats(state: DataFrame, spec: gmm.Spec) -> DataFrame:
    return moments(state.select(F.col("c").alias("k"), F.col("f").alias("q")), spec.d, spec.wide)


# --- blocks: a map over blocks with the model in the closure, combined by key ------------------------------------------


def gmm_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    w = model.weights()
    mapped = kernels.block_udf(lambda ids, xs: kernels.gmm_cells(ids, xs, w, spec, it), kernels.cells_ddl(spec))
    return kernels.unpacked_sums(sum_arrays(blocks.select(F.explode(mapped("ids", "xs")).alias("c")).select("c.k", "c.m"), ["k"], ["m"], spec.wide), spec.d)


def blasso_sse_blocks(blocks: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    mean = data.mean
    mapped = kernels.block_udf(lambda xs, rs: kernels.block_sse(xs, rs, beta, mean), "double")
    return blocks.select(mapped("xs", "rs").alias("e")).agg(F.sum("e").alias("sse"))


def hmm_step_blocks(blocks: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Blocks with new states, and ``counts`` of each block."""
    mapped = kernels.block_udf(lambda ids, words, states: kernels.hmm_moved(ids, words, states, m, spec, it), kernels.HMM_MOVED)
    return blocks.select("block_id", "ids", "words", mapped("ids", "words", "states").alias("new")).select("block_id", "ids", "words", "new.*")


def hmm_counts_blocks(moved: DataFrame) -> DataFrame:
    return moved.select(F.explode("counts").alias("c")).select("c.*").groupBy("kind", "a", "b").agg(F.sum("n").alias("n"))


def lda_step_blocks(blocks: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Blocks with new topic weights, and ``counts`` of each block."""
    mapped = kernels.block_udf(lambda ids, words, theta: kernels.lda_moved(ids, words, theta, phi, spec, it), kernels.LDA_MOVED)
    return blocks.select("block_id", "ids", "words", mapped("ids", "words", "theta").alias("new")).select("block_id", "ids", "words", "new.*")


def lda_counts_blocks(moved: DataFrame) -> DataFrame:
    return moved.select(F.explode("counts").alias("c")).select("c.*").groupBy("t", "word").agg(F.sum("n").alias("n"))


def impute_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """Blocks with new values and clusters, and ``cells`` of statistics."""
    mapped = kernels.block_udf(lambda ids, masks, fs, cs: kernels.impute_moved(ids, masks, fs, cs, model, spec, it), kernels.impute_ddl(spec))
    return blocks.select("block_id", "ids", "masks", mapped("ids", "masks", "fs", "cs").alias("new")).select("block_id", "ids", "masks", "new.*")


def cells_sums(moved: DataFrame, spec: gmm.Spec) -> DataFrame:
    return kernels.unpacked_sums(sum_arrays(moved.select(F.explode("cells").alias("c")).select("c.k", "c.m"), ["k"], ["m"], spec.wide), spec.d)


# --- row at a time in Python -----------------------------------------------------------------------------------------


def blasso_sse_python(design: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    b, mean = [float(v) for v in beta], data.mean

    def square(q, r):
        e = r - mean - sum(x * v for x, v in zip(q, b, strict=True))
        return e * e

    return design.select(F.udf(square, "double")("q", "r").alias("e")).agg(F.sum("e").alias("sse"))


def _pick(weights: list[float], u: float) -> int:
    total = 0.0
    for w in weights:
        total += w
    goal, cum = u * total, 0.0
    for k, w in enumerate(weights):
        cum += w
        if cum > goal:
            return k
    return len(weights) - 1


def hmm_step_python(docs: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    emit, trans, start = m.emit.T.tolist(), m.trans.tolist(), m.start.tolist()

    def step(doc_id, words, states):
        new, draws = list(states), spec.draws(it, "y")
        for i, w in enumerate(words):
            if (i + 1) % 2 != it % 2:
                continue
            left = start if i == 0 else trans[states[i - 1]]
            right = [1.0] * spec.k if i == len(words) - 1 else [trans[s][states[i + 1]] for s in range(spec.k)]
            new[i] = _pick([a * e * c for a, e, c in zip(left, emit[w - 1], right, strict=True)], float(draws.uniforms(doc_id, i + 1)[0]))
        return new

    return docs.select("doc_id", "words", F.udf(step, "array<int>")("doc_id", "words", "states").alias("states"))


def lda_topics_python(docs: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    by_word = phi.T.tolist()

    def topics(doc_id, words, theta):
        draws = spec.draws(it, "z")
        return [_pick([a * b for a, b in zip(theta, by_word[w - 1], strict=True)], float(draws.uniforms(doc_id, i + 1)[0])) for i, w in enumerate(words)]

    return docs.select("doc_id", "words", "theta", F.udf(topics, "array<int>")("doc_id", "words", "theta").alias("z"))


def impute_sweep_python(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    def sweep(row_id, f, mask, c):
        filled, new = impute.sweep_block([row_id], np.array([f], np.int64), np.array([mask]), np.array([c]), model, spec, it)
        return filled[0].tolist(), int(new[0])

    new = F.udf(sweep, "struct<f:array<long>,c:int>")("id", "f", "mask", "c")
    return state.select("id", "q", "mask", new.alias("new")).select("id", "q", "mask", "new.f", "new.c")
