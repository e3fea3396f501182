"""Pull graph (S3): every vertex gathers views of its neighbours over stored edges, applies, and signals.

The naive form is kept on purpose: one edge for each point and cluster, one copy of the cluster's state gathered per edge.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.functions import rng
from chainframe.functions.rng import let
from chainframe.functions.vectors import sum_arrays
from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.styles import kernels
from chainframe.styles.dataflow import gmm_log_weights, moments_packed, state_weights, topic_counts


def gas(vertices: DataFrame, edges: DataFrame, view: Column, merge: dict[str, Column], apply: Callable[[DataFrame], DataFrame], signal: Column | None = None) -> DataFrame:
    """One gather-apply-scatter round: ``edges(src, dst)`` bring ``view`` of src to dst, ``merge`` aggregates it, ``apply`` makes new vertices.

    With ``signal`` (over src's columns) only the edges whose source signals are followed.
    """
    sources = vertices.select(F.col("vid").alias("src"), view.alias("view"), *([signal.alias("on")] if signal is not None else []))
    followed = edges.join(sources, "src")
    if signal is not None:
        followed = followed.where("on")
    gathered = followed.groupBy(F.col("dst").alias("vid")).agg(*[c.alias(n) for n, c in merge.items()])
    return apply(vertices.join(gathered, "vid", "left"))


def map_reduce_vertices(vertices: DataFrame, value: Column, reduce: Callable[[Column], Column]) -> DataFrame:
    """One value over all vertices, before the chain starts."""
    return vertices.select(value.alias("v")).agg(reduce(F.col("v")).alias("v"))


def transform_vertices(vertices: DataFrame, **columns: Column) -> DataFrame:
    return vertices.withColumns(columns)


def centred(design: DataFrame) -> DataFrame:
    """(id, q, r, y): data vertices with their response centred: a map-reduce for the mean, then a transform of every vertex."""
    mean = map_reduce_vertices(design, F.col("r").cast("double"), F.avg)
    return transform_vertices(design, y=F.col("r") - mean.select("v").scalar())


def init_membership(points: DataFrame, model: gmm.Model, spec: gmm.Spec, how: str = "sample") -> DataFrame:
    """(id, q, k): the clusters that the chain starts from, drawn from the first model (``sample``) or uniformly."""
    if how == "uniform":
        return transform_vertices(points, k=F.floor(rng.uniform(*spec.prefix(0, "c0"), F.col("id"), rng=spec.rng) * float(spec.k)).cast("int"))
    if how != "sample":
        raise ValueError("how is sample or uniform")
    drawn = gmm_members(points, model, spec, 0)[0].where("kind = 'data'").select(F.col("id").alias("vertex"), "k")
    return points.join(drawn, points["id"].cast("string") == drawn["vertex"]).select(*points.columns, "k")


def degrees(edges: DataFrame) -> DataFrame:
    """(vid, n_in, n_out)."""
    ends = edges.select(F.col("src").alias("vid"), F.lit(0).alias("i"), F.lit(1).alias("o")).union(edges.select("dst", F.lit(1), F.lit(0)))
    return ends.groupBy("vid").agg(F.sum("i").cast("long").alias("n_in"), F.sum("o").cast("long").alias("n_out"))


def gmm_graph(points: DataFrame, model: gmm.Model) -> tuple[DataFrame, DataFrame]:
    """Vertices (vid, kind, id, q, k, w) and the complete bipartite edges, cluster to point."""
    spark = points.sparkSession
    clusters = spark.createDataFrame([(f"c{k}", "cluster", None, None, k, list(map(float, w))) for k, w in enumerate(model.weights())], "vid string, kind string, id string, q array<long>, k int, w array<double>")
    data = points.select(F.concat(F.lit("p"), F.col("id").cast("string")).alias("vid"), F.lit("data").alias("kind"), F.col("id").cast("string").alias("id"), "q", F.lit(None).cast("int").alias("k"), F.lit(None).cast("array<double>").alias("w"))
    edges = data.select(F.col("vid").alias("dst")).crossJoin(F.broadcast(clusters.select(F.col("vid").alias("src"))))  # K rows
    return data.unionByName(clusters), edges.select("src", "dst")


def gmm_members(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> tuple[DataFrame, DataFrame]:
    """Vertices after every point has gathered the weights of all clusters over its edges and drawn its own, and the edges."""
    vertices, edges = gmm_graph(points, model)
    copies = {"ws": F.sort_array(F.collect_list("view"))}

    def drawn(v: DataFrame) -> DataFrame:
        w = F.transform("ws", lambda s: s["w"])
        weights = let(gmm_log_weights(w, F.col("q"), spec.bits), lambda s: let(F.array_max(s), lambda m: F.transform(s, lambda x: F.exp(x - m))))
        return v.withColumn("k", F.when(F.col("kind") == "data", rng.categorical_cdf(weights, *spec.prefix(it, "c"), F.col("id"), rng=spec.rng)).otherwise(F.col("k"))).drop("ws")

    return gas(vertices, edges, F.struct("k", "w"), copies, drawn), edges


def gmm_sweep(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    moved, edges = gmm_members(points, model, spec, it)
    # clusters gather the points that chose them: the edge is followed backwards where it matches
    chosen = moved.where("kind = 'data'").select(F.concat(F.lit("c"), F.col("k").cast("string")).alias("src"), F.col("vid").alias("dst"), "k", "q")
    gathered = edges.join(chosen, ["src", "dst"]).select("k", moments_packed(F.col("q"), spec.wide).alias("m"))
    return kernels.unpacked_sums(sum_arrays(gathered, ["k"], ["m"], spec.wide), spec.d)


def stale_view(history: list[gmm.Model], staleness: int) -> list[gmm.Model]:
    """The model versions, newest first, that a vertex may see in asynchronous order: up to ``staleness`` sweeps old."""
    return [history[max(0, len(history) - 1 - s)] for s in range(staleness + 1)]


def gmm_sweep_stale(points: DataFrame, history: list[gmm.Model], spec: gmm.Spec, it: int, staleness: int) -> DataFrame:
    """A sweep in which each point sees one of the last versions of the clusters, by a hash of its id: asynchronous order with a bound.

    Not exact as a chain; with ``staleness`` 0 it is the synchronous sweep.
    """
    seen = F.pmod(F.xxhash64(F.col("id"), F.lit(it)), F.lit(staleness + 1))
    parts = [gmm_sweep(points.where(seen == s), m, spec, it) for s, m in enumerate(stale_view(history, staleness))]
    both = parts[0]
    for more in parts[1:]:
        both = both.union(more)
    packed = both.select("k", F.concat(F.array(F.col("n").cast(kernels.whole(spec))), "s1", "s2").alias("m"))
    return kernels.unpacked_sums(sum_arrays(packed, ["k"], ["m"], spec.wide), spec.d)


def blasso_sse(design: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    """Data vertices gather the centre's coefficients over their edge; the centre gathers their squared residuals."""
    centre = design.sparkSession.createDataFrame([("b", list(map(float, beta)))], "src string, beta array<double>")
    edges = design.select(F.lit("b").alias("src"), F.col("id").alias("dst"))
    got = edges.join(F.broadcast(centre), "src").select(F.col("dst").alias("id"), "beta").join(design, "id")
    fit = F.aggregate(F.zip_with("q", "beta", lambda v, b: v.cast("double") * b), F.lit(0.0), lambda a, x: a + x)
    e = got.select((F.col("r").cast("double") - F.lit(data.mean) - fit).alias("e"))
    return e.agg(F.sum(F.col("e") * F.col("e")).alias("sse"))


def _gathered(docs: DataFrame, states: DataFrame) -> DataFrame:
    """Documents with the views of all state (or topic) vertices: a copy for each document, over stored edges."""
    edges = docs.select(F.col("doc_id").alias("dst")).crossJoin(F.broadcast(states.select(F.col("s").alias("src"))))  # K rows
    views = edges.join(states, F.col("src") == F.col("s")).groupBy(F.col("dst").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct("s", *[c for c in states.columns if c != "s"]))).alias("views"))
    return docs.join(views, "doc_id")


def hmm_step(docs: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Document vertices gather emissions, transitions and start of every state vertex."""
    arr = lambda x: [float(v) for v in x]
    states = docs.sparkSession.createDataFrame([(s, arr(m.emit[s]), arr(m.trans[s]), float(m.start[s])) for s in range(spec.k)], "s int, emit array<double>, trans array<double>, start double")
    got = _gathered(docs, states)
    p = spec.prefix(it, "y")

    def one(w, i):
        before, after = F.coalesce(F.get("states", i - 1), F.lit(0)), F.get("states", i + 1)
        left = F.when(i == 0, F.transform("views", lambda v: v["start"])).otherwise(F.get("views", before)["trans"])
        right = F.transform("views", lambda v: F.coalesce(F.get(v["trans"], after), F.lit(1.0)))
        pick = rng.categorical_cdf(state_weights(left, F.transform("views", lambda v: F.get(v["emit"], w - 1)), right), *p, F.col("doc_id"), i + 1, rng=spec.rng)
        return F.when(hmm.is_updated(i + 1, it), pick).otherwise(F.get("states", i))

    return got.select("doc_id", "words", F.transform("words", one).alias("states"))


def lda_topics(docs: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Document vertices gather the words of every topic vertex: (doc_id, words, theta, z)."""
    topics = docs.sparkSession.createDataFrame([(t, [float(x) for x in row]) for t, row in enumerate(phi)], "s int, phi array<double>")
    got = _gathered(docs, topics)
    z = F.transform("words", lambda w, i: rng.categorical_cdf(F.zip_with("theta", F.transform("views", lambda v: F.get(v["phi"], w - 1)), lambda a, b: a * b), *spec.prefix(it, "z"), F.col("doc_id"), i + 1, rng=spec.rng))
    return got.select("doc_id", "words", "theta", z.alias("z"))


def hmm_gather(docs: DataFrame, spec: hmm.Spec) -> DataFrame:
    """(s, f, g, h): what each state vertex gathers from the documents over its edges: counts by word, starts, counts by next state."""
    ends = F.arrays_zip(F.col("states").alias("s"), F.col("words").alias("w"), F.slice("states", 2, 1 << 30).alias("t"))
    sent = docs.select(F.posexplode(ends).alias("i", "x")).select(F.col("x.s").alias("src"), "i", F.col("x.w").alias("w"), F.col("x.t").alias("t"))
    f = sent.groupBy("src", F.col("w").alias("b")).agg(F.count(F.lit(1)).alias("n")).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("b", "n"))).alias("f"))
    h = sent.where("t is not null").groupBy("src", F.col("t").alias("b")).agg(F.count(F.lit(1)).alias("n")).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("b", "n"))).alias("h"))
    g = sent.groupBy("src").agg(F.count_if(F.col("i") == 0).alias("g"))
    states = docs.sparkSession.range(spec.k).select(F.col("id").cast("int").alias("s"))
    return states.join(f.withColumnRenamed("src", "s"), "s", "left").join(g.withColumnRenamed("src", "s"), "s", "left").join(h.withColumnRenamed("src", "s"), "s", "left")


def hmm_counts(docs: DataFrame, spec: hmm.Spec) -> DataFrame:
    """(kind, a, b, n) from what the state vertices hold."""
    v = hmm_gather(docs, spec)
    of = lambda kind, entries: v.select(F.lit(kind).alias("kind"), F.col("s").alias("a"), F.explode(entries).alias("b", "n"))
    return of("f", "f").union(v.where("g > 0").select(F.lit("g").alias("kind"), F.col("s").alias("a"), F.lit(0).alias("b"), F.col("g").alias("n"))).union(of("h", "h"))


def lda_counts_g(drawn: DataFrame) -> DataFrame:
    """(t, word, n): topic vertices gather the words that documents drew for them."""
    sent = drawn.select(F.explode(F.arrays_zip(F.col("z").alias("src"), F.col("words").alias("word"))).alias("x")).select("x.*")
    return sent.groupBy(F.col("src").alias("t"), "word").agg(F.count(F.lit(1)).alias("n"))


def lda_theta(drawn: DataFrame, spec: lda.Spec, it: int) -> DataFrame:
    """(doc_id, words, theta): each document vertex draws its weights from the counts of its own topics."""
    n = F.transform(topic_counts(F.col("z"), spec.t), lambda n: n + F.lit(spec.alpha))
    return transform_vertices(drawn, theta=rng.dirichlet(n, *spec.prefix(it, "theta"), F.col("doc_id"), rng=spec.rng)).select("doc_id", "words", "theta")


def impute_sweep(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """Points gather mean and covariance from their own cluster's vertex and fill themselves, then gather all clusters and draw."""
    clusters = state.sparkSession.createDataFrame([(f"c{k}", [float(v) for v in model.mu[k]], [float(v) for v in model.sigma[k].ravel()]) for k in range(spec.k)], "vid string, mu array<double>, sigma array<double>")
    data = state.select(F.concat(F.lit("p"), F.col("id").cast("string")).alias("vid"), "id", "q", "mask", "f", "c")
    edges = data.where("mask > 0").select(F.concat(F.lit("c"), F.col("c").cast("string")).alias("src"), F.col("vid").alias("dst"))  # to the chosen cluster only
    vertices = data.unionByName(clusters, allowMissingColumns=True)

    def fill(ids: pd.Series, f: pd.Series, mask: pd.Series, view: pd.DataFrame) -> pd.Series:
        out, d = f.copy(), spec.d
        keys = pd.Series([(int(m), tuple(mu) if mu is not None else None) for m, mu in zip(mask, view["mu"], strict=True)])
        for key in set(keys):
            if not key[0]:
                continue
            rows = np.flatnonzero([k == key for k in keys])
            own = gmm.Model(np.ones(1), np.array([key[1]]), np.array(view["sigma"].iloc[rows[0]]).reshape(1, d, d))
            new = impute.fill_block(ids.iloc[rows].tolist(), kernels.nested(f.iloc[rows].tolist(), np.int64), np.full(len(rows), key[0]), np.zeros(len(rows), int), own, spec, it)
            for r, values in zip(rows, new.tolist(), strict=True):
                out.iloc[r] = values
        return out

    def apply(v: DataFrame) -> DataFrame:
        return v.where(F.col("id").isNotNull()).select("id", "q", "mask", F.pandas_udf(fill, "array<long>")("id", "f", "mask", "view").alias("f"))

    filled = gas(vertices, edges, F.struct("mu", "sigma"), {"view": F.first("view")}, apply)
    moved, _ = gmm_members(filled.select("id", F.col("f").alias("q")), model, spec, it)
    drawn = moved.where("kind = 'data'").select(F.col("id").alias("vertex"), F.col("k").alias("c"))
    return filled.join(drawn, filled["id"].cast("string") == drawn["vertex"]).select("id", "q", "mask", "f", "c")


def impute_stats(state: DataFrame, spec: gmm.Spec) -> DataFrame:
    """Clusters gather the filled points that chose them."""
    return kernels.unpacked_sums(sum_arrays(state.select(F.col("c").alias("k"), moments_packed(F.col("f"), spec.wide).alias("m")), ["k"], ["m"], spec.wide), spec.d)


# --- blocks: one view of each cluster, state or topic per block, gathered over one edge each ------------------------------


def gather_blocks(blocks: DataFrame, centres: DataFrame, apply: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Blocks after one round in which each gathers the views (``view``, ordered by its first field) of all ``centres``."""
    vertices = blocks.select(F.concat(F.lit("b"), F.col("block_id").cast("string")).alias("vid"), "*").unionByName(centres, allowMissingColumns=True)
    edges = blocks.select(F.concat(F.lit("b"), F.col("block_id").cast("string")).alias("dst")).crossJoin(F.broadcast(centres.select(F.col("vid").alias("src"))))  # K rows
    return gas(vertices, edges.select("src", "dst"), F.col("view"), {"views": F.sort_array(F.collect_list("view"))}, lambda v: apply(v.where("block_id is not null")))


def scatter_back(moved: DataFrame, cells: Column, centre: str) -> DataFrame:
    """What centres gather from the blocks: one row for each cell of a block that belongs to a centre, by its edge."""
    return moved.select(F.concat(F.lit("b"), F.col("block_id").cast("string")).alias("src"), F.explode(cells).alias("c")).withColumn("dst", F.concat(F.lit("c"), F.col(f"c.{centre}").cast("string")))


def gmm_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    centres = blocks.sparkSession.createDataFrame([(f"c{k}", (k, [float(v) for v in w])) for k, w in enumerate(model.weights())], "vid string, view struct<k:int,w:array<double>>")
    draw = kernels.block_udf(lambda ids, xs, views: kernels.gmm_cells(ids, xs, kernels.nested([v["w"] for v in views], np.float64), spec, it), kernels.cells_ddl(spec))
    moved = gather_blocks(blocks, centres, lambda v: v.select("block_id", draw("ids", "xs", "views").alias("cells")))
    return cells_sums(moved, spec)


def cells_sums(moved: DataFrame, spec: gmm.Spec) -> DataFrame:
    gathered = scatter_back(moved, F.col("cells"), "k").select("c.k", "c.m")
    return kernels.unpacked_sums(sum_arrays(gathered, ["k"], ["m"], spec.wide), spec.d)


def blasso_sse_blocks(blocks: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    mean = data.mean
    centre = blocks.sparkSession.createDataFrame([("c0", (0, [float(v) for v in beta]))], "vid string, view struct<k:int,b:array<double>>")
    square = kernels.block_udf(lambda xs, rs, views: kernels.block_sse(xs, rs, np.asarray(views[0]["b"]), mean), "double")
    return gather_blocks(blocks, centre, lambda v: v.select("block_id", square("xs", "rs", "views").alias("e"))).agg(F.sum("e").alias("sse"))


def hmm_step_blocks(blocks: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Blocks with new states, and ``counts`` of each block."""
    arr = lambda x: [float(v) for v in x]
    centres = blocks.sparkSession.createDataFrame([(f"c{s}", (s, arr(m.emit[s]), arr(m.trans[s]), float(m.start[s]))) for s in range(spec.k)], "vid string, view struct<s:int,emit:array<double>,trans:array<double>,start:double>")

    def step(ids, words, states, views):
        own = hmm.Model(kernels.nested([v["emit"] for v in views], np.float64), kernels.nested([v["trans"] for v in views], np.float64), np.array([v["start"] for v in views]))
        return kernels.hmm_moved(ids, words, states, own, spec, it)

    udf = kernels.block_udf(step, kernels.HMM_MOVED)
    return gather_blocks(blocks, centres, lambda v: v.select("block_id", "ids", "words", udf("ids", "words", "states", "views").alias("new"))).select("block_id", "ids", "words", "new.*")


def hmm_counts_blocks(moved: DataFrame) -> DataFrame:
    return scatter_back(moved, F.col("counts"), "a").groupBy("c.kind", "c.a", "c.b").agg(F.sum("c.n").alias("n"))


def lda_step_blocks(blocks: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Blocks with new topic weights, and ``counts`` of each block."""
    centres = blocks.sparkSession.createDataFrame([(f"c{t}", (t, [float(v) for v in row])) for t, row in enumerate(phi)], "vid string, view struct<t:int,phi:array<double>>")
    udf = kernels.block_udf(lambda ids, words, theta, views: kernels.lda_moved(ids, words, theta, kernels.nested([v["phi"] for v in views], np.float64), spec, it), kernels.LDA_MOVED)
    return gather_blocks(blocks, centres, lambda v: v.select("block_id", "ids", "words", udf("ids", "words", "theta", "views").alias("new"))).select("block_id", "ids", "words", "new.*")


def lda_counts_blocks(moved: DataFrame) -> DataFrame:
    return scatter_back(moved, F.col("counts"), "t").groupBy("c.t", "c.word").agg(F.sum("c.n").alias("n"))


def impute_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """Blocks with new values and clusters, and ``cells`` of statistics."""
    centres = blocks.sparkSession.createDataFrame([(f"c{k}", (k, float(model.pi[k]), [float(v) for v in model.mu[k]], [float(v) for v in model.sigma[k].ravel()])) for k in range(spec.k)], "vid string, view struct<k:int,pi:double,mu:array<double>,sigma:array<double>>")

    def sweep(ids, masks, fs, cs, views):
        own = gmm.Model(np.array([v["pi"] for v in views]), kernels.nested([v["mu"] for v in views], np.float64), kernels.nested([v["sigma"] for v in views], np.float64).reshape(-1, spec.d, spec.d))
        return kernels.impute_moved(ids, masks, fs, cs, own, spec, it)

    udf = kernels.block_udf(sweep, kernels.impute_ddl(spec))
    return gather_blocks(blocks, centres, lambda v: v.select("block_id", "ids", "masks", udf("ids", "masks", "fs", "cs", "views").alias("new"))).select("block_id", "ids", "masks", "new.*")
