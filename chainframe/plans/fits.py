"""Whole chains: start, sweeps, trace, for each model, style, granularity and runtime.

Every style runs at every granularity that ``FORMS`` lists for a model; asking for another one is an error, never a silent change.  ``block``
packs rows in blocks first (``n_blocks``; by default as many as the number of rows asks for).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.operators import linalg
from chainframe.plans.chain import ChainResult, ChainRunner, Materializer, broadcast_or_partition, runtime_for
from chainframe.plans.metrics import model_bytes
from chainframe.styles import dataflow, pullgraph, pushgraph, relational, superblock

MODULES = {"dataflow": dataflow, "relational": relational, "pullgraph": pullgraph, "pushgraph": pushgraph, "superblock": superblock}
STYLES = tuple(MODULES)
#: Granularities of each style by model; the first is taken where none is asked for.
_POINTS = {s: ("point", "block") for s in STYLES if s != "superblock"} | {"superblock": ("block",)}
_SEQUENCES = {"dataflow": ("document", "element", "block"), "relational": ("document", "element", "block"), "pullgraph": ("document", "block"), "pushgraph": ("document", "element", "block"), "superblock": ("block",)}
FORMS = {"gmm": _POINTS, "blasso": _POINTS, "impute": _POINTS, "hmm": _SEQUENCES, "lda": _SEQUENCES}


def form(model: str, style: str, granularity: str | None) -> str:
    """The granularity to run: what is asked for, if the style has it."""
    if style not in FORMS[model]:
        raise ValueError(f"style is one of {', '.join(STYLES)}")
    known = FORMS[model][style]
    if granularity is not None and granularity not in known:
        raise ValueError(f"{model} in style {style} runs at granularity {' or '.join(known)}, not {granularity}")
    return granularity or known[0]


def keyed(df: DataFrame, rng: str, col: str = "id") -> DataFrame:
    """``df`` with keys that the generator takes: the counter one needs whole numbers, so other keys are hashed."""
    return df.withColumn(col, F.xxhash64(col)) if rng == "counter" and dict(df.dtypes)[col] not in ("bigint", "int", "smallint", "tinyint") else df


def _sendable(model: str, **sizes: int) -> None:
    if broadcast_or_partition(b := model_bytes(model, **sizes)) != "broadcast":
        raise ValueError(f"a model of {b} bytes is too large to send to every executor; use smaller parameters or lda.draw_phi_table and joins")


# --- mixture ---------------------------------------------------------------------------------------------------------


def gmm_stats(style: str, data: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, runtime: str | None = None) -> DataFrame:
    """(k, n, s1, s2) of a sweep in a style; ``data`` may be packed."""
    packed = "xs" in data.columns
    if style == "superblock":
        return superblock.gmm_sweep(data, model, spec, it, "packed" if packed else "arrow")
    if packed:
        return MODULES[style].gmm_sweep_blocks(data, model, spec, it)
    if style == "dataflow":
        return dataflow.gmm_sweep(data, model, spec, it, runtime or runtime_for(spec.d, spec.k))
    return MODULES[style].gmm_sweep(data, model, spec, it)


def fit_gmm(points: DataFrame, spec: gmm.Spec, style: str = "dataflow", runtime: str | None = None, n_iter: int = 5, n_blocks: int | None = None, granularity: str | None = None, **runner) -> ChainResult:
    """One job per sweep over immutable points (cached by the caller, or scanned again)."""
    block = form("gmm", style, granularity) == "block"
    points = keyed(points, spec.rng)
    held: dict = {}

    def begin() -> gmm.Model:
        held["h"] = gmm.hyper(points, spec)
        held["data"] = superblock.pack(points, n_blocks).persist() if block else points
        return gmm.init(held["h"], spec)

    def sweep(model: gmm.Model, i: int) -> gmm.Model:
        if "h" not in held:
            begin()
        stats = gmm_stats(style, held["data"], model, spec, i, runtime)
        if style == "relational":  # parameters as a random table too
            stats = stats.persist()
            s = gmm.collect_stats(stats, spec)
            drawn = {r["k"]: r for r in relational.gmm_draw_params(stats, model, held["h"], spec, i).collect()}
            stats.unpersist()
            mu, sigma = np.array([drawn[k]["mu"] for k in range(spec.k)]), np.zeros((spec.k, spec.d, spec.d))
            for k in range(spec.k):
                for (a, b), v in zip(gmm.triangle(spec.d), drawn[k]["sigma"], strict=True):
                    sigma[k, a, b] = sigma[k, b, a] = v
            pi = spec.draws(i, "pi").dirichlets(spec.alpha + np.array([[float(v) for v in s.n]]), "p")[0]
            return gmm.Model(pi, mu, sigma)
        return gmm.draw_params(gmm.collect_stats(stats, spec), model, held["h"], spec, i)

    try:
        return ChainRunner(begin, sweep, lambda m, i: gmm.trace_rows(m, spec, i), n_iter, save=gmm.save, load=gmm.load, **runner).run()
    finally:
        if block and "data" in held:
            held["data"].unpersist()


# --- Lasso -----------------------------------------------------------------------------------------------------------


def fit_blasso(design: DataFrame, spec: blasso.Spec, style: str = "dataflow", sse: str = "pass", gram: str | None = None, n_iter: int = 5, granularity: str | None = None, runtime: str = "native", n_blocks: int | None = None, **runner) -> ChainResult:
    """Start: the exact Gram matrix (in the style's own way unless ``gram`` names one); sweeps: the driver, and a pass for the residuals."""
    block = form("blasso", style, granularity) == "block" and style != "superblock"
    own = {"dataflow": "rowouter", "relational": "longform", "pullgraph": "blocked", "pushgraph": "push", "superblock": "blocked"}[style]
    held: dict = {}

    def begin() -> blasso.Model:
        held["data"] = linalg.regression_data(design, spec.p, gram or ("blocked" if block else own))
        if sse == "pass":
            held["rows"] = superblock.pack_design(design, n_blocks).persist() if block else design
        return blasso.init(held["data"], spec)

    def squares(beta: np.ndarray) -> float:
        if block:
            table = MODULES[style].blasso_sse_blocks(held["rows"], held["data"], beta)
        elif style == "dataflow":
            table = dataflow.blasso_sse(held["rows"], held["data"], beta, runtime)
        else:
            table = MODULES[style].blasso_sse(held["rows"], held["data"], beta)
        return float(table.first()["sse"])

    def sweep(model: blasso.Model, i: int) -> blasso.Model:
        if "data" not in held:
            begin()
        return blasso.sweep(held["data"], model, spec, i, squares if sse == "pass" else None)

    try:
        return ChainRunner(begin, sweep, lambda m, i: blasso.trace_rows(m, spec, i), n_iter, save=blasso.save, load=blasso.load, **runner).run()
    finally:
        if block and "rows" in held:
            held["rows"].unpersist()


# --- hidden Markov model ---------------------------------------------------------------------------------------------


def hmm_step(style: str, granularity: str, df: DataFrame, m: hmm.Model, spec: hmm.Spec, i: int, runtime: str = "native") -> DataFrame:
    """The state of a chain after a sweep: tokens, documents or blocks (with the counts of each block)."""
    if granularity == "block":
        return df.mapInArrow(superblock.kernels.hmm_both(m, spec, i), superblock.kernels.TAGGED) if style == "superblock" else MODULES[style].hmm_step_blocks(df.drop("counts"), m, spec, i)
    if granularity == "element":
        return {"dataflow": dataflow.hmm_step_word, "relational": relational.hmm_step, "pushgraph": pushgraph.hmm_step}[style](df, m, spec, i)
    if style == "dataflow":
        return dataflow.hmm_step(df, m, spec, i, runtime)
    return {"relational": relational.hmm_step_docs, "pullgraph": pullgraph.hmm_step, "pushgraph": pushgraph.hmm_step_docs}[style](df, m, spec, i)


def hmm_counts(style: str, granularity: str, df: DataFrame, spec: hmm.Spec) -> DataFrame:
    """(kind, a, b, n) of such a state, each style in its own way."""
    if granularity == "block":
        return df.where("kind <> 'y'").groupBy("kind", "a", "b").agg(F.sum("n").alias("n")) if style == "superblock" else MODULES[style].hmm_counts_blocks(df)
    if granularity == "element":
        return {"dataflow": dataflow.hmm_counts_word, "relational": relational.hmm_counts, "pushgraph": pushgraph.hmm_counts}[style](df)
    if style in ("pullgraph", "pushgraph"):
        return pullgraph.hmm_counts(df, spec) if style == "pullgraph" else pushgraph.hmm_counts_docs(df, spec)
    return relational.hmm_counts(df) if style == "relational" else dataflow.hmm_counts(df)


def hmm_start(style: str, granularity: str, docs: DataFrame, spec: hmm.Spec, n_blocks: int | None = None) -> DataFrame:
    """The first state of a chain: random states in the form that the style keeps."""
    first = hmm.init_states(docs, spec)
    if granularity == "block":
        return first if style == "superblock" else superblock.pack_docs(first, n_blocks)
    return dataflow.hmm_tokens(first) if granularity == "element" or style == "relational" else first


def fit_hmm(docs: DataFrame, spec: hmm.Spec, style: str = "dataflow", granularity: str | None = None, runtime: str = "native", n_iter: int = 3, n_blocks: int | None = None, **runner) -> ChainResult:
    """``docs`` (doc_id, words).  State: tokens, documents or blocks with their states, one versioned table per sweep."""
    granularity = form("hmm", style, granularity)
    _sendable("hmm", k=spec.k, v=spec.v)
    docs = keyed(docs, spec.rng, "doc_id")
    state = Materializer(docs.sparkSession, f"hmm_{style}")

    def plain(df: DataFrame) -> DataFrame:
        return df.where("kind = 'y'").select("doc_id", "words", "states") if "kind" in df.columns else df

    def begin():
        return state.keep(hmm_start(style, granularity, docs, spec, n_blocks), 0), None, 0

    def counted(df: DataFrame) -> DataFrame:
        if granularity == "block" and "counts" not in df.columns and "kind" not in df.columns:  # the start: counted from the documents
            return dataflow.hmm_counts(df if style == "superblock" else df.select(F.explode(F.arrays_zip("ids", "words", "states")).alias("s")).select(F.col("s.ids").alias("doc_id"), "s.words", "s.states"))
        return hmm_counts(style, granularity, df, spec)

    def sweep(s, i):
        df, _, _ = s
        model = hmm.next_params(counted(df), spec, i)
        return state.keep(hmm_step(style, granularity, plain(df), model, spec, i, runtime), i), model, i

    save = lambda s: {"path": state.table.path(s[2]), "model": [s[1].emit.tolist(), s[1].trans.tolist(), s[1].start.tolist()], "i": s[2]}
    load = lambda x: (docs.sparkSession.read.parquet(x["path"]), hmm.Model(*map(np.array, x["model"])), x["i"])
    return ChainRunner(begin, sweep, lambda s, i: hmm.trace_rows(s[1], spec, i), n_iter, save=save, load=load, **runner).run()


# --- topics ----------------------------------------------------------------------------------------------------------


def _tokens(df: DataFrame) -> DataFrame:
    return df.select("doc_id", F.posexplode("words").alias("p", "word")).select("doc_id", (F.col("p") + 1).alias("pos"), "word")


def lda_sweep(style: str, granularity: str, df: DataFrame, phi: np.ndarray, spec: lda.Spec, i: int, keep, runtime: str = "native") -> tuple[DataFrame, DataFrame]:
    """New documents (or blocks) with their topic weights, kept by ``keep``, and the counts (t, word, n) of the sweep."""
    if granularity == "block":
        if style == "superblock":
            tagged = keep(superblock.lda_step(df, phi, spec, i))
            return tagged.where("kind = 'd'").select("doc_id", "words", "theta"), superblock.lda_counts_g(tagged)
        moved = keep(MODULES[style].lda_step_blocks(df.drop("counts"), phi, spec, i))
        return moved, pushgraph.lda_counts_blocks(moved, spec) if style == "pushgraph" else MODULES[style].lda_counts_blocks(moved)
    if style == "pushgraph" and granularity == "document":
        tagged = keep(pushgraph.lda_step_docs(df, phi, spec, i))
        return tagged.where("kind = 'd'").select("doc_id", "words", "theta"), pushgraph.lda_counts_g(tagged, spec)
    tokens, base = _tokens(df), df.select("doc_id", "words")
    if style == "relational":
        weights = df.select("doc_id", F.posexplode("theta").alias("t", "p"))
        z = keep((relational.lda_topics_docs if granularity == "document" else relational.lda_topics)(tokens, weights, phi, spec, i), "z")
        rows = relational.lda_theta(z, base, spec, i).groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("t", "p"))).alias("ps"))
        return keep(base.join(rows, "doc_id").select("doc_id", "words", F.transform("ps", lambda s: s["p"]).alias("theta"))), relational.lda_counts_g(z)
    if granularity == "element":
        if style == "pushgraph":
            z = keep(pushgraph.lda_topics_word(tokens, df, phi, spec, i), "z")
            return keep(pushgraph.lda_theta_word(z, base, spec, i)), pushgraph.lda_counts_word(z, spec)
        z = keep(dataflow.lda_topics_word(tokens, df, phi, spec, i), "z")
        packed = z.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pos", "z"))).alias("zs")).select("doc_id", F.transform("zs", lambda x: x["z"]).alias("z"))
        drawn = df.join(packed, "doc_id", "left").withColumn("z", F.coalesce("z", F.array().cast("array<int>")))
        return keep(dataflow.lda_theta(drawn, spec, i)), z.groupBy(F.col("z").alias("t"), "word").agg(F.count(F.lit(1)).alias("n"))
    # topics of this sweep only: read for the counts and for the weights
    drawn = keep(pullgraph.lda_topics(df, phi, spec, i) if style == "pullgraph" else dataflow.lda_topics(df, phi, spec, i, runtime), "z")
    module = pullgraph if style == "pullgraph" else dataflow
    return keep(module.lda_theta(drawn, spec, i)), module.lda_counts_g(drawn)


def fit_lda(docs: DataFrame, spec: lda.Spec, style: str = "dataflow", granularity: str | None = None, n_iter: int = 3, runtime: str = "native", n_blocks: int | None = None, **runner) -> ChainResult:
    """``docs`` (doc_id, words).  State: topic weights of documents (topics of tokens live for a sweep only) and the words of topics."""
    granularity = form("lda", style, granularity)
    _sendable("lda", k=spec.t, v=spec.v)
    docs = keyed(docs, spec.rng, "doc_id")
    state, topics = Materializer(docs.sparkSession, f"lda_{style}"), Materializer(docs.sparkSession, f"lda_{style}_z")

    def begin():
        first = lda.init_theta(docs.select("doc_id", "words"), spec)
        packed = granularity == "block" and style != "superblock"
        return state.keep(superblock.pack_docs(first, n_blocks) if packed else first, 0), lda.init_phi(spec), 0

    def sweep(s, i):
        df, phi, _ = s
        new, counts = lda_sweep(style, granularity, df, phi, spec, i, lambda d, what="d": (state if what == "d" else topics).keep(d, i), runtime)
        return new, lda.next_phi(counts, spec, i), i

    def rows(s, i):
        return [(spec.chain, i, "phi", [t, int(w)], float(s[1][t, w])) for t in range(spec.t) for w in np.argsort(-s[1][t], kind="stable")[:10]]

    def load(x):
        df = docs.sparkSession.read.parquet(x["path"])
        return df.where("kind = 'd'").select("doc_id", "words", "theta") if "kind" in df.columns else df, np.array(x["phi"]), x["i"]

    return ChainRunner(begin, sweep, rows, n_iter, save=lambda s: {"path": state.table.path(s[2]), "phi": s[1].tolist(), "i": s[2]}, load=load, **runner).run()


def fit_lda_collapsed_stale(docs: DataFrame, spec: lda.Spec, n_iter: int = 3) -> np.ndarray:
    """Counts (topic, word) that sweep ``n_iter`` of the collapsed sampler starts from, over all of ``docs`` (doc_id, words).

    Counts are frozen during a sweep, so each block of documents is drawn by itself; the counts of tasks are summed between
    sweeps.  Not exact as a chain.  State: the topics of tokens, one row per document.
    """
    from chainframe.styles import kernels

    keep = Materializer(docs.sparkSession, "lda_collapsed")
    state, g = docs.select("doc_id", "words"), None
    for i in range(n_iter):
        tagged = keep.keep(state.mapInArrow(kernels.lda_collapsed(g, spec, i), kernels.LDA_COLLAPSED), i)
        state, g = tagged.where("kind = 'd'").select("doc_id", "words", "z"), lda.collect_g(superblock.lda_counts_g(tagged), spec)
    return g


# --- imputation ------------------------------------------------------------------------------------------------------


def impute_step(style: str, granularity: str, df: DataFrame, model: gmm.Model, spec: gmm.Spec, i: int, runtime: str = "native") -> DataFrame:
    """The state of a chain after a sweep: points, or blocks with cells of statistics."""
    if granularity == "block" and style != "superblock":
        return MODULES[style].impute_sweep_blocks(df.drop("cells"), model, spec, i)
    if style == "dataflow":
        return dataflow.impute_sweep(df, model, spec, i, runtime)
    return MODULES[style].impute_sweep(df, model, spec, i)


def impute_stats(style: str, granularity: str, df: DataFrame, spec: gmm.Spec) -> DataFrame:
    """(k, n, s1, s2) of such a state, each style in its own way."""
    if granularity == "block" and style != "superblock":
        return dataflow.cells_sums(df, spec) if style == "dataflow" else MODULES[style].cells_sums(df, spec)
    if style in ("pullgraph", "pushgraph", "relational"):
        return MODULES[style].impute_stats(df, spec)
    return dataflow.impute_stats(df, spec)


def fit_impute(censored: DataFrame, spec: gmm.Spec, style: str = "dataflow", runtime: str = "native", n_iter: int = 3, granularity: str | None = None, n_blocks: int | None = None, **runner) -> ChainResult:
    """``censored`` (id, q with nulls).  State: the narrow table (id, q, mask, f, c) or its blocks, one version per sweep."""
    granularity = form("impute", style, granularity)
    censored = keyed(censored, spec.rng)
    state = Materializer(censored.sparkSession, f"impute_{style}")
    held: dict = {}

    def begin():
        held["h"] = impute.hyper_observed(censored, spec)
        first = impute.start(censored, held["h"], spec)
        packed = granularity == "block" and style != "superblock"
        return state.keep(superblock.pack_state(first, n_blocks) if packed else first, 0), gmm.init(held["h"], spec), 0

    def sweep(s, i):
        df, model, _ = s
        if "h" not in held:
            held["h"] = impute.hyper_observed(censored, spec)
        new = state.keep(impute_step(style, granularity, df, model, spec, i, runtime), i)
        return new, gmm.draw_params(gmm.collect_stats(impute_stats(style, granularity, new, spec), spec), model, held["h"], spec, i), i

    save = lambda s: {"path": state.table.path(s[2]), "model": gmm.save(s[1]), "i": s[2]}
    load = lambda x: (censored.sparkSession.read.parquet(x["path"]), gmm.load(x["model"]), x["i"])
    return ChainRunner(begin, sweep, lambda s, i: impute.trace_rows(s[1], spec, i), n_iter, save=save, load=load, **runner).run()
