"""Queries of whole chains: each model in each style, a few sweeps; rows of the trace."""

from __future__ import annotations

from pyspark.sql import functions as F

from chainframe.catalogue import unrolled
from chainframe.catalogue.corpora import V, encoded
from chainframe.catalogue.registry import add, query, u
from chainframe.models import blasso, gmm, hmm, lda
from chainframe.operators import baselines, linalg
from chainframe.plans import fits, metrics
from chainframe.sources import corpus, synth
from chainframe.sources.tables import EMBEDDING_BITS, balances, load, points, regression4, user_sequences


def flat(trace):
    """(chain, iter, param, idx, value): places as text, values in 10^-6."""
    return trace.select("chain", "iter", "param", F.array_join(F.transform("idx", lambda v: v.cast("string")), ",").alias("idx"), F.round("value", 6).alias("value"))


def flagship(spark, d):
    p = points(spark, d, 10).persist()
    try:
        result = fits.fit_gmm(p, gmm.Spec(10, 10), n_iter=5)
    finally:
        p.unpersist()
    return gmm.params_frame(spark, result.state)


add("gmm_embed10_model", flagship)


@query("gmm_embed64_arrow")
def embed64(spark, d):
    """The 64-dimensional workload, one sweep of super-blocks."""
    p = points(spark, d, 64)
    spec = gmm.Spec(10, 64, rng="counter")
    return flat(fits.fit_gmm(p, spec, "superblock", n_iter=1).trace(spark)).where("param <> 'sigma'")


def rounded(trace):
    """The trace in the form that SQL is compared with."""
    return flat(trace).withColumn("value", F.round("value", unrolled.PLACES))


BALANCES_SQL = "select c_custkey as id, floor(c_acctbal * 100.0::double + 0.5::double)::bigint as q from customer"
LINES_SQL = """select floor(l_quantity + 0.5::double)::bigint as x1, floor(l_discount * 100.0::double + 0.5::double)::bigint as x2, floor(l_extendedprice * 0.01::double + 0.5::double)::bigint as r
from lineitem join orders on l_orderkey = o_orderkey"""
EVENTS_SQL = "select user_id as doc_id, row_number() over (partition by user_id order by ts, event_id) as pos, coalesce(list_position(['click', 'view', 'purchase', 'signup', 'error'], event_type), 5) as word from events"
HIDDEN_SQL = f"""select id, sum(case when h then 1 << i else 0 end)::int as mask, max(case when i = 0 and not h then v end) as x0, max(case when i = 1 and not h then v end) as x1 from (
select vec_id as id, i, floor(embedding[i + 1]::double * 1048576::double + 0.5::double)::bigint as v, ({u(4, 'c', '=vec_id', '=i')}) < ({u(4, 'p', '=vec_id')}) as h from embeddings, (select unnest(range(2)) as i)) group by id"""

CHAIN_SQL = {
    "gmm": unrolled.mixture_1d(BALANCES_SQL, 3, 10, 2), "blasso": unrolled.lasso_2(LINES_SQL, 3), "hmm": unrolled.hidden_markov(EVENTS_SQL, 3, 5, 2),
    "lda": unrolled.topics(EVENTS_SQL, 3, 5, 2), "impute": unrolled.imputation_2d(HIDDEN_SQL, EMBEDDING_BITS, 2),
}


def two_regressors(spark, d):
    return regression4(spark, d).select("id", F.slice("q", 1, 2).alias("q"), "r")


RUNS = {
    "gmm": lambda spark, d, s, g: fits.fit_gmm(balances(spark, d), gmm.Spec(3, 1, bits=10), s, granularity=g, n_iter=2),
    "blasso": lambda spark, d, s, g: fits.fit_blasso(two_regressors(spark, d), blasso.Spec(2), s, granularity=g, n_iter=3),
    "hmm": lambda spark, d, s, g: fits.fit_hmm(user_sequences(spark, d), hmm.Spec(3, 5), s, g, n_iter=2),
    "lda": lambda spark, d, s, g: fits.fit_lda(user_sequences(spark, d), lda.Spec(3, 5), s, g, n_iter=2),
    "impute": lambda spark, d, s, g: fits.fit_impute(synth.censor(points(spark, d, 2)).select("id", "q"), gmm.Spec(2, 2), s, granularity=g, n_iter=2),
}
for _m, _run in RUNS.items():
    for _s, _forms in fits.FORMS[_m].items():
        for _g in _forms:
            _name = f"{_m}_fit_{_s}" + ("" if _g == _forms[0] else f"_{_g}")
            add(_name, lambda spark, d, run=_run, s=_s, g=_g: rounded(run(spark, d, s, g).trace(spark)), CHAIN_SQL[_m])

add("blasso_fit_gram", lambda spark, d: rounded(fits.fit_blasso(two_regressors(spark, d), blasso.Spec(2), "superblock", "gram", n_iter=3).trace(spark)), CHAIN_SQL["blasso"])
add("hmm_docs_block", lambda spark, d: flat(fits.fit_hmm(encoded(spark, d), hmm.Spec(20, V, rng="counter"), "superblock", n_iter=1).trace(spark)))
add("lda_docs_block", lambda spark, d: flat(fits.fit_lda(encoded(spark, d), lda.Spec(100, V, rng="counter"), "superblock", n_iter=1).trace(spark)))


@query("lda_collapsed_stale")
def collapsed(spark, d):
    """The inexact parallel short cut, on the sequences of all users: counts of topic and word."""
    g = fits.fit_lda_collapsed_stale(user_sequences(spark, d), lda.Spec(3, 5), 3)
    return spark.createDataFrame([(t, w + 1, int(g[t, w])) for t in range(3) for w in range(5)], "t int, word int, n long")


@query("kmeans_fit")
def kmeans(spark, d):
    centres = baselines.kmeans(points(spark, d, 64), 4, 5)
    return spark.createDataFrame([(k, i, int(v)) for k, c in enumerate(centres) for i, v in enumerate(c)], "k int, i int, v long")


def _trace(spark, d):
    return fits.fit_gmm(points(spark, d, 64), gmm.Spec(2, 64, rng="counter"), "superblock", n_iter=8).trace(spark).where("param <> 'sigma'")


@query("chain_trace")
def chain_trace(spark, d):
    return flat(_trace(spark, d))


for _n, _f in {"summary": metrics.posterior_summary, "ess": lambda t: metrics.ess(t, 3), "rhat": metrics.split_rhat, "geweke": metrics.geweke, "autocorrelation": lambda t: metrics.autocorrelation(t, 1)}.items():
    add(f"diagnostics_{_n}", lambda spark, d, f=_f: f(_trace(spark, d)).withColumn("idx", F.array_join(F.transform("idx", lambda v: v.cast("string")), ",")))


def _re2(pattern):
    """A pattern of ``metrics`` as an SQL text: RE2 never goes back, so it has no possessive repeats."""
    return "'" + pattern.replace("*+", "*") + "'"


_RAW = {tag: _re2("^" + metrics.raw_element(tag)) for tag in ("style", "script")}
_BLANK = r"regexp_replace({}, '[^\n]+', ' ', 'g')".format


def _part(tag, k):
    return f"regexp_extract(t, {_RAW[tag]}, {k})"


def _inside(tag, pieces):
    code = f"array_to_string(list_transform(regexp_extract_all({_part(tag, 2)}, {_re2(pieces)}), lambda p: case when regexp_matches(p, {_re2(metrics.COMMENT[tag])}) then {_BLANK('p')} else p end), '')"
    return f"array_to_string(list_transform(pieces, lambda t: case when regexp_matches(t, {_RAW[tag]}) then {_BLANK(_part(tag, 1))} || {code} || {_BLANK(_part(tag, 3))} else {_BLANK('t')} end), '')"


def _around():
    raw = " ".join(f"when regexp_matches(t, {_RAW[tag]}) then {_part(tag, 1)} || {_BLANK(_part(tag, 2))} || {_part(tag, 3)}" for tag in _RAW)
    return f"array_to_string(list_transform(pieces, lambda t: case when starts_with(t, '<!--') then {_BLANK('t')} {raw} else t end), '')"


_LINES = {"markup": _around(), "style": _inside("style", metrics.STYLE_PIECES), "script": _inside("script", metrics.SCRIPT_PIECES)}
LOC_SQL = rf"""with cut as (select page_id, regexp_extract_all(regexp_replace(coalesce(html, ''), '\r\n?', chr(10), 'g'), {_re2(metrics.PAGE_PIECES)}) as pieces from pages)
select page_id, {", ".join(f"len(regexp_extract_all({x}, '{metrics.CODE_LINE}'))::bigint as {n}" for n, x in _LINES.items())} from cut"""


@query("measure_loc", LOC_SQL)
def measure_loc(spark, d):
    """Code lines of each page's source, by language."""
    return metrics.page_loc(load(spark, d, "pages"))


@query("measure_blowup")
def measure_blowup(spark, d):
    """Values made and sent per sweep by formula, for the embeddings in ten dimensions."""
    n = points(spark, d, 10).where("size(q) = 10").count()  # the vectors are read and checked, not only counted
    rows = [(s, *map(int, metrics.blowup("gmm", s, n=n, d=10, k=5, p=8, b=8, e=1))) for s in (*fits.STYLES, "pushgraph_no_combiner")]
    return spark.createDataFrame(rows, "style string, made long, sent long")


_SIZES = f"""with e as (select max(len(embedding))::bigint as d from embeddings),
p as (select (3 + count(distinct p_brand) + count(distinct p_type) + count(distinct p_size))::bigint as p from part),
w as (select least({V}, count(distinct word))::bigint as v from (select unnest(regexp_extract_all(lower(text), '[a-z]+')) as word from documents))"""


@query("measure_model_bytes", f"""{_SIZES} select 'gmm' as model, 8 * 10 * (1 + d + d * d) as bytes from e
union all select 'blasso', 8 * (p * p + 2 * p) from p union all select 'hmm', 8 * 20 * (v + 21) from w union all select 'lda', 8 * 100 * v from w""")
def measure_model_bytes(spark, d):
    """Bytes of the models that the tables ask for: dimensions of the embeddings, columns of a design of parts, words of the dictionary."""
    dims = load(spark, d, "embeddings").agg(F.max(F.size("embedding"))).first()[0]
    columns = 3 + sum(load(spark, d, "part").agg(*[F.count_distinct(c) for c in ("p_brand", "p_type", "p_size")]).first())
    words = min(V, corpus.stats(load(spark, d, "documents")).first()["n_words"])
    sizes = {"gmm": {"k": 10, "d": dims}, "blasso": {"d": columns}, "hmm": {"k": 20, "v": words}, "lda": {"k": 100, "v": words}}
    return spark.createDataFrame([(m, metrics.model_bytes(m, **s)) for m, s in sizes.items()], "model string, bytes long")


@query("measure_times")
def measure_times(spark, d):
    """Phases and sweeps timed (values differ from run to run, the shape does not)."""
    r = fits.fit_blasso(regression4(spark, d), blasso.Spec(4), "superblock", n_iter=3)
    return metrics.timing_table(spark, {"blasso": r})


@query("planted_regression_recovery")
def recovery(spark, d):
    """Least squares on a planted sparse response: the planted coefficients, rounded."""
    design = synth.planted_regression(regression4(spark, d).select("id", "q", "r"), {0: 3, 2: -2})
    b = baselines.ols(linalg.regression_data(design, 4, center_x=True))
    return spark.createDataFrame([(j, int(round(v))) for j, v in enumerate(b)], "j int, b int")


@query("measure_weak_scaling")
def measure_weak_scaling(spark, d):
    """Mixture sweeps on 1, 4 and 20 times the points, the steps of the reference (times differ from run to run)."""
    from chainframe.plans.scaling import weak_scaling

    return weak_scaling(points(spark, d, 64), lambda p: fits.fit_gmm(p, gmm.Spec(3, 64, rng="counter"), "superblock", n_iter=1), (1, 4, 20))


@query("relational_chain")
def relational_chain(spark, d):
    """Named random tables over sweeps: proportions from counts, members from proportions (three categories of customers)."""
    from chainframe.functions import rng
    from chainframe.sources.tables import load
    from chainframe.styles.relational import RelationalChain

    base = load(spark, d, "customer").select(F.col("c_custkey").alias("id"))
    chain = RelationalChain(spark)

    def probs(p, i):
        n = p["member"].groupBy("k").agg(F.count(F.lit(1)).alias("n"))
        grid = spark.range(3).select(F.col("id").cast("int").alias("k")).join(n, "k", "left")
        g = grid.select("k", rng.gamma(F.coalesce("n", F.lit(0)) + 1.0, "rc", i, "p", F.col("k")).alias("g"))
        return g.crossJoin(F.broadcast(g.agg(F.sum("g").alias("t")))).select("k", (F.col("g") / F.col("t")).alias("p"))

    def member(p, i):
        w = p["probs"].agg(F.transform(F.sort_array(F.collect_list(F.struct("k", "p"))), lambda s: s["p"]).alias("w"))
        return base.crossJoin(F.broadcast(w)).select("id", rng.categorical_cdf(F.col("w"), "rc", i, "c", F.col("id")).alias("k"))

    chain.define("probs", {"member": 1}, probs)
    chain.define("member", {"probs": 0}, member)
    last = chain.run({"member": base.select("id", F.pmod("id", F.lit(3)).cast("int").alias("k"))}, 2)
    return last["member"].groupBy("k").agg(F.count(F.lit(1)).alias("n"))
