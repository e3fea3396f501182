"""Queries of the hidden Markov model and of topics: one step in every style and granularity against one SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from chainframe.catalogue.corpora import SMALL_V, V, encoded, encoded_sql
from chainframe.catalogue.registry import add, cents, gamma, query, u
from chainframe.catalogue.variates import small
from chainframe.functions import rng
from chainframe.models import hmm, lda
from chainframe.operators import ops
from chainframe.sources.tables import role_sequences, user_sequences
from chainframe.styles import dataflow, kernels, pullgraph, pushgraph, relational, superblock

K = 20
SPEC, MODEL = hmm.Spec(K, V), hmm.fixed_model(K, V)
NAIVE_SPEC, NAIVE_MODEL = hmm.Spec(K, SMALL_V), hmm.fixed_model(K, SMALL_V)


def start_sql(v: int) -> str:
    return f"{encoded_sql(v)}, st as (select *, floor(({u('hmm', 7, 0, 0, 'y', '=doc_id', '=pos')}) * {K}.0::double)::int as s0 from tok)"


START_SQL = start_sql(V)


def _step_sql(base: str, k: int) -> str:
    emit = "((s * 7 + word * 13) % 11 + 1) / 16.0::double"
    trans = "(({a} * 3 + {b} * 5) % 7 + 1) / 8.0::double"
    start = "((s * 5) % 3 + 1) / 4.0::double"

    def weight(s: int) -> str:
        e = emit.replace("s *", f"{s} *")
        left = f"case when before is null then {start.replace('s *', f'{s} *')} else {trans.format(a='before', b=s)} end"
        return f"({left}) * ({e}) * (case when after is null then 1.0::double else {trans.format(a=s, b='after')} end)"

    total = " + ".join(f"p{s}" for s in range(k))
    whens = " ".join(f"when {' + '.join(f'p{t}' for t in range(s + 1))} > g then {s}" for s in range(k - 1))
    return f"""{base},
near as (select *, lag(s0) over w as before, lead(s0) over w as after from st window w as (partition by doc_id order by pos)),
wt as (select doc_id, pos, word, s0, {", ".join(f"{weight(s)} as p{s}" for s in range(k))}, {u('hmm', 7, 0, 1, 'y', '=doc_id', '=pos')} as u from near),
gl as (select *, u * ({total}) as g from wt),
nw as (select doc_id, pos, word, case when pos % 2 <> 1 then s0 {whens} else {k - 1} end as s from gl)"""


def _counts_sql(table: str, state: str) -> str:
    return f"""
select 'f' as kind, {state}::int as a, word::int as b, count(*)::bigint as n from {table} group by all
union all select 'g', {state}::int, 0::int, count(*)::bigint from {table} where pos = 1 group by all
union all select 'h', s::int, t::int, count(*)::bigint from (select {state} as s, lead({state}) over (partition by doc_id order by pos) as t from {table}) where t is not null group by all"""


COUNTS_SQL = f"with {START_SQL} {_counts_sql('st', 's0')}"
STEP_SQL = f"with {_step_sql(START_SQL, K)} {_counts_sql('nw', 's')}"
TYPED = ("kind", "a", "b", "n")


def _started(spark, d, v=V):
    return hmm.init_states(encoded(spark, d, v), SPEC)


def _block_counts(docs):
    """Counts of states as they are, block by block."""
    cells = kernels.block_udf(lambda words, states: kernels.count_rows(words, states, SPEC), "array<struct<kind:string,a:int,b:int,n:bigint>>")
    return dataflow.hmm_counts_blocks(superblock.pack_docs(docs).select(cells("words", "states").alias("counts")))


def _flat(df):
    return df.select("kind", F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"), F.col("n").cast("long").alias("n"))


STEPS = {
    "doc": lambda s: dataflow.hmm_counts(dataflow.hmm_step(s, MODEL, SPEC, 1)),
    "doc_arrow": lambda s: dataflow.hmm_counts(dataflow.hmm_step(s, MODEL, SPEC, 1, "arrow")),
    "word": lambda s: dataflow.hmm_counts_word(dataflow.hmm_step_word(dataflow.hmm_tokens(s), MODEL, SPEC, 1)),
    "block": lambda s: superblock.hmm_step(s, MODEL, SPEC, 1)[1],
    "block_states_only": lambda s: superblock.hmm_step(s, MODEL, SPEC, 1, "states")[1],
    "relational_stored": lambda s: dataflow.hmm_counts_word(relational.hmm_step(dataflow.hmm_tokens(s), MODEL, SPEC, 1, "stored")),
    "relational_arith": lambda s: dataflow.hmm_counts_word(relational.hmm_step(dataflow.hmm_tokens(s), MODEL, SPEC, 1, "arith")),
    "relational_window": lambda s: dataflow.hmm_counts_word(relational.hmm_step(dataflow.hmm_tokens(s), MODEL, SPEC, 1, "window")),
    "doc_python": lambda s: dataflow.hmm_counts(dataflow.hmm_step(s, MODEL, SPEC, 1, "python")),
    "relational_doc": lambda s: relational.hmm_counts(relational.hmm_step_docs(dataflow.hmm_tokens(s), MODEL, SPEC, 1)),
    "push_doc": lambda s: pushgraph.hmm_counts_docs(pushgraph.hmm_step_docs(s, MODEL, SPEC, 1), SPEC),
    "dataflow_block": lambda s: dataflow.hmm_counts_blocks(dataflow.hmm_step_blocks(superblock.pack_docs(s), MODEL, SPEC, 1)),
    "relational_block": lambda s: relational.hmm_counts_blocks(relational.hmm_step_blocks(superblock.pack_docs(s), MODEL, SPEC, 1)),
    "pull_block": lambda s: pullgraph.hmm_counts_blocks(pullgraph.hmm_step_blocks(superblock.pack_docs(s), MODEL, SPEC, 1)),
    "push_block": lambda s: pushgraph.hmm_counts_blocks(pushgraph.hmm_step_blocks(superblock.pack_docs(s), MODEL, SPEC, 1)),
    "push": lambda s: pushgraph.hmm_counts(pushgraph.hmm_step(dataflow.hmm_tokens(s), MODEL, SPEC, 1)),
    "push_no_combiner": lambda s: pushgraph.hmm_counts(pushgraph.hmm_step(dataflow.hmm_tokens(s), MODEL, SPEC, 1), combiner=False),
}
for _n, _f in STEPS.items():
    add(f"hmm_step_{_n}", lambda spark, d, f=_f: _flat(f(_started(spark, d))), STEP_SQL)

# one copy of the model for each document: kept as the baseline that fails, over a small dictionary
add("hmm_step_pull", lambda spark, d: _flat(pullgraph.hmm_counts(pullgraph.hmm_step(_started(spark, d, SMALL_V), NAIVE_MODEL, NAIVE_SPEC, 1), NAIVE_SPEC)), f"with {_step_sql(start_sql(SMALL_V), K)} {_counts_sql('nw', 's')}")


@query("hmm_init_states", f"with {START_SQL} select doc_id, pos::int as pos, s0 as state from st")
def init_states(spark, d):
    return dataflow.hmm_tokens(_started(spark, d)).select("doc_id", "pos", "state")


add("hmm_counts_doc", lambda spark, d: _flat(dataflow.hmm_counts(_started(spark, d))), COUNTS_SQL)
add("hmm_counts_word", lambda spark, d: _flat(dataflow.hmm_counts_word(dataflow.hmm_tokens(_started(spark, d)))), COUNTS_SQL)
add("hmm_counts_block", lambda spark, d: _flat(_block_counts(_started(spark, d))), COUNTS_SQL)
add("hmm_counts_relational", lambda spark, d: _flat(relational.hmm_counts(dataflow.hmm_tokens(_started(spark, d)))), COUNTS_SQL)
add("hmm_counts_pull", lambda spark, d: _flat(pullgraph.hmm_counts(_started(spark, d), SPEC)), COUNTS_SQL)
add("hmm_counts_push_doc", lambda spark, d: _flat(pushgraph.hmm_counts_docs(_started(spark, d), SPEC)), COUNTS_SQL)
add("hmm_counts_push", lambda spark, d: _flat(pushgraph.hmm_counts(dataflow.hmm_tokens(_started(spark, d)))), COUNTS_SQL)


def _dirichlet(kind: str, site: str, width: int, row: str, col: str, first: int):
    """Draw of a parameter row by row: a gamma per cell of the full grid, normalized by row."""
    rows = 1 if kind == "g" else K
    key = ("hmm", 7, 0, 1, "p", site, f"={row}", f"={col}")
    count = f"select {'0' if kind == 'g' else 'a'} as a, {'a' if kind == 'g' else 'b'} as b, n from cnt where kind = '{kind}'"
    sql = f"""with {START_SQL}, cnt as ({_counts_sql('st', 's0')}), c as ({count}),
grid as (select r, k from (select unnest(range({rows})) as r), (select unnest(range({width})) as k)),
g as (select r, k, {gamma('(1 + coalesce(n, 0))::double', *key)} as g from grid left join c on c.a = r and c.b = k + {first})
select r::int as r, k::int as k, {cents('g / sum(g) over (partition by r)')} as p from g"""

    def run(spark, d):
        c = _flat(dataflow.hmm_counts(_started(spark, d))).where(F.col("kind") == kind)
        c = c.select((F.lit(0) if kind == "g" else F.col("a")).alias("r"), (F.col("a") if kind == "g" else F.col("b") - first).alias("k"), "n")
        grid = spark.range(rows * width).select(F.floor(F.col("id") / width).cast("int").alias("r"), F.pmod("id", F.lit(width)).cast("int").alias("k"))
        g = grid.join(c, ["r", "k"], "left").withColumn("g", rng.gamma(F.coalesce("n", F.lit(0)) + 1.0, *SPEC.prefix(1, "p"), site, F.col("r"), F.col("k")))
        return ops.normalize(g, ["r"], "g").select("r", "k", small(F.col("p")).alias("p"))

    return run, sql


for _kind, _site, _width, _first in (("g", "start", K, 0), ("h", "trans", K, 0), ("f", "emit", V, 1)):
    add(f"hmm_{_site}_draw", *_dirichlet(_kind, _site, _width, "r", "k", _first))

EVENT_K = 3
_EVENTS = f"""tok as (select user_id as doc_id, row_number() over (partition by user_id order by ts, event_id) as pos,
list_position(['click', 'view', 'purchase', 'signup', 'error'], event_type) as word from events),
st as (select *, floor(({u('hmm', 7, 0, 0, 'y', '=doc_id', '=pos')}) * {EVENT_K}.0::double)::int as s0 from tok)"""


@query("hmm_events_step", f"with {_step_sql(_EVENTS, EVENT_K)} {_counts_sql('nw', 's')}")
def events_step(spark, d):
    """A step over event types by user: five symbols, three states."""
    spec, m = hmm.Spec(EVENT_K, 5), hmm.fixed_model(EVENT_K, 5)
    return _flat(dataflow.hmm_counts(dataflow.hmm_step(hmm.init_states(user_sequences(spark, d), spec), m, spec, 1)))


_ROLES = f"""tok as (select conv_id as doc_id, row_number() over (partition by conv_id order by turn) as pos, list_position(['user', 'assistant', 'system'], role) as word from conversations),
st as (select *, floor(({u('hmm', 7, 0, 0, 'y', '=doc_id', '=pos')}) * {EVENT_K}.0::double)::int as s0 from tok)"""


@query("hmm_roles_step", f"with {_step_sql(_ROLES, EVENT_K)} {_counts_sql('nw', 's')}")
def roles_step(spark, d):
    spec, m = hmm.Spec(EVENT_K, 3), hmm.fixed_model(EVENT_K, 3)
    return _flat(dataflow.hmm_counts(dataflow.hmm_step(hmm.init_states(role_sequences(spark, d), spec), m, spec, 1)))


# --- topics ----------------------------------------------------------------------------------------------------------

T = 20
LSPEC, PHI = lda.Spec(T, V), lda.fixed_phi(T, V)
NAIVE_LSPEC, NAIVE_PHI = lda.Spec(T, SMALL_V), lda.fixed_phi(T, SMALL_V)


def _weighted(spark, d, v=V):
    return encoded(spark, d, v).withColumn("theta", lda.fixed_theta(F.col("doc_id"), T))


_LW = ", ".join(f"(((doc_id * 5 + {t} * 3) % 9 + 1) / 16.0::double) * ((({t} * 11 + word * 7) % 13 + 1) / 16.0::double) as p{t}" for t in range(T))
_LC = " ".join(f"when {' + '.join(f'p{s}' for s in range(t + 1))} > g then {t}" for t in range(T - 1))


def z_sql(v: int) -> str:
    return f"""{encoded_sql(v)}, wt as (select doc_id, pos, word, {_LW}, {u('lda', 7, 0, 1, 'z', '=doc_id', '=pos')} as u from tok),
gl as (select *, u * ({' + '.join(f'p{t}' for t in range(T))}) as g from wt), z as (select doc_id, pos, word, (case {_LC} else {T - 1} end)::int as z from gl)"""


def g_sql(v: int) -> str:
    return f"with {z_sql(v)} select z as t, word::int as word, count(*)::bigint as n from z group by all"


Z_SQL, G_SQL = z_sql(V), g_sql(V)


def _pairs(z):
    return z.groupBy(F.col("z").alias("t"), F.col("word").cast("int").alias("word")).agg(F.count(F.lit(1)).alias("n"))


def _typed(df):
    return df.select("t", F.col("word").cast("int").alias("word"), F.col("n").cast("long").alias("n"))


def _tokens(df):
    return df.select("doc_id", F.posexplode("words").alias("p", "word")).select("doc_id", (F.col("p") + 1).alias("pos"), "word")


TOPICS = {
    "doc": lambda w: dataflow.lda_counts_g(dataflow.lda_topics(w, PHI, LSPEC, 1)),
    "word": lambda w: _pairs(dataflow.lda_topics_word(_tokens(w), w, PHI, LSPEC, 1)),
    "block": lambda w: superblock.lda_counts_g(superblock.lda_step(w, PHI, LSPEC, 1)),
    "relational": lambda w: _pairs(relational.lda_topics(_tokens(w), w.select("doc_id", F.posexplode("theta").alias("t", "p")), PHI, LSPEC, 1)),
    "doc_python": lambda w: dataflow.lda_counts_g(dataflow.lda_topics(w, PHI, LSPEC, 1, "python")),
    "relational_doc": lambda w: relational.lda_counts_g(relational.lda_topics_docs(_tokens(w), w.select("doc_id", F.posexplode("theta").alias("t", "p")), PHI, LSPEC, 1)),
    "push": lambda w: pushgraph.lda_counts_g(pushgraph.lda_step_docs(w, PHI, LSPEC, 1), LSPEC),
    "push_word": lambda w: pushgraph.lda_counts_word(pushgraph.lda_topics_word(_tokens(w), w, PHI, LSPEC, 1), LSPEC),
    "dataflow_block": lambda w: dataflow.lda_counts_blocks(dataflow.lda_step_blocks(superblock.pack_docs(w), PHI, LSPEC, 1)),
    "relational_block": lambda w: relational.lda_counts_blocks(relational.lda_step_blocks(superblock.pack_docs(w), PHI, LSPEC, 1)),
    "pull_block": lambda w: pullgraph.lda_counts_blocks(pullgraph.lda_step_blocks(superblock.pack_docs(w), PHI, LSPEC, 1)),
    "push_block": lambda w: pushgraph.lda_counts_blocks(pushgraph.lda_step_blocks(superblock.pack_docs(w), PHI, LSPEC, 1), LSPEC),
}
for _n, _f in TOPICS.items():
    add(f"lda_topics_{_n}", lambda spark, d, f=_f: _typed(f(_weighted(spark, d))), G_SQL)

# one copy of the model for each document: kept as the baseline that fails, over a small dictionary
add("lda_topics_pull", lambda spark, d: _typed(pullgraph.lda_counts_g(pullgraph.lda_topics(_weighted(spark, d, SMALL_V), NAIVE_PHI, NAIVE_LSPEC, 1))), g_sql(SMALL_V))
add("lda_counts_g", lambda spark, d: _typed(dataflow.lda_counts_g(dataflow.lda_topics(_weighted(spark, d), PHI, LSPEC, 1))), G_SQL)


@query("lda_init", f"with g as (select doc_id, t, {gamma('1.0::double', 'lda', 7, 0, 0, 'theta', '=doc_id', '=t')} as g from documents, (select unnest(range({T})) as t)) select doc_id, t::int as t, {cents('g / sum(g) over (partition by doc_id)')} as p from g")
def lda_init(spark, d):
    t = lda.init_theta(encoded(spark, d), LSPEC)
    return t.select("doc_id", F.posexplode("theta").alias("t", "p")).select("doc_id", "t", small(F.col("p")).alias("p"))


F_SQL = f"{Z_SQL}, fc as (select g.doc_id, g.t, count(z.z) as f from (select doc_id, t from documents, (select unnest(range({T})) as t)) g left join z on z.doc_id = g.doc_id and z.z = g.t group by all)"


@query("lda_counts_f", f"with {F_SQL} select doc_id, t::int as t, f::bigint as f from fc")
def lda_counts_f(spark, d):
    f = dataflow.lda_counts_f(dataflow.lda_topics(_weighted(spark, d), PHI, LSPEC, 1, "arrow"), T)
    return f.select("doc_id", F.posexplode_outer("f").alias("t", "f"))  # the plain form would take the counts twice more, for a filter of empty arrays


@query("lda_theta_draw", f"with {F_SQL}, g as (select doc_id, t, {gamma('(1 + f)::double', 'lda', 7, 0, 1, 'theta', '=doc_id', '=t')} as g from fc) select doc_id, t::int as t, {cents('g / sum(g) over (partition by doc_id)')} as p from g")
def lda_theta_draw(spark, d):
    t = dataflow.lda_theta(dataflow.lda_topics(_weighted(spark, d), PHI, LSPEC, 1, "arrow"), LSPEC, 1)
    # the plain form would take the draws twice more, for a filter of empty arrays
    return t.select("doc_id", F.posexplode_outer("theta").alias("t", "p")).select("doc_id", "t", small(F.col("p")).alias("p"))


PHI_SQL = f"""{Z_SQL}, n as (select z as t, word, count(*) as n from z group by all),
g as (select a.t, a.w, {gamma('(1 + coalesce(n, 0))::double', 'lda', 7, 0, 1, 'phi', 'phi', '=a.t', '=a.w - 1')} as g from (select t, w from (select unnest(range({T})) as t), (select unnest(range(1, {V + 1})) as w)) a left join n on n.t = a.t and n.word = a.w),
ph as (select t, w, g / sum(g) over (partition by t) as p from g)"""


@query("lda_phi_draw", f"with {PHI_SQL} select t::int as t, w::int as word, {cents('p')} as p from ph")
def lda_phi_draw(spark, d):
    counts = dataflow.lda_counts_g(dataflow.lda_topics(_weighted(spark, d), PHI, LSPEC, 1))
    return lda.draw_phi_table(counts, LSPEC, 1).select("t", "word", small(F.col("p")).alias("p"))


@query("topic_top_words", f"with {PHI_SQL} select t::int as t, rank::int as rank, w::int as word from (select t, w, row_number() over (partition by t order by p desc, w) as rank from ph) where rank <= 10")
def top_words(spark, d):
    counts = dataflow.lda_counts_g(dataflow.lda_topics(_weighted(spark, d), PHI, LSPEC, 1))
    return lda.top_words(lda.draw_phi_table(counts, LSPEC, 1), 10)
