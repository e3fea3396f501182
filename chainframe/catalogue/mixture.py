"""Queries of the mixture and of imputation: statistics and one step in every style against one SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from chainframe.catalogue import unrolled
from chainframe.catalogue.registry import add, cents, gamma, normal, query, u
from chainframe.catalogue.variates import small
from chainframe.functions import rng
from chainframe.functions.vectors import explode_vector, pack_blocks, unpack_blocks
from chainframe.models import gmm, impute
from chainframe.operators import baselines, linalg, ops
from chainframe.plans import fits
from chainframe.sources import synth
from chainframe.sources.tables import EMBEDDING_BITS, balances, load, points
from chainframe.styles import dataflow, pullgraph, pushgraph, relational, superblock

D, K = 10, 5
SPEC, WIDE = gmm.Spec(K, D), gmm.Spec(K, D, wide=True)
MODEL = gmm.fixed_model(K, D)

LONG_SQL = f"""
q as (select vec_id as id, list_transform(range(1, {D + 1}), lambda i: floor(embedding[i]::double * 1048576::double + 0.5::double)::bigint) as q from embeddings),
l as (select id, unnest(range(1, {D + 1}))::int as d, unnest(q) as v from q)"""


def _weights_sql() -> str:
    names = [(i + 1, j + 1) for i, j in gmm.triangle(D)] + [(i + 1, 0) for i in range(D)] + [(0, 0)]
    rows = ", ".join(f"({k}, {i}, {j}, {float(w)!r}::double)" for k, row in enumerate(MODEL.weights()) for (i, j), w in zip(names, row, strict=True))
    return f"w(k, i, j, w) as (values {rows})"


ENTRY_SQL = f"""{LONG_SQL},
e as (
  select a.id, a.d as i, b.d as j, (a.v / 1048576::double) * (b.v / 1048576::double) as z, a.v * b.v as zz from l a join l b on a.id = b.id and a.d <= b.d
  union all select id, d, 0, v / 1048576::double, v from l
  union all select id, 0, 0, 1.0::double, 1::bigint from q),
{_weights_sql()},
s as (select id, k, sum(z * w) as s from e join w using (i, j) group by id, k),
p as (select id, k, exp(s - max(s) over (partition by id)) as p from s)"""

MEMBER_SQL = f"""{ENTRY_SQL},
c as (select id, k, sum(p) over (partition by id order by k) as c, sum(p) over (partition by id) as t from p),
m as (select id, min(k) as k from c where c > ({u('gmm', 7, 0, 1, 'c', '=id')}) * t group by id)"""

STATS_SQL = f"with {MEMBER_SQL} select k::int as k, i::int as i, j::int as j, sum(zz)::bigint as v from m join e using (id) group by all"

STYLES = {
    "dataflow": lambda p: dataflow.gmm_sweep(p, MODEL, SPEC, 1, "native"),
    "dataflow_arrow": lambda p: dataflow.gmm_sweep(p, MODEL, SPEC, 1, "arrow"),
    "dataflow_python": lambda p: dataflow.gmm_sweep(p, MODEL, SPEC, 1, "python"),
    "relational": lambda p: relational.gmm_sweep(p, MODEL, SPEC, 1),
    "pullgraph": lambda p: pullgraph.gmm_sweep(p, MODEL, SPEC, 1),
    "pushgraph": lambda p: pushgraph.gmm_sweep(p, MODEL, SPEC, 1),
    "pushgraph_no_combiner": lambda p: pushgraph.gmm_sweep(p, MODEL, SPEC, 1, combiner=False),
    "superblock": lambda p: superblock.gmm_sweep(superblock.pack(p), MODEL, SPEC, 1),
    "superblock_arrow": lambda p: superblock.gmm_sweep(p, MODEL, SPEC, 1, "arrow"),
    "dataflow_block": lambda p: dataflow.gmm_sweep_blocks(superblock.pack(p), MODEL, SPEC, 1),
    "relational_block": lambda p: relational.gmm_sweep_blocks(superblock.pack(p), MODEL, SPEC, 1),
    "pullgraph_block": lambda p: pullgraph.gmm_sweep_blocks(superblock.pack(p), MODEL, SPEC, 1),
    "pushgraph_block": lambda p: pushgraph.gmm_sweep_blocks(superblock.pack(p), MODEL, SPEC, 1),
    "dataflow_wide": lambda p: dataflow.gmm_sweep(p, MODEL, WIDE, 1, "native"),
    "superblock_wide": lambda p: superblock.gmm_sweep(superblock.pack(p), MODEL, WIDE, 1),
    "pullgraph_stale": lambda p: pullgraph.gmm_sweep_stale(p, [MODEL, MODEL], SPEC, 1, 1),
}
for _name, _f in STYLES.items():
    add(f"gmm_suffstats_{_name}", lambda spark, d, f=_f: gmm.flat_stats(f(points(spark, d, D)), D), STATS_SQL)


@query("gmm_hyper", f"with {LONG_SQL} select d, count(*)::bigint as n, {cents('sum(v)::double / count(*) / 1048576::double')} as mean, {cents('(sum(v * v)::double - sum(v)::double * sum(v)::double / count(*)) / count(*) / 1099511627776::double')} as var from l group by d")
def hyper(spark, d):
    t = gmm.hyper_table(points(spark, d, D), D, SPEC.bits)
    return t.select("d", "n", small(F.col("mean")).alias("mean"), small(F.col("var")).alias("var"))


@query("gmm_init_pi", f"with g as (select c_custkey as chain, k, {gamma('1.0::double', 'gmm', 7, '=c_custkey', 0, 'pi', 'p', 0, '=k')} as g from customer, (select unnest(range({K})) as k)) select chain, k::int as k, {cents('g / sum(g) over (partition by chain)', '1e6')} as pi from g")
def init_pi(spark, d):
    """First proportions of as many chains as there are customers, from the prior."""
    p = gmm.init_pis(load(spark, d, "customer").select(F.col("c_custkey").alias("chain")), SPEC)
    return p.select("chain", F.posexplode("pi").alias("k", "pi")).select("chain", "k", small(F.col("pi"), 1e6).alias("pi"))


@query("gmm_responsibilities", f"with {ENTRY_SQL} select id, k::int as k, {cents('p / sum(p) over (partition by id)', '1e6')} as p from p")
def responsibilities(spark, d):
    both = points(spark, d, D).crossJoin(F.broadcast(gmm.model_table(spark, MODEL)))
    logs = both.select("id", F.posexplode(dataflow.gmm_log_weights(F.col("w"), F.col("q"), SPEC.bits)).alias("k", "s"))
    from pyspark.sql import Window as W

    by = W.partitionBy("id")
    p = logs.withColumn("p", F.exp(F.col("s") - F.max("s").over(by)))
    return p.select("id", "k", small(F.col("p") / F.sum("p").over(by), 1e6).alias("p"))


@query("gmm_membership", f"with {MEMBER_SQL} select id, k::int as k from m")
def membership(spark, d):
    return dataflow.gmm_assign(points(spark, d, D), MODEL, SPEC, 1, "native").select("id", "k")


_PI = "(1 + n)::double"


@query("gmm_pi_draw", f"with {MEMBER_SQL}, n as (select g.k, count(m.id) as n from (select unnest(range({K})) as k) g left join m on m.k = g.k group by g.k), g as (select k, {gamma(_PI, 'gmm', 7, 0, 1, 'pi', 'p', 0, '=k')} as g from n) select k::int as k, {cents('g / sum(g) over ()')} as pi from g")
def pi_draw(spark, d):
    n = dataflow.gmm_assign(points(spark, d, D), MODEL, SPEC, 1, "native").groupBy("k").agg(F.count(F.lit(1)).alias("n"))
    grid = spark.range(K).select(F.col("id").cast("int").alias("k"))
    g = ops.left_fill(grid, n, "k", "n").select("k", rng.gamma(F.col("n") + 1.0, *SPEC.prefix(1, "pi"), "p", 0, F.col("k")).alias("g"))
    return ops.normalize(g.withColumn("all", F.lit(1)), ["all"], "g").select("k", small(F.col("p")).alias("pi"))


@query("gmm_membership_1d", f"""
with q as (select c_custkey as id, floor(c_acctbal * 100.0::double + 0.5::double)::bigint / 64::double as x from customer),
p as (select id, k, exp(-0.5::double * (x - (k * 3000.0::double)) * (x - (k * 3000.0::double)) / 4000000.0::double) as p from q, (select unnest(range(3)) as k)),
c as (select id, k, sum(p) over (partition by id order by k) as c, sum(p) over (partition by id) as t from p)
select id, min(k)::int as k from c where c > ({u('one', '=id')}) * t group by id""")
def membership_1d(spark, d):
    """Balances under three equal normals of means 0, 3000 and 6000 in 64ths of cents."""
    x = F.get("q", F.lit(0)).cast("double") / 64.0
    w = F.transform(F.array(*[F.lit(k * 3000.0) for k in range(3)]), lambda m: F.exp(-0.5 * (x - m) * (x - m) / 4000000.0))
    return balances(spark, d).select("id", rng.categorical_cdf(w, "one", F.col("id")).alias("k"))


@query("agg_moments", "select label::int as k, count(*)::bigint as n, sum(v)::bigint as s, sum(v * v)::bigint as ss from (select label, floor(embedding[1]::double * 1048576::double + 0.5::double)::bigint as v from embeddings) group by label")
def moments(spark, d):
    v = F.floor(F.get("embedding", F.lit(0)).cast("double") * 1048576.0 + 0.5).cast("long")
    return ops.moments(load(spark, d, "embeddings").select(F.col("label").alias("k"), v.alias("v")), ["k"], "v")


_SCATTER = "with q as (select label, list_transform(range(1, 5), lambda i: floor(embedding[i]::double * 1048576::double + 0.5::double)::bigint) as q from embeddings)"


@query("scatter_by_key", f"{_SCATTER} select label::int as k, i::int as i, j::int as j, sum(q[i] * q[j])::bigint as v from q, (select unnest(range(1, 5)) as i), (select unnest(range(1, 5)) as j) where i <= j group by all")
def scatter(spark, d):
    e = load(spark, d, "embeddings")
    q = F.transform(F.slice("embedding", 1, 4), lambda v: F.floor(v.cast("double") * 1048576.0 + 0.5).cast("long"))
    return linalg.scatter_by_key(e.select(F.col("label").alias("k"), q.alias("q")), "k", 4)


@query("scatter_centred", f"{_SCATTER} select label::int as k, i::int as i, j::int as j, sum((q[i] - 1000 * label) * (q[j] - 1000 * label))::bigint as v from q, (select unnest(range(1, 5)) as i), (select unnest(range(1, 5)) as j) where i <= j group by all")
def scatter_centred(spark, d):
    """Scatter about given old means (1000 k in every dimension)."""
    e = load(spark, d, "embeddings")
    q = F.transform(F.slice("embedding", 1, 4), lambda v: F.floor(v.cast("double") * 1048576.0 + 0.5).cast("long"))
    return linalg.scatter_by_key(e.select(F.col("label").alias("k"), q.alias("q")), "k", 4, [[1000 * k] * 4 for k in range(10)])


@query("vec_longform", f"with {LONG_SQL} select id, d, v from l")
def longform(spark, d):
    return explode_vector(points(spark, d, D), "id", "q")


@query("bipartite_pairs", f"select vec_id as id, k::int as k from embeddings, (select unnest(range({K})) as k)")
def bipartite(spark, d):
    return ops.cross_model(points(spark, d, D).select("id"), spark.range(K).select(F.col("id").cast("int").alias("k")))


@query("graph_degrees", f"select 'p' || vec_id as vid, {K}::bigint as n_in, 0::bigint as n_out from embeddings union all select 'c' || k, 0::bigint, (select count(*) from embeddings)::bigint from (select unnest(range({K})) as k)")
def degrees(spark, d):
    return pullgraph.degrees(pullgraph.gmm_graph(points(spark, d, D), MODEL)[1])


@query("bsp_message_counts", f"with {MEMBER_SQL} select k::int as dst, count(*)::bigint as n from m group by k")
def messages(spark, d):
    return pushgraph.gmm_message_counts(points(spark, d, D), MODEL, SPEC, 1)


@query("superblock_pack", f"with {LONG_SQL} select id, q[1] as v from q")
def packed(spark, d):
    """Packed in blocks and unpacked again: every row once."""
    return unpack_blocks(pack_blocks(points(spark, d, D), 8, "id", "q")).select("id", F.get("x", F.lit(0)).alias("v"))


@query("kmeans_step", f"""with {LONG_SQL},
c as (select q as c, row_number() over (order by id) - 1 as k from q where id < 4),
t as (select q.id, c.k, q.q, list_sum(list_transform(range(1, {D + 1}), lambda i: (q.q[i] - c.c[i]) * (q.q[i] - c.c[i]))) as ds from q, c),
n as (select id, arg_min(k, (ds, k)) as k, any_value(q) as q from t group by id)
select k::int as k, count(*)::bigint as n, sum(q[1])::bigint as s1 from n group by k""")
def kmeans_step(spark, d):
    p = points(spark, d, D)
    centres = [r["q"] for r in p.where("id < 4").orderBy("id").collect()]
    return baselines.kmeans_step(p, centres).select("k", "n", F.get("s", F.lit(0)).cast("long").alias("s1"))


_LINE = "concat_ws('-', l_orderkey::varchar, l_partkey::varchar, l_suppkey::varchar, l_linenumber::varchar, strftime(l_shipdate, '%Y-%m-%d %H:%M:%S'))"
_PLANTED = f"""
with l as (select {_LINE} as id from lineitem), k as (select id, floor(({u(1, 'k', '=id')}) * 10.0::double)::int as k from l),
x as (select k, floor(((floor(({u(1, 'mean', '=k', 0)}) * 5.0::double) - 2.0::double) * 6.0::double + {normal(1, 'x', '=id', 0)}) * 4096.0::double + 0.5::double)::bigint as q from k)
select k as true_k, count(*)::bigint as n, sum(q)::bigint as s from x group by k"""


@query("gmm_init_membership", f"with {MEMBER_SQL.replace(u('gmm', 7, 0, 1, 'c', '=id'), u('gmm', 7, 0, 0, 'c', '=id'))} select id, k::int as k from m")
def init_membership(spark, d):
    """The clusters that points of the graph styles start from."""
    return pullgraph.init_membership(points(spark, d, D), MODEL, SPEC).select("id", "k")


@query("gmm_init_membership_uniform", f"select vec_id as id, floor(({u('gmm', 7, 0, 0, 'c0', '=vec_id')}) * {K}.0::double)::int as k from embeddings")
def init_membership_uniform(spark, d):
    return pullgraph.init_membership(points(spark, d, D), MODEL, SPEC, "uniform").select("id", "k")


@query("planted_mixture", _PLANTED)
def planted(spark, d):
    """Planted points of lineitem rows: their count by cluster and first coordinate's sum."""
    m = synth.planted_mixture(synth.line_ids(spark, d))
    return m.groupBy("true_k").agg(F.count(F.lit(1)).alias("n"), F.sum(F.get("q", F.lit(0))).alias("s"))


# --- imputation ------------------------------------------------------------------------------------------------------


@query("censor_mask", f"with {LONG_SQL} select id, sum(case when ({u(4, 'c', '=id', '=d - 1')}) < ({u(4, 'p', '=id')}) then 1::bigint << (d - 1) else 0 end)::bigint as mask from l group by id")
def censor_mask(spark, d):
    return synth.censor(points(spark, d, D)).select("id", impute.mask_of(F.col("q")).alias("mask"))


_MU, _GAIN, _SD = "0.05", "0.25", "0.1"
_IMPUTED = f"case when ({u(4, 'c', '=id', 0)}) < ({u(4, 'p', '=id')}) then floor(({_MU}::double + {_GAIN}::double * (y / 1048576::double - {_MU}::double) + {_SD}::double * {normal('i2', '=id')}) * 1048576::double + 0.5::double)::bigint else x end"


@query("impute_conditional_2d", f"with {LONG_SQL}, t as (select id, q[1] as x, q[2] as y from q) select id, {_IMPUTED} as x from t")
def conditional_2d(spark, d):
    """First of two components filled, where hidden, from its conditional normal given the second."""
    c = synth.censor(points(spark, d, 2)).select("id", F.get("q", F.lit(0)).alias("x"), F.get("truth", F.lit(1)).alias("y"))
    draw = 0.05 + 0.25 * (F.col("y") / 1048576.0 - 0.05) + 0.1 * rng.normal("i2", F.col("id"))
    return c.select("id", F.coalesce("x", F.floor(draw * 1048576.0 + 0.5).cast("long")).alias("x"))


@query("impute_column_means", f"""with {LONG_SQL},
h as (select id, d, case when ({u(4, 'c', '=id', '=d - 1')}) < ({u(4, 'p', '=id')}) then null else v end as v from l),
m as (select d, floor(sum(v)::double / count(v) + 0.5::double)::bigint as m from h group by d)
select id, d, coalesce(v, m) as v from h join m using (d)""")
def column_means(spark, d):
    f = baselines.column_mean_imputation(synth.censor(points(spark, d, D)))
    return explode_vector(f.select("id", F.col("f").alias("q")), "id", "q")


IMPUTE_SPEC, IMPUTE_MODEL = gmm.Spec(2, 2), gmm.fixed_model(2, 2)
_CENSORED = f"""select id, sum(case when h then 1 << i else 0 end)::int as mask, max(case when i = 0 and not h then v end) as x0, max(case when i = 1 and not h then v end) as x1 from (
select vec_id as id, i, floor(embedding[i + 1]::double * 1048576::double + 0.5::double)::bigint as v, ({u(4, 'c', '=vec_id', '=i')}) < ({u(4, 'p', '=vec_id')}) as h from embeddings, (select unnest(range(2)) as i)) group by id"""
_MODEL_ROWS = ", ".join(f"({k}, " + ", ".join(f"{float(v)!r}::double" for v in (IMPUTE_MODEL.pi[k], *IMPUTE_MODEL.mu[k], IMPUTE_MODEL.sigma[k, 0, 0], IMPUTE_MODEL.sigma[k, 0, 1], IMPUTE_MODEL.sigma[k, 1, 1])) + ")" for k in range(2))
_MEAN = lambda c: f"floor(sum({c})::double / count({c}) / 1048576.0::double * 1048576.0::double + 0.5::double)::bigint"
_FILL_TABLES = [
    ("ce", _CENSORED), ("mo", f"select * from (values {_MODEL_ROWS}) x(k, pi, m0, m1, s00, s01, s11)"),
    ("st", f"select id, mask, coalesce(x0, (select {_MEAN('x0')} from ce)) as f0, coalesce(x1, (select {_MEAN('x1')} from ce)) as f1, floor(({u('gmm', 7, 0, 0, 'c0', '=id')}) * 2.0::double)::int as c from ce"),
    *unrolled.fill_and_draw("st", "mo", 1, EMBEDDING_BITS, "n"),
]
FILL_SQL = "with " + ", ".join(f"{n} as materialized ({b})" for n, b in _FILL_TABLES) + " select id, c::int as c, mask::bigint as mask, f0, f1 from nk"
SUMS_SQL = FILL_SQL.replace(" select id, c::int as c, mask::bigint as mask, f0, f1 from nk", " select c::int as k, 0::int as i, 0::int as j, count(*)::bigint as v from nk group by c") + "".join(f" union all select c::int, {i}::int, {j}::int, sum({e})::bigint from nk group by c" for i, j, e in ((1, 0, "f0"), (2, 0, "f1"), (1, 1, "f0 * f0"), (1, 2, "f0 * f1"), (2, 2, "f1 * f1")))


def _impute_start(spark, d):
    c = synth.censor(points(spark, d, 2))
    return impute.start(c, impute.hyper_observed(c, IMPUTE_SPEC), IMPUTE_SPEC)


def _shown(df):
    return df.select("id", "c", "mask", F.get("f", F.lit(0)).alias("f0"), F.get("f", F.lit(1)).alias("f1"))


for _style in fits.STYLES:
    for _form in fits.FORMS["impute"][_style]:
        _packed = _form == "block" and _style != "superblock"
        _tag = f"{_style}" + ("_block" if _packed else "")

        def _moved(spark, d, s=_style, g=_form, packed=_packed):
            state = _impute_start(spark, d)
            return fits.impute_step(s, g, superblock.pack_state(state) if packed else state, IMPUTE_MODEL, IMPUTE_SPEC, 1)

        add(f"impute_fill_{_tag}", lambda spark, d, f=_moved, packed=_packed: _shown(superblock.unpack_state(f(spark, d)) if packed else f(spark, d)), FILL_SQL)
        add(f"impute_stats_{_tag}", lambda spark, d, f=_moved, s=_style, g=_form: gmm.flat_stats(fits.impute_stats(s, g, f(spark, d), IMPUTE_SPEC), 2), SUMS_SQL)
for _runtime in ("arrow", "python"):
    add(f"impute_fill_dataflow_{_runtime}", lambda spark, d, r=_runtime: _shown(dataflow.impute_sweep(_impute_start(spark, d), IMPUTE_MODEL, IMPUTE_SPEC, 1, r)), FILL_SQL)
