"""Queries of the surrounding operators: joins, windows, aggregates, scalars, user functions, stream plans over tables."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from chainframe.catalogue.registry import add, cents, query, u
from chainframe.catalogue.variates import small
from chainframe.functions import rng, udfs, vectors
from chainframe.operators import ops
from chainframe.sources.tables import line_vectors, load, points
from chainframe.streaming import streams


def _events(spark, d):
    return load(spark, d, "events")


def _sequence(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return _events(spark, d).select(F.col("user_id").alias("doc_id"), F.row_number().over(w).alias("pos"), "event_type")


SEQ = "q as (select user_id as doc_id, row_number() over (partition by user_id order by ts, event_id) as pos, event_type from events)"
NEAR = f"with {SEQ} select doc_id, pos::int as pos, event_type, lag(event_type) over w as before, lead(event_type) over w as after from q window w as (partition by doc_id order by pos)"
add("neighbours_window", lambda spark, d: ops.neighbours(_sequence(spark, d), "event_type", "window"), NEAR)
add("neighbours_join", lambda spark, d: ops.neighbours(_sequence(spark, d), "event_type", "join"), NEAR)


@query("parity_rows", f"with {SEQ} select doc_id, pos::int as pos from q where pos % 2 = 1")
def parity(spark, d):
    return _sequence(spark, d).where(ops.parity(F.col("pos"), 3)).select("doc_id", "pos")


JOIN = "select o_orderkey, c_mktsegment from orders join customer on o_custkey = c_custkey"
for _h in ("broadcast", "merge", "shuffle_hash"):
    add(f"join_model_{_h}", lambda spark, d, h=_h: ops.join_model(load(spark, d, "orders").withColumnRenamed("o_custkey", "k"), load(spark, d, "customer").select(F.col("c_custkey").alias("k"), "c_mktsegment"), "k", h).select("o_orderkey", "c_mktsegment"), JOIN)


@query("left_fill", "select n_nationkey as k, coalesce(n, 0)::bigint as n from nation left join (select s_nationkey, count(*) as n from supplier where s_acctbal > 5000 group by s_nationkey) on n_nationkey = s_nationkey")
def left_fill(spark, d):
    n = load(spark, d, "supplier").where("s_acctbal > 5000").groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    return ops.left_fill(load(spark, d, "nation").select(F.col("n_nationkey").alias("k")), n, "k", "n")


@query("cdf_pick", f"""with t as (select c_mktsegment as g, c_nationkey as k, count(*)::double as w from customer group by all),
r as (select g, k, sum(w) over (partition by g order by k) - w as lo, sum(w) over (partition by g order by k) as hi, sum(w) over (partition by g) as total from t),
x as (select c_custkey as id, c_mktsegment as g, ({u('pick', '=c_custkey')}) * s.total as u from customer join (select distinct g, total from r) s on s.g = c_mktsegment)
select id, k from x join r on x.g = r.g and u >= lo and u < hi""")
def cdf_pick(spark, d):
    c = load(spark, d, "customer")
    t = c.groupBy(F.col("c_mktsegment").alias("g"), F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).cast("double").alias("w"))
    total = t.groupBy("g").agg(F.sum("w").alias("total"))
    x = c.select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("g")).join(total, "g").select("id", "g", (rng.uniform("pick", F.col("id")) * F.col("total")).alias("u"))
    return ops.cdf_pick(x, t)


@query("asof_version", "with v as (select user_id as by, ts, event_id as version from events where event_type = 'signup') select e.event_id, max_by(v.version, (v.ts, v.version)) as version from events e left join v on v.by = e.user_id and v.ts <= e.ts group by e.event_id")
def asof(spark, d):
    """Each event with the last sign-up of its user at its time."""
    e = _events(spark, d)
    left = e.select(F.col("user_id").alias("by"), "event_id", "ts")
    right = e.where("event_type = 'signup'").select(F.col("user_id").alias("by"), F.col("ts").alias("from_ts"), F.col("event_id").alias("version"))
    return ops.asof(left, right, "ts", "from_ts", "version").select("event_id", "version")


@query("cumweight", "select event_id, sum(floor(value * 100.0::double + 0.5::double)::bigint) over (partition by user_id order by ts, event_id)::bigint as cum from events")
def cumweight(spark, d):
    e = _events(spark, d).withColumn("v", F.floor(F.col("value") * 100.0 + 0.5).cast("long"))
    return ops.cumweight(e, ["user_id"], ["ts", "event_id"], "v").select("event_id", "cum")


@query("normalize", f"select event_type, user_id, {cents('n::double / sum(n) over (partition by event_type)')} as p from (select event_type, user_id, count(*) as n from events group by all)")
def normalize(spark, d):
    n = _events(spark, d).groupBy("event_type", "user_id").agg(F.count(F.lit(1)).alias("n"))
    return ops.normalize(n, ["event_type"], "n").select("event_type", "user_id", small(F.col("p")).alias("p"))


_V = "floor(value * 100.0::double + 0.5::double)::bigint"
for _how in ("cube", "rollup"):
    add(f"report_{_how}", lambda spark, d, h=_how: ops.report(_events(spark, d).withColumn("v", F.floor(F.col("value") * 100.0 + 0.5).cast("long")).withColumn("day", F.dayofweek("ts")), ["event_type", "day"], "v", h), f"select event_type, (dayofweek(ts) + 1)::int as day, sum({_V})::bigint as v, count(*)::bigint as n from events group by {_how} (event_type, (dayofweek(ts) + 1)::int)")


@query("salted_sum", f"select event_type, sum({_V})::bigint as s, count(*)::bigint as n from events group by event_type")
def salted(spark, d):
    """Two-level aggregate for hot keys."""
    e = _events(spark, d).select("event_id", "event_type", F.floor(F.col("value") * 100.0 + 0.5).cast("long").alias("v"))
    return ops.salted(e, ["event_type"], {"s": F.sum("v"), "n": F.count(F.lit(1))}, {"s": F.sum("s"), "n": F.sum("n")})


@query("union_tagged", "select 'customer' as kind, c_custkey as id, c_acctbal as balance from customer union all select 'supplier', s_suppkey, s_acctbal from supplier")
def tagged(spark, d):
    return ops.union_tagged(customer=load(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("balance")), supplier=load(spark, d, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_acctbal").alias("balance"))).select("kind", "id", "balance")


_EMB = "embedding[{i}]::double"


@query("logsumexp", f"select vec_id, {cents('ln(' + ' + '.join(f'exp({_EMB.format(i=i)})' for i in range(1, 5)) + ')')} as v from embeddings")
def logsumexp(spark, d):
    return load(spark, d, "embeddings").select("vec_id", small(ops.logsumexp(F.transform(F.slice("embedding", 1, 4), lambda x: x.cast("double")))).alias("v"))


@query("log_normal", f"select vec_id, {cents('-0.5::double * (ln(2.0::double * 2.0::double * pi()) + pow(embedding[1]::double - 0.5::double, 2) / 2.0::double)')} as v from embeddings")
def log_normal(spark, d):
    return load(spark, d, "embeddings").select("vec_id", small(ops.log_normal(F.get("embedding", F.lit(0)).cast("double"), F.lit(0.5), F.lit(2.0))).alias("v"))


_Q4 = "with q as (select vec_id as id, list_transform(range(1, 5), lambda i: floor(embedding[i]::double * 1048576::double + 0.5::double)::bigint) as q from embeddings)"


@query("vec_dot", f"{_Q4} select id, (q[1] * q[1] + q[2] * q[2] + q[3] * q[3] + q[4] * q[4])::bigint as v from q")
def vec_dot(spark, d):
    return points(spark, d, 4).select("id", udfs.squared_length(F.col("q")).alias("v"))


@query("vec_outer", f"{_Q4} select id, i::int as i, (q[a] * q[b])::bigint as v from q, (values (0, 1, 1), (1, 1, 2), (2, 1, 3), (3, 1, 4), (4, 2, 2), (5, 2, 3), (6, 2, 4), (7, 3, 3), (8, 3, 4), (9, 4, 4)) x(i, a, b)")
def vec_outer(spark, d):
    return points(spark, d, 4).select("id", F.posexplode(vectors.outer_packed(F.col("q"))).alias("i", "v"))


@query("vec_argmax_shift", f"{_Q4} select id, (list_position(q, list_max(q)) - 1)::int as top, q[1] as second from q")
def vec_argmax_shift(spark, d):
    return points(spark, d, 4).select("id", vectors.argmax(F.col("q")).alias("top"), F.get(vectors.shift(F.col("q"), 1), F.lit(1)).alias("second"))


@query("line_vectors", "select count(*)::bigint as n, sum(floor(l_quantity * 1.0::double + 0.5::double))::bigint as q, sum(floor(l_extendedprice * 100.0::double + 0.5::double))::bigint as p from lineitem")
def lines(spark, d):
    return line_vectors(spark, d).agg(F.count(F.lit(1)).alias("n"), F.sum(F.get("q", F.lit(0))).alias("q"), F.sum(F.get("q", F.lit(1))).alias("p"))


@query("map_sparse_add", "select 'events' as k, count(*)::bigint as n from events where event_type in ('click', 'view')")
def sparse(spark, d):
    """Counts of two event types as sparse maps, added."""
    m = lambda t: _events(spark, d).where(F.col("event_type") == t).agg(F.count(F.lit(1)).alias("n")).select(F.create_map(F.lit("events"), F.col("n")).alias(t))
    both = m("click").crossJoin(m("view"))  # two rows of one
    return both.select(F.explode(vectors.sparse_add(F.col("click"), F.col("view"))).alias("k", "n"))


@query("events_json", "select (props->>'$.k')::int as k, count(*)::bigint as n from events group by k")
def events_json(spark, d):
    return _events(spark, d).select(F.get_json_object("props", "$.k").cast("int").alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("events_daily", f"select date_trunc('day', ts)::date as day, count(*)::bigint as n, sum({_V})::bigint as s from events group by 1")
def events_daily(spark, d):
    return _events(spark, d).groupBy(F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.floor(F.col("value") * 100.0 + 0.5).cast("long")).alias("s"))


UDF_SQL = f"{_Q4} select id, (q[1] * q[1] + q[2] * q[2] + q[3] * q[3] + q[4] * q[4])::bigint as s from q"
for _n in ("scalar", "vectorized", "arrow", "grouped", "table"):
    add(f"udf_{_n}", lambda spark, d, f=getattr(udfs, _n): f(points(spark, d, 4)), UDF_SQL)


@query("udf_aggregate", f"{_Q4} select (id % 8)::bigint as k, sum(q[1] * q[1] + q[2] * q[2] + q[3] * q[3] + q[4] * q[4])::bigint as s from q group by 1")
def udf_aggregate(spark, d):
    return udfs.aggregate(points(spark, d, 4).withColumn("k", F.pmod("id", F.lit(8))))


@query("stream_tumbling", f"select epoch(time_bucket(interval '1 hour', ts))::bigint as start, count(*)::bigint as n, sum({_V})::bigint as s, sum({_V} * {_V})::bigint as ss from events group by 1")
def tumbling(spark, d):
    """The windowed plan of the stream, over the table."""
    return streams.windowed_stats(_events(spark, d)).select(F.unix_timestamp("start").alias("start"), "n", "s", "ss")


@query("stream_sliding", f"select (w + o * 1800)::bigint as start, count(*)::bigint as n, sum({_V})::bigint as s, sum({_V} * {_V})::bigint as ss from (select *, epoch(time_bucket(interval '30 minutes', ts))::bigint as w from events), (select unnest([0, -1]) as o) group by 1")
def sliding(spark, d):
    return streams.windowed_stats(_events(spark, d), "sliding").select(F.unix_timestamp("start").alias("start"), "n", "s", "ss")


@query("stream_session", f"""with b as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval '6 hours' then 0 else 1 end as fresh from events),
g as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as g from b)
select user_id, floor(epoch(min(ts)))::bigint as start, count(*)::bigint as n, sum({_V})::bigint as s, sum({_V} * {_V})::bigint as ss from g group by user_id, g""")
def session(spark, d):
    return streams.windowed_stats(_events(spark, d), "session", gap="6 hours").select("user_id", F.unix_timestamp("start").alias("start"), "n", "s", "ss")


@query("stream_clean", "select count(*)::bigint as n from (select distinct event_id from events)")
def cleaned(spark, d):
    return streams.clean(_events(spark, d)).agg(F.count(F.lit(1)).alias("n"))


@query("src_text")
def src_text(spark, d):
    """Points written as lines of text and parsed again, through the shared folder."""
    from chainframe.sources.tables import number_line, read_lines
    from chainframe.sources.versioned import state_dir

    path = f"{state_dir(spark)}/src-text"
    points(spark, d, 4).select(F.array_join(F.transform("q", lambda v: v.cast("string")), " ").alias("value")).write.mode("overwrite").text(path)
    return read_lines(spark, path, number_line)
