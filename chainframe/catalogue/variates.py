"""Queries of random variates (V1-V11), on customer keys."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from chainframe.catalogue.registry import add, cents, gamma, normal, query, u
from chainframe.functions import rng
from chainframe.functions.rng import Draws
from chainframe.sources.tables import load

FROM = "from customer"
K = "=c_custkey"


def small(x, scale: float = 1e8):
    return F.floor(x * scale + 0.5).cast("long")


def _customers(spark, d):
    return load(spark, d, "customer").select("c_custkey", "c_acctbal")


def _one(name: str, column, sql: str) -> None:
    add(name, lambda spark, d: _customers(spark, d).select("c_custkey", column().alias("v")), f"select c_custkey, {sql} as v {FROM}")




def key():
    """The key column; made when a query runs, as columns need a session."""
    return F.col("c_custkey")


def shape():
    return F.lit(0.3) + F.pmod(key(), F.lit(7)).cast("double")


SHAPE_SQL = "(0.3::double + (c_custkey % 7)::double)"

_one("rng_uniform", lambda: rng.uniform("v", 1, key()), u("v", 1, K))
_one("rng_normal", lambda: small(rng.normal("v", 2, key())), cents(normal("v", 2, K)))
_one("rng_exponential", lambda: small(rng.exponential("v", 3, key())), cents(f"-ln({u('v', 3, K)})"))
_one("rng_gamma", lambda: small(rng.gamma(shape(), "v", 4, key())), cents(gamma(SHAPE_SQL, "v", 4, K)))
_one("rng_inv_gamma", lambda: small(rng.inv_gamma(shape() + 1.0, 2.0, "v", 5, key()), 1e6), cents(f"2.0::double / {gamma(SHAPE_SQL + ' + 1.0::double', 'v', 5, K)}", "1e6"))
_one("rng_beta", lambda: small(rng.beta(2.0, 3.0, "v", 6, key())), cents(f"{gamma('2.0::double', 'v', 6, K, 'x')} / ({gamma('2.0::double', 'v', 6, K, 'x')} + {gamma('3.0::double', 'v', 6, K, 'y')})"))
_one("rng_flip", lambda: rng.flip(F.lit(0.3), "v", 7, key()).cast("int"), f"(({u('v', 7, K)}) < 0.3::double)::int")
_one("rng_categorical_cdf", lambda: rng.categorical_cdf(F.array(F.lit(1.0), F.lit(2.0), F.lit(3.0), F.lit(2.0)), "v", 8, key()), f"(select case when g < 1 then 0 when g < 3 then 1 when g < 6 then 2 else 3 end from (select ({u('v', 8, K)}) * 8.0::double as g))::int")
_GUMBEL = ", ".join(f"ln({w}.0::double) - ln(-ln({u('v', 9, K, k)}))" for k, w in enumerate((1, 2, 3, 2)))
add("rng_categorical_gumbel", lambda spark, d: _customers(spark, d).select("c_custkey", rng.categorical_gumbel(F.array(*[F.ln(F.lit(float(w))) for w in (1, 2, 3, 2)]), "v", 9, key()).alias("v")), f"select c_custkey, (list_position(l, list_max(l)) - 1)::int as v from (select c_custkey, [{_GUMBEL}] as l {FROM})")


@query("rng_uniform_fast")
def uniform_fast(spark, d):
    return _customers(spark, d).select("c_custkey", rng.uniform("v", 1, key(), rng="xx").alias("v"))


_IG = f"""
with a as (select c_custkey, 0.5::double + (c_custkey % 5) as m, 1.5::double as l, pow({normal('v', 10, K, 'n')}, 2.0::double) as y, {u('v', 10, K, 'u')} as u {FROM}),
b as (select *, m * y / (2.0::double * l) as w from a), c as (select *, m / (1.0::double + w + sqrt(w * (w + 2.0::double))) as x from b)
select c_custkey, {cents("case when u <= m / (m + x) then x else m * m / x end")} as v from c"""


@query("rng_inv_gaussian", _IG)
def inv_gaussian(spark, d):
    mean = F.lit(0.5) + F.pmod(key(), F.lit(5)).cast("double")
    return _customers(spark, d).select("c_custkey", small(rng.inv_gaussian(mean, F.lit(1.5), "v", 10, key())).alias("v"))


@query("rng_dirichlet", f"with g as (select c_custkey, k, {gamma('(k + 1)::double * 0.5::double', 'v', 11, K, '=k')} as g {FROM}, (select unnest(range(3)) as k)) select c_custkey, k::int as k, {cents('g / sum(g) over (partition by c_custkey)')} as v from g")
def dirichlet(spark, d):
    p = rng.dirichlet(F.array(F.lit(0.5), F.lit(1.0), F.lit(1.5)), "v", 11, key())
    return _customers(spark, d).select("c_custkey", F.posexplode(p).alias("k", "p")).select("c_custkey", "k", small(F.col("p")).alias("v"))


@query("rng_mvn_2d", f"select c_custkey, {cents(f'1.0::double + 2.0::double * {normal("v", 12, K, 0)}')} as x, {cents(f'-1.0::double + 0.5::double * {normal("v", 12, K, 0)} + 1.5::double * {normal("v", 12, K, 1)}')} as y {FROM}")
def mvn_2d(spark, d):
    """Normal of mean (1, -1) and Cholesky factor ((2, 0), (0.5, 1.5))."""
    z0, z1 = rng.normal("v", 12, key(), 0), rng.normal("v", 12, key(), 1)
    return _customers(spark, d).select("c_custkey", small(1.0 + 2.0 * z0).alias("x"), small(-1.0 + 0.5 * z0 + 1.5 * z1).alias("y"))


@query("rng_inv_wishart")
def inv_wishart(spark, d):
    """(key, i, j, v): inverse Wishart draws of 8 degrees of freedom in 3 dimensions, by a grouped map over blocks of keys."""

    def draw(pdf):
        import pandas as pd

        rows = []
        for key in pdf["c_custkey"]:
            m = Draws("v", 13).inv_wishart(8.0, np.eye(3) * 2.0, key)
            rows += [(key, i, j, float(m[i, j])) for i in range(3) for j in range(i, 3)]
        return pd.DataFrame(rows, columns=["c_custkey", "i", "j", "v"])

    return _customers(spark, d).select("c_custkey", F.pmod(key(), F.lit(8)).alias("g")).groupBy("g").applyInPandas(draw, "c_custkey long, i int, j int, v double")


# --- random table functions ------------------------------------------------------------------------------------------


def _table(name: str, params, by: str, out, sql: str) -> None:
    from chainframe.functions import tablefuncs

    add(f"vg_{name}", lambda spark, d: out(tablefuncs.draw(params(_customers(spark, d)), f"chainframe_{name}", by)), sql)


_table("normal", lambda c: c.select(F.lit("tf1").alias("prefix"), key().alias("id"), F.lit(1.0).alias("mean"), F.lit(2.0).alias("sd")), "id", lambda t: t.select("id", small(F.col("v")).alias("v")), f"select c_custkey as id, {cents('1.0::double + 2.0::double * ' + normal('tf1', K))} as v {FROM}")
_table("gamma", lambda c: c.select(F.lit("tf2").alias("prefix"), key().alias("id"), shape().alias("shape"), F.lit(2.0).alias("scale")), "id", lambda t: t.select("id", small(F.col("v")).alias("v")), f"select c_custkey as id, {cents('2.0::double * ' + gamma(SHAPE_SQL, 'tf2', K))} as v {FROM}")
_table("inv_gaussian", lambda c: c.select(F.lit("tf3").alias("prefix"), key().alias("id"), (F.lit(0.5) + F.pmod(key(), F.lit(5)).cast("double")).alias("mean"), F.lit(1.5).alias("shape")), "id", lambda t: t.select(F.col("id").alias("c_custkey"), small(F.col("v")).alias("v")), _IG.replace("concat_ws('|', 'v', '10'", "concat_ws('|', 'tf3'"))
_table("dirichlet", lambda c: c.select(F.lit("tf4").alias("prefix"), key().alias("key"), F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.lit(0.5 * (k + 1)).alias("alpha")) for k in range(3)])).alias("a")).select("prefix", "key", "a.k", "a.alpha"), "key", lambda t: t.select("key", "k", small(F.col("p")).alias("p")), f"with g as (select c_custkey as key, k, {gamma('(k + 1)::double * 0.5::double', 'tf4', K, '=k')} as g {FROM}, (select unnest(range(3)) as k)) select key, k::int as k, {cents('g / sum(g) over (partition by key)')} as p from g")
_table("categorical", lambda c: c.select(F.lit("tf5").alias("prefix"), key().alias("key"), F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.lit(float(k + 1)).alias("weight")) for k in range(3)])).alias("a")).select("prefix", "key", "a.k", "a.weight"), "key", lambda t: t, f"select c_custkey as key, (case when g < 1 then 0 when g < 3 then 1 else 2 end)::int as k from (select c_custkey, ({u('tf5', K)}) * 6.0::double as g {FROM})")
