"""Queries of Gram matrices and of the Bayesian Lasso: price on quantity, discount, tax and order total, in whole units."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from chainframe.catalogue.registry import add, cents, gamma, normal, query, u
from chainframe.catalogue.variates import small
from chainframe.models import blasso
from chainframe.operators import baselines, linalg
from chainframe.sources.tables import lasso_design, load, regression4
from chainframe.styles import dataflow, pullgraph, pushgraph, relational, superblock

P = 4
SPEC = blasso.Spec(P)
DESIGN_SQL = """
d as (
  select floor(l_quantity + 0.5::double)::bigint as x1, floor(l_discount * 100.0::double + 0.5::double)::bigint as x2, floor(l_tax * 100.0::double + 0.5::double)::bigint as x3,
         floor(o_totalprice * 0.001::double + 0.5::double)::bigint as x4, floor(l_extendedprice * 0.01::double + 0.5::double)::bigint as r
  from lineitem join orders on l_orderkey = o_orderkey)"""

_CELLS = [(i, j) for i in range(1, P + 1) for j in range(i, P + 1)]
GRAM_SQL = f"with {DESIGN_SQL} " + " union all ".join(f"select {i}::int as i, {j}::int as j, sum(x{i} * x{j})::bigint as v from d" for i, j in _CELLS)
XTY_SQL = f"with {DESIGN_SQL} " + " union all ".join(f"select {i}::int as i, sum(x{i} * r)::bigint as v from d" for i in range(1, P + 1))

for _m in linalg.GRAMS:
    add(f"gram_{_m}", lambda spark, d, m=_m: linalg.gram(regression4(spark, d), P, m), GRAM_SQL)
    add(f"xty_{_m}", lambda spark, d, m=_m: linalg.gram(linalg.augmented(regression4(spark, d)), P + 2, m).where(f"j = {P + 1} and i <= {P}").select("i", "v"), XTY_SQL)


@query("column_moments", f"with {DESIGN_SQL} " + " union all ".join(f"select {i}::int as d, count(*)::bigint as n, sum(x{i})::bigint as s, sum(x{i} * x{i})::bigint as ss from d" for i in range(1, P + 1)))
def column_moments(spark, d):
    return linalg.column_moments(regression4(spark, d))


@query("blasso_center", f"with {DESIGN_SQL}, m as (select avg(r::double) as m from d) select count(*)::bigint as n, {cents('avg(r::double)', '1e6')} as mean, {cents('sum((r - m) * (r - m)) / count(*)', '1e2')} as var from d, m")
def center(spark, d):
    """Centred response by one broadcast mean: its count, mean and variance."""
    r = regression4(spark, d).select("r")
    m = r.agg(F.avg(F.col("r").cast("double")).alias("m"))
    c = r.crossJoin(F.broadcast(m)).select("r", (F.col("r") - F.col("m")).alias("y"))
    return c.agg(F.count(F.lit(1)).alias("n"), small(F.avg(F.col("r").cast("double")), 1e6).alias("mean"), small(F.sum(F.col("y") * F.col("y")) / F.count(F.lit(1)), 1e2).alias("var"))


BETA = np.array([1.5, -2.0, 0.5, 0.25])
_FIT = " + ".join(f"{b}::double * x{j + 1}" for j, b in enumerate(BETA))
SSE_SQL = f"with {DESIGN_SQL}, m as (select sum(r)::double / count(*) as m from d) select {cents(f'sum(pow(r - m - ({_FIT}), 2)) / count(*)', '1e2')} as mse from d, m"

for _n, _f in {"pass": dataflow, "relational": relational, "pullgraph": pullgraph, "pushgraph": pushgraph, "superblock": superblock}.items():

    def _sse(spark, d, f=_f):
        design = regression4(spark, d)
        data = linalg.regression_data(design, P)
        return f.blasso_sse(design, data, BETA).select(small(F.col("sse") / float(data.n), 1e2).alias("mse"))

    add(f"blasso_sse_{_n}", _sse, SSE_SQL)


for _n, _f in {"dataflow": dataflow, "relational": relational, "pullgraph": pullgraph, "pushgraph": pushgraph}.items():

    def _block_sse(spark, d, f=_f):
        design = regression4(spark, d)
        data = linalg.regression_data(design, P)
        return f.blasso_sse_blocks(superblock.pack_design(design), data, BETA).select(small(F.col("sse") / float(data.n), 1e2).alias("mse"))

    add(f"blasso_sse_{_n}_block", _block_sse, SSE_SQL)


@query("blasso_sse_python", SSE_SQL)
def sse_python(spark, d):
    design = regression4(spark, d)
    data = linalg.regression_data(design, P)
    return dataflow.blasso_sse(design, data, BETA, "python").select(small(F.col("sse") / float(data.n), 1e2).alias("mse"))


@query("blasso_sse_gram", SSE_SQL)
def sse_gram(spark, d):
    data = linalg.regression_data(regression4(spark, d), P)
    return spark.createDataFrame([(blasso.sse_gram(data, BETA),)], "sse double").select(small(F.col("sse") / float(data.n), 1e2).alias("mse"))


_M = "abs(1.0::double * 2.0::double / b)"


@query("blasso_inv_tau2", f"""
with b as (select o_orderkey as j, o_totalprice / 1000.0::double as b from orders),
a as (select j, {_M} as m, 1.0::double as l, pow({normal('blasso', 7, 0, 1, 'tau', '=j', 'n')}, 2.0::double) as y, {u('blasso', 7, 0, 1, 'tau', '=j', 'u')} as u from b),
w as (select *, m * y / (2.0::double * l) as w from a), x as (select *, m / (1.0::double + w + sqrt(w * (w + 2.0::double))) as x from w)
select j, {cents("case when u <= m / (m + x) then x else m * m / x end", '1e6')} as v from x""")
def inv_tau2(spark, d):
    """Auxiliary draws for a table of coefficients (an order's total in thousands for each order) and a variance of 4."""
    b = load(spark, d, "orders").select(F.col("o_orderkey").alias("j"), (F.col("o_totalprice") / 1000.0).alias("b"))
    return blasso.inv_tau2_table(b, 4.0, SPEC, 1).select("j", small(F.col("v"), 1e6).alias("v"))


_SHAPE = f"({SPEC.a0}::double + (n + {P}.0::double) / 2.0::double)"
_SIGMA2 = f"""with {DESIGN_SQL}, m as (select sum(r)::double / count(*) as m, count(*)::double as n from d),
e as (select sum(pow(r - m - ({_FIT}), 2)) as sse, any_value(n) as n from d, m)
select {cents(f"({SPEC.b0}::double + (sse + {float((BETA**2).sum())!r}::double) / 2.0::double) / {gamma(_SHAPE, 'blasso', 7, 0, 1, 'sigma', 's')}", '1e2')} as sigma2 from e"""


@query("blasso_sigma2", _SIGMA2)
def sigma2(spark, d):
    """Variance draw for given coefficients and unit auxiliary values."""
    data = linalg.regression_data(regression4(spark, d), P)
    s = blasso.draw_sigma2(data, BETA, np.ones(P), blasso.sse_gram(data, BETA), SPEC, 1)
    return spark.createDataFrame([(float(s),)], "sigma2 double").select(small(F.col("sigma2"), 1e2).alias("sigma2"))


_TWO = f"""with {DESIGN_SQL},
m as (select count(*)::double as n, sum(r)::double as sr, sum(x1 * x1)::double as a, sum(x1 * x2)::double as b, sum(x2 * x2)::double as c, sum(x1 * r)::double as x1r, sum(x2 * r)::double as x2r, sum(x1)::double as s1, sum(x2)::double as s2 from d),
t as (select a, b, c, x1r - s1 * sr / n as p, x2r - s2 * sr / n as q from m)"""


@query("ols_p2", f"{_TWO} select 0::int as j, {cents('(c * p - b * q) / (a * c - b * b)', '1e6')} as v from t union all select 1::int, {cents('(a * q - b * p) / (a * c - b * b)', '1e6')} from t")
def ols(spark, d):
    two = regression4(spark, d).select("id", F.slice("q", 1, 2).alias("q"), "r")
    b = baselines.ols(linalg.regression_data(two, 2))
    return spark.createDataFrame([(j, float(x)) for j, x in enumerate(b)], "j int, v double").select("j", small(F.col("v"), 1e6).alias("v"))


_Z0, _Z1 = normal("blasso", 7, 0, 1, "beta", "b", 0), normal("blasso", 7, 0, 1, "beta", "b", 1)


@query("blasso_beta_p2", f"""{_TWO},
f as (select sqrt(a + 1.0::double) as l11, b / sqrt(a + 1.0::double) as l21, sqrt(c + 1.0::double - b * b / (a + 1.0::double)) as l22, p, q from t),
g as (select *, p / l11 + 2.0::double * {_Z0} as y1, (q - l21 * p / l11) / l22 + 2.0::double * {_Z1} as y2 from f)
select 0::int as j, {cents('(y1 - l21 * y2 / l22) / l11', '1e6')} as v from g union all select 1::int, {cents('y2 / l22', '1e6')} from g""")
def beta_p2(spark, d):
    """Coefficient draw of two regressors with unit auxiliary values and a variance of 4."""
    two = regression4(spark, d).select("id", F.slice("q", 1, 2).alias("q"), "r")
    b = blasso.draw_beta(linalg.regression_data(two, 2), np.ones(2), 4.0, blasso.Spec(2), 1)
    return spark.createDataFrame([(j, float(x)) for j, x in enumerate(b)], "j int, v double").select("j", small(F.col("v"), 1e6).alias("v"))


@query("lasso_design")
def design(spark, d):
    """The wide design's column sums, p = 100."""
    return linalg.column_moments(lasso_design(spark, d, 100))


@query("src_tables", "select 'orders' as name, count(*)::bigint as n from orders union all select 'part', count(*)::bigint from part union all select 'customer', count(*)::bigint from customer")
def tables(spark, d):
    out = None
    for name in ("orders", "part", "customer"):
        n = load(spark, d, name).agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("name"), "n")
        out = n if out is None else out.union(n)
    return out
