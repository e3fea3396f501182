"""SQL of whole chains: start and sweeps unrolled, one table for each variable and sweep.

Each function gives the text of a query with the rows of a trace (chain, iter, param, idx, value), values rounded to ``PLACES``.  Draws are the
portable ones, so the rows must be those of every style.
"""

from __future__ import annotations

from chainframe.catalogue.registry import gamma, normal, u

#: Decimals that values of a chain are compared to.
PLACES = 3


def _with(tables: list[tuple[str, str]], last: str) -> str:
    return "with " + ",\n".join(f"{name} as materialized ({body})" for name, body in tables) + "\n" + last


def _rows(parts: list[str]) -> str:
    """Trace rows from selects of (iter, param, idx, value)."""
    union = " union all ".join(parts)
    return f"select 0::int as chain, iter::int as iter, param, idx, round(value, {PLACES}) as value from ({union})"


# --- mixture in one dimension ----------------------------------------------------------------------------------------


def mixture_1d(points: str, k: int, bits: int, sweeps: int, alpha: float = 1.0) -> str:
    """``points`` selects (id, q) with q a whole number."""
    unit, d = float(1 << bits), ("gmm", 7, 0)
    t = [("pts", points), ("hy", f"select n, s / n / {unit}::double as m, (ss - s * s / n) / n / ({unit}::double * {unit}::double) as v from (select count(*)::double as n, sum(q)::double as s, sum(q * q)::double as ss from pts)")]
    t.append(("p0", f"select k, 1.0::double / {k} as pi, m + sqrt(v) * {normal(*d, 0, 'mu', '=k', 0)} as mu, v / (2.0::double * {gamma('1.5::double', *d, 0, 'sigma', '=k', 'd', 0)}) as sg from hy, (select unnest(range({k})) as k)"))
    out = []
    for i in range(1, sweeps + 1):
        t.append((f"w{i}", f"select k, 1.0::double / sg as p, mu / sg as pm, -0.5::double / sg as a, ln(pi) - 0.5::double * ln(sg) - 0.5::double * mu * (mu / sg) as c from p{i - 1}"))
        t.append((f"s{i}", f"select id, q, k, a * (x * x) + pm * x + c as s from (select id, q, q / {unit}::double as x from pts), w{i}"))
        t.append((f"e{i}", f"select id, q, k, exp(s - max(s) over (partition by id)) as e from s{i}"))
        t.append((f"c{i}", f"select id, q, k, sum(e) over (partition by id order by k) as c, sum(e) over (partition by id) as t from e{i}"))
        t.append((f"k{i}", f"select id, q, min(k) as k from c{i} where c > ({u(*d, i, 'c', '=id')}) * t group by id, q"))
        t.append((f"n{i}", f"select g.k, count(z.id)::double as n, coalesce(sum(z.q), 0)::double / {unit}::double as s1, coalesce(sum(z.q * z.q), 0)::double / ({unit}::double * {unit}::double) as s2 from (select unnest(range({k})) as k) g left join k{i} z on z.k = g.k group by g.k"))
        t.append((f"m{i}", f"select k, z.n, s1, s2, v, ((hy.m / v + p * s1) / sqrt(1.0::double / v + z.n * p) + {normal(*d, i, 'mu', '=k', 0)}) / sqrt(1.0::double / v + z.n * p) as mu from (select * from n{i} join w{i} using (k)) z, hy"))
        t.append((f"g{i}", f"select k, mu, (v + s2 - 2.0::double * mu * s1 + n * mu * mu) / (2.0::double * {gamma('((n + 3.0::double) / 2.0::double)', *d, i, 'sigma', '=k', 'd', 0)}) as sg, {gamma(f'({alpha}::double + n)', *d, i, 'pi', 'p', 0, '=k')} as g from m{i}"))
        t.append((f"p{i}", f"select k, g / sum(g) over () as pi, mu, sg from g{i}"))
        out += [f"select {i} as iter, 'pi' as param, k::varchar as idx, pi as value from p{i}", f"select {i}, 'mu', k || ',0', mu from p{i}", f"select {i}, 'sigma', k || ',0,0', sg from p{i}"]
    return _with(t, _rows(out))


# --- Lasso of two regressors -------------------------------------------------------------------------------------------


def lasso_2(design: str, sweeps: int, lam: float = 1.0, a0: float = 0.5, b0: float = 1.0) -> str:
    """``design`` selects (x1, x2, r), whole numbers."""
    d = ("blasso", 7, 0)
    t = [("de", design)]
    t.append(("mo", "select count(*)::double as n, sum(r)::double as sr, sum(r * r)::double as rr, sum(x1 * x1)::double as a, sum(x1 * x2)::double as b, sum(x2 * x2)::double as c, sum(x1 * r)::double as u, sum(x2 * r)::double as w, sum(x1)::double as c1, sum(x2)::double as c2 from de"))
    t.append(("da", "select n, sr / n as m, a, b, c, (n * u - c1 * sr) / n as p, (n * w - c2 * sr) / n as q, (n * rr - sr * sr) / n as yy from mo"))
    t.append(("b0", "select ((c + 1) * p - b * q) / ((a + 1) * (c + 1) - b * b) as b1, ((a + 1) * q - b * p) / ((a + 1) * (c + 1) - b * b) as b2, yy / n as s2 from da"))
    out = []
    for i in range(1, sweeps + 1):

        def tau(j: int, i: int = i) -> str:
            mean, y, v = f"({lam}::double * sqrt(s2) / abs(b{j + 1}))", f"pow({normal(*d, i, 'tau', j, 'n')}, 2.0::double)", u(*d, i, "tau", j, "u")
            w = f"({mean} * {y} / (2.0::double * {lam * lam}::double))"
            x = f"({mean} / (1.0::double + {w} + sqrt({w} * ({w} + 2.0::double))))"
            return f"case when {v} <= {mean} / ({mean} + {x}) then {x} else {mean} * {mean} / {x} end"

        t.append((f"t{i}", f"select {tau(0)} as t1, {tau(1)} as t2, sqrt(s2) as sd from b{i - 1}"))
        t.append((f"f{i}", f"select t1, t2, sd, p, q, sqrt(a + t1) as l11, b / sqrt(a + t1) as l21, sqrt(c + t2 - (b / sqrt(a + t1)) * (b / sqrt(a + t1))) as l22 from t{i}, da"))
        t.append((f"y{i}", f"select *, p / l11 + sd * {normal(*d, i, 'beta', 'b', 0)} as y1, (q - l21 * (p / l11)) / l22 + sd * {normal(*d, i, 'beta', 'b', 1)} as y2 from f{i}"))
        t.append((f"v{i}", f"select t1, t2, (y1 - l21 * (y2 / l22)) / l11 as b1, y2 / l22 as b2 from y{i}"))
        t.append((f"e{i}", f"select sum(pow(r - m - (x1 * b1 + x2 * b2), 2)) as sse from de, da, v{i}"))
        shape = f"({a0}::double + (n + 2.0::double) / 2.0::double)"
        t.append((f"b{i}", f"select b1, b2, ({b0}::double + (sse + b1 * b1 * t1 + b2 * b2 * t2) / 2.0::double) / {gamma(shape, *d, i, 'sigma', 's')} as s2 from v{i}, e{i}, da"))
        out += [f"select {i} as iter, 'beta' as param, '0' as idx, b1 as value from b{i}", f"select {i}, 'beta', '1', b2 from b{i}", f"select {i}, 'sigma2', '', s2 from b{i}"]
    return _with(t, _rows(out))


# --- hidden Markov model -----------------------------------------------------------------------------------------------


def _dirichlets(counts: str, rows: int, width: int, first: int, *address, prior: float = 1.0) -> str:
    """(r, c, p): a gamma for each cell of the full grid, over the row's sum; ``counts`` selects (a, b, n)."""
    return f"""select r, c, g / sum(g) over (partition by r) as p from (select r, c, {gamma(f'({prior}::double + coalesce(n, 0))', *address, '=r', '=c')} as g
from (select r, c from (select unnest(range({rows})) as r), (select unnest(range({width})) as c)) left join ({counts}) x on x.a = r and x.b = c + {first})"""


def hidden_markov(tokens: str, k: int, v: int, sweeps: int) -> str:
    """``tokens`` selects (doc_id, pos, word)."""
    d = ("hmm", 7, 0)
    t = [("tk", tokens), ("y0", f"select doc_id, pos, word, floor(({u(*d, 0, 'y', '=doc_id', '=pos')}) * {k}.0::double)::int as s from tk")]
    out = []
    for i in range(1, sweeps + 1):
        y = f"y{i - 1}"
        t.append((f"r{i}", f"select *, lag(s) over w as before, lead(s) over w as after from {y} window w as (partition by doc_id order by pos)"))
        t.append((f"em{i}", _dirichlets(f"select s as a, word as b, count(*) as n from {y} group by all", k, v, 1, *d, i, "p", "emit")))
        t.append((f"tr{i}", _dirichlets(f"select s as a, after as b, count(*) as n from r{i} where after is not null group by all", k, k, 0, *d, i, "p", "trans")))
        t.append((f"st{i}", _dirichlets(f"select 0 as a, s as b, count(*) as n from {y} where pos = 1 group by all", 1, k, 0, *d, i, "p", "start")))
        t.append((f"c{i}", f"""select q.doc_id, q.pos, q.word, e.r as s, coalesce(l.p, b.p) * e.p * coalesce(x.p, 1.0::double) as p from r{i} q join em{i} e on e.c = q.word - 1 join st{i} b on b.c = e.r
left join tr{i} l on l.r = q.before and l.c = e.r left join tr{i} x on x.r = e.r and x.c = q.after where q.pos % 2 = {i % 2}"""))
        t.append((f"d{i}", f"select doc_id, pos, s, sum(p) over (partition by doc_id, pos order by s) as c, sum(p) over (partition by doc_id, pos) as t from c{i}"))
        t.append((f"n{i}", f"select doc_id, pos, min(s) as s from d{i} where c > ({u(*d, i, 'y', '=doc_id', '=pos')}) * t group by all"))
        t.append((f"y{i}", f"select o.doc_id, o.pos, o.word, coalesce(n.s, o.s)::int as s from {y} o left join n{i} n using (doc_id, pos)"))
        out += [f"select {i} as iter, 'start' as param, c::varchar as idx, p as value from st{i}", f"select {i}, 'trans', r || ',' || c, p from tr{i}"]
    return _with(t, _rows(out))


# --- topics ------------------------------------------------------------------------------------------------------------


def topics(tokens: str, n_topics: int, v: int, sweeps: int) -> str:
    """``tokens`` selects (doc_id, pos, word); the ten words of largest weight of each topic after each sweep."""
    d = ("lda", 7, 0)
    grid = f"(select doc_id, t from (select distinct doc_id from tk), (select unnest(range({n_topics})) as t))"
    t = [("tk", tokens), ("h0", f"select doc_id, t, g / sum(g) over (partition by doc_id) as p from (select doc_id, t, {gamma('1.0::double', *d, 0, 'theta', '=doc_id', '=t')} as g from {grid})")]
    t.append(("f0", _dirichlets("select 0 as a, 0 as b, 0 as n where false", n_topics, v, 0, *d, 0, "phi", "phi")))
    out = []
    for i in range(1, sweeps + 1):
        t.append((f"c{i}", f"select k.doc_id, k.pos, k.word, h.t, h.p * f.p as p from tk k join h{i - 1} h using (doc_id) join f{i - 1} f on f.r = h.t and f.c = k.word - 1"))
        t.append((f"d{i}", f"select doc_id, pos, word, t, sum(p) over (partition by doc_id, pos order by t) as c, sum(p) over (partition by doc_id, pos) as s from c{i}"))
        t.append((f"z{i}", f"select doc_id, pos, word, min(t) as z from d{i} where c > ({u(*d, i, 'z', '=doc_id', '=pos')}) * s group by all"))
        t.append((f"f{i}", _dirichlets(f"select z as a, word as b, count(*) as n from z{i} group by all", n_topics, v, 1, *d, i, "phi", "phi")))
        t.append((f"h{i}", f"select doc_id, t, g / sum(g) over (partition by doc_id) as p from (select x.doc_id, x.t, {gamma('(1.0::double + coalesce(n, 0))', *d, i, 'theta', '=x.doc_id', '=x.t')} as g from {grid} x left join (select doc_id, z, count(*) as n from z{i} group by all) y on y.doc_id = x.doc_id and y.z = x.t)"))
        out.append(f"select {i} as iter, 'phi' as param, r || ',' || c as idx, p as value from (select *, row_number() over (partition by r order by p desc, c) as o from f{i}) where o <= 10")
    return _with(t, _rows(out))


# --- imputation in two dimensions --------------------------------------------------------------------------------------

TWO = "(select unnest(range(2)) as k)"


def _inverse_wishart(table: str, nu: str, p00: str, p01: str, p11: str, i: int, key: str, keep: str) -> str:
    """(keep..., s00, s01, s11) by the lower factor of a unit Wishart."""
    d = ("gmm", 7, 0, i, "sigma", key)
    t = f"select *, sqrt(2.0::double * {gamma(f'(({nu}) / 2.0::double)', *d, 'd', 0)}) as t00, sqrt(2.0::double * {gamma(f'(({nu} - 1.0::double) / 2.0::double)', *d, 'd', 1)}) as t11, {normal(*d, 'l', 1, 0)} as t10, sqrt({p00}) as l00, ({p01}) / sqrt({p00}) as l10, sqrt(({p11}) - (({p01}) / sqrt({p00})) * (({p01}) / sqrt({p00}))) as l11 from {table}"
    x = f"select *, l00 / t00 as x00, l10 / t00 as x01, (0.0::double - t10 * (l00 / t00)) / t11 as x10, (l11 - t10 * (l10 / t00)) / t11 as x11 from ({t})"
    return f"select {keep}, x00 * x00 + x10 * x10 as s00, x00 * x01 + x10 * x11 as s01, x01 * x01 + x11 * x11 as s11 from ({x})"


def fill_and_draw(state: str, model: str, i: int, bits: int, prefix: str) -> list[tuple[str, str]]:
    """Tables ``{prefix}f`` (filled points) and ``{prefix}k`` (with the cluster drawn), from state (id, mask, f0, f1, c) and model (k, pi, m0, m1, s00, s01, s11)."""
    unit, d = float(1 << bits), ("gmm", 7, 0, i)
    z0, z1 = normal(*d, "x", "=id", 0), normal(*d, "x", "=id", 1)
    fixed = lambda e: f"floor(({e}) * {unit}::double + 0.5::double)::bigint"
    tiny = "0.000000000001::double"
    both = f"select s.id, s.mask, s.f0, s.f1, m.*, {z0} as z0, {z1} as z1 from {state} s join {model} m on m.k = s.c"
    one = f"m0 - s01 / s11 * m1 + s01 / s11 * (f1 / {unit}::double) + sqrt(s00 - s01 / s11 * s01 + {tiny}) * z0"
    two = f"m1 - s01 / s00 * m0 + s01 / s00 * (f0 / {unit}::double) + sqrt(s11 - s01 / s00 * s01 + {tiny}) * z1"
    lower = f"s01 / sqrt(s00 + {tiny})"
    filled = f"select id, mask, case mask when 1 then {fixed(one)} when 3 then {fixed(f'm0 + sqrt(s00 + {tiny}) * z0')} else f0 end as f0, case mask when 2 then {fixed(two)} when 3 then {fixed(f'm1 + {lower} * z0 + sqrt(s11 + {tiny} - {lower} * ({lower})) * z1')} else f1 end as f1 from ({both})"
    weights = f"select k, s11 / det as p00, 0.0::double - s01 / det as p01, s00 / det as p11, m0, m1, ln(pi) - 0.5::double * ln(det) as c from (select *, s00 * s11 - s01 * s01 as det from {model})"
    scored = f"select id, k, -0.5::double * p00 * x * x - p01 * x * y - 0.5::double * p11 * y * y + (p00 * m0 + p01 * m1) * x + (p01 * m0 + p11 * m1) * y + c - 0.5::double * (m0 * (p00 * m0 + p01 * m1) + m1 * (p01 * m0 + p11 * m1)) as s from (select id, f0 / {unit}::double as x, f1 / {unit}::double as y from {prefix}f), ({weights})"
    walked = f"select id, k, sum(e) over (partition by id order by k) as c, sum(e) over (partition by id) as t from (select id, k, exp(s - max(s) over (partition by id)) as e from ({scored}))"
    drawn = f"select f.id, f.mask, f.f0, f.f1, z.k as c from {prefix}f f join (select id, min(k) as k from ({walked}) where c > ({u(*d, 'c', '=id')}) * t group by id) z using (id)"
    return [(f"{prefix}f", filled), (f"{prefix}k", drawn)]


def imputation_2d(censored: str, bits: int, sweeps: int) -> str:
    """``censored`` selects (id, mask, x0, x1), hidden cells null."""
    unit, d = float(1 << bits), ("gmm", 7, 0)
    moments = lambda c: f"sum({c})::double / count({c}) / {unit}::double"
    square = lambda c: f"sum({c} * {c})::double / count({c}) / ({unit}::double * {unit}::double)"
    t = [("ce", censored), ("hy", f"select {moments('x0')} as h0, {moments('x1')} as h1, {square('x0')} - ({moments('x0')}) * ({moments('x0')}) as v0, {square('x1')} - ({moments('x1')}) * ({moments('x1')}) as v1 from ce")]
    t.append(("q0k", f"select id, mask, coalesce(x0, floor(h0 * {unit}::double + 0.5::double)::bigint) as f0, coalesce(x1, floor(h1 * {unit}::double + 0.5::double)::bigint) as f1, floor(({u(*d, 0, 'c0', '=id')}) * 2.0::double)::int as c from ce, hy"))
    t.append(("i0", f"select k, 0.5::double as pi, h0 + sqrt(v0) * {normal(*d, 0, 'mu', '=k', 0)} as m0, h1 + sqrt(v1) * {normal(*d, 0, 'mu', '=k', 1)} as m1, v0, v1 from hy, {TWO}"))
    t.append(("p0", _inverse_wishart("i0", "4.0::double", "v0", "0.0::double", "v1", 0, "=k", "k, pi, m0, m1")))
    out = []
    for i in range(1, sweeps + 1):
        t += fill_and_draw(f"q{i - 1}k", f"p{i - 1}", i, bits, f"q{i}")
        real = lambda e, n=1: f"coalesce(sum({e}), 0)::double / pow({unit}::double, {n})"
        t.append((f"n{i}", f"select g.k, count(z.id)::double as n, {real('z.f0')} as a0, {real('z.f1')} as a1, {real('z.f0 * z.f0', 2)} as a00, {real('z.f0 * z.f1', 2)} as a01, {real('z.f1 * z.f1', 2)} as a11 from {TWO} g left join q{i}k z on z.c = g.k group by g.k"))
        t.append((f"o{i}", f"select k, n, a0, a1, a00, a01, a11, v0, v1, h0, h1, s11 / (s00 * s11 - s01 * s01) as r00, 0.0::double - s01 / (s00 * s11 - s01 * s01) as r01, s00 / (s00 * s11 - s01 * s01) as r11 from n{i} join p{i - 1} using (k), hy"))
        t.append((f"u{i}", f"select *, sqrt(1.0::double / v0 + n * r00) as c00, n * r01 / sqrt(1.0::double / v0 + n * r00) as c10, h0 / v0 + r00 * a0 + r01 * a1 as b0, h1 / v1 + r01 * a0 + r11 * a1 as b1 from o{i}"))
        t.append((f"x{i}", f"select *, sqrt(1.0::double / v1 + n * r11 - c10 * c10) as c11 from u{i}"))
        t.append((f"y{i}", f"select *, ((b1 - c10 * (b0 / c00)) / c11 + {normal(*d, i, 'mu', '=k', 1)}) / c11 as m1 from x{i}"))
        t.append((f"m{i}", f"select *, (b0 / c00 + {normal(*d, i, 'mu', '=k', 0)} - c10 * m1) / c00 as m0 from y{i}"))
        t.append((f"w{i}", f"select k, n, m0, m1, v0 + a00 - 2.0::double * m0 * a0 + n * m0 * m0 as q00, a01 - m0 * a1 - a0 * m1 + n * m0 * m1 as q01, v1 + a11 - 2.0::double * m1 * a1 + n * m1 * m1 as q11, {gamma('(1.0::double + n)', *d, i, 'pi', 'p', 0, '=k')} as g from m{i}"))
        t.append((f"l{i}", f"select k, n, g / sum(g) over () as pi, m0, m1, q00, q01, q11 from w{i}"))
        t.append((f"p{i}", _inverse_wishart(f"l{i}", "(n + 4.0::double)", "q00", "q01", "q11", i, "=k", "k, pi, m0, m1")))
        out += [f"select {i} as iter, 'pi' as param, k::varchar as idx, pi as value from p{i}", f"select {i}, 'mu', k || ',0', m0 from p{i}", f"select {i}, 'mu', k || ',1', m1 from p{i}"]
        out += [f"select {i}, 'sigma', k || ',{a},{b}', s{a}{b} from p{i}" for a, b in ((0, 0), (0, 1), (1, 1))]
    return _with(t, _rows(out))
