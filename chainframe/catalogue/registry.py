"""Registration of queries, and pieces of SQL for portable variates."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Registers a function (spark, sf_dir) -> DataFrame under ``name``, with the SQL for the same rows if there is any."""

    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def add(name: str, f: Callable, sql: str | None = None) -> None:
    query(name, sql)(f)


def text(*parts) -> str:
    """SQL of an address: parts are SQL expressions, or values written as text."""
    return "concat_ws('|', " + ", ".join(f"({p[1:]})::varchar" if isinstance(p, str) and p.startswith("=") else f"'{p}'" for p in parts) + ")"


def u(*parts) -> str:
    """SQL of a portable uniform; an expression is marked by a leading ``=``."""
    return f"((('0x' || substr(md5({text(*parts)}), 1, 13))::bigint)::double + 0.5::double) / 4503599627370496::double"


def normal(*parts) -> str:
    return f"(sqrt(-2.0::double * ln({u(*parts, 'r')})) * cos(6.283185307179586::double * ({u(*parts, 'a')})))"


def gamma(a: str, *parts) -> str:
    """SQL of a gamma: the first accepted of eight attempts, else the last."""
    d = f"((case when ({a}) < 1 then ({a}) + 1.0::double else ({a})::double end) - 1.0::double / 3.0::double)"
    v = f"pow(1.0::double + {normal(*parts, 'n', '=attempt')} / sqrt(9.0::double * {d}), 3.0::double)"
    ok = f"{v} > 0 and ln({u(*parts, 'u', '=attempt')}) < 0.5::double * pow({normal(*parts, 'n', '=attempt')}, 2) + {d} - {d} * {v} + {d} * ln(case when {v} > 0 then {v} else 1.0::double end)"
    first = f"list_filter(list_transform(range(8), lambda attempt: case when {ok} then {d} * {v} end), lambda g: g is not null)[1]"
    return f"({first} * case when ({a}) < 1 then pow({u(*parts, 'b')}, 1.0::double / ({a})) else 1.0::double end)"


def cents(x: str, scale: str = "1e8") -> str:
    """A real as a whole number of small units, rounded the same way in both engines."""
    return f"floor(({x}) * {scale}::double + 0.5::double)::bigint"
