"""Kernels over Arrow batches that several styles share."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import _parse_datatype_string

from chainframe.functions.rng import pick_cdf
from chainframe.functions.vectors import Ragged, ragged
from chainframe.models import gmm, hmm, lda

#: Numbers that the features of a run of points hold at most.
FEATURE_CELLS = 2_000_000


def matrix(column: pa.ListArray, d: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), d) if len(column) else np.empty((0, d), np.int64)


def gmm_members(ids: list, q: np.ndarray, w: np.ndarray, spec: gmm.Spec, it: int) -> np.ndarray:
    u, k = spec.draws(it, "c").uniforms(ids), np.empty(len(q), np.int64)
    run = max(1, FEATURE_CELLS // w.shape[1])
    for a in range(0, len(q), run):  # a point has about d^2 / 2 features, so only a run of points is spread out at a time
        s = slice(a, a + run)
        k[s] = pick_cdf(gmm.member_weights(q[s] / float(1 << spec.bits), w), u[s])
    return k


def whole(spec: gmm.Spec) -> str:
    """Type of sums: longs, or decimals where a spec is wide."""
    return "decimal(38,0)" if spec.wide else "long"


def gmm_stats_ddl(spec: gmm.Spec) -> str:
    return f"k int, n long, s1 array<{whole(spec)}>, s2 array<{whole(spec)}>"


def sums_list(rows, spec: gmm.Spec) -> list[list]:
    """Rows of Python integers in the form that their type takes; sums beyond 63 bits are refused unless the spec is wide."""
    if spec.wide:
        return [[Decimal(int(v)) for v in row] for row in rows]
    if any(abs(int(v)) >= 1 << 63 for row in rows for v in row):
        raise OverflowError("sums beyond 63 bits: use Spec(wide=True)")
    return [[int(v) for v in row] for row in rows]


def stats_batch(s: gmm.Stats, spec: gmm.Spec) -> pa.RecordBatch:
    at = np.flatnonzero(s.n)
    sums = pa.list_(pa.decimal128(38, 0) if spec.wide else pa.int64())
    return pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array([int(v) for v in s.n[at]], pa.int64()), pa.array(sums_list(s.s1[at], spec), sums), pa.array(sums_list(s.s2[at], spec), sums)], names=["k", "n", "s1", "s2"])


def gmm_partial(model: gmm.Model, spec: gmm.Spec, it: int, packed: bool):
    """Arrow kernel: statistics of all points of a task (batches, or packed blocks), K rows at the end."""
    w = model.weights()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: gmm.Stats | None = None
        for b in batches:
            groups = ((x.as_py(), matrix(y.values, spec.d)) for x, y in zip(b.column("ids"), b.column("xs"), strict=True)) if packed else [(b.column("id").to_pylist(), matrix(b.column("q"), spec.d))]
            for ids, q in groups:
                if not len(ids):
                    continue
                s = gmm.block_stats(q, gmm_members(ids, q, w, spec, it), spec.k)
                total = s if total is None else gmm.Stats(total.n + s.n, total.s1 + s.s1, total.s2 + s.s2)
        if total is not None:
            yield stats_batch(total, spec)

    return run


def hmm_docs(m: hmm.Model, spec: hmm.Spec, it: int):
    """Arrow kernel: documents with their new states."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            words, states = b.column("words").to_pylist(), b.column("states").to_pylist()
            new = hmm.step_block(b.column("doc_id").to_pylist(), words, states, m, spec, it)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("words"), pa.array(hmm.split(new, words), pa.list_(pa.int32()))], names=["doc_id", "words", "states"])

    return run


TAGGED = "kind string, a int, b int, n long, doc_id long, words array<int>, states array<int>"


def hmm_both(m: hmm.Model, spec: hmm.Spec, it: int):
    """Arrow kernel: new states and the counts of them in one output, told apart by ``kind`` (y for states)."""
    schema = pa.schema([("kind", pa.string()), ("a", pa.int32()), ("b", pa.int32()), ("n", pa.int64()), ("doc_id", pa.int64()), ("words", pa.list_(pa.int32())), ("states", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for b in batches:
            words = b.column("words").to_pylist()
            new = hmm.step_block(b.column("doc_id").to_pylist(), words, b.column("states").to_pylist(), m, spec, it)
            for kind, c in hmm.count_block(words, new, spec).items():
                total[kind] = total.get(kind, 0) + c
            none = pa.nulls(b.num_rows)
            yield pa.RecordBatch.from_arrays([pa.array(["y"] * b.num_rows), none.cast(pa.int32()), none.cast(pa.int32()), none.cast(pa.int64()), b.column("doc_id").cast(pa.int64()), b.column("words"), pa.array(hmm.split(new, words), pa.list_(pa.int32()))], schema=schema)
        rows = []
        for kind, c in total.items():
            grid = np.atleast_2d(c) if kind != "g" else c[:, None]
            rows += [{"kind": kind, "a": int(i), "b": int(j) + (kind == "f"), "n": int(grid[i, j])} for i, j in zip(*np.nonzero(grid), strict=True)]
        if rows:
            yield pa.RecordBatch.from_pylist(rows, schema=schema)

    return run


def lda_drawn(phi: np.ndarray, spec: lda.Spec, it: int):
    """Arrow kernel: documents with the topics of their tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            words = opened(b.column("words"))
            z = lda.topics_block(opened(b.column("doc_id")), words, opened(b.column("theta")), phi, spec, it)[0]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("words"), b.column("theta"), lists(z.astype(np.int32), words.n, pa.int32())], names=["doc_id", "words", "theta", "z"])

    return run


def lda_docs(phi: np.ndarray, spec: lda.Spec, it: int):
    """Arrow kernel: (kind, ...) rows, documents with new topic weights (d) and counts of (topic, word) of the task (g)."""
    schema = pa.schema([("kind", pa.string()), ("t", pa.int32()), ("word", pa.int32()), ("n", pa.int64()), ("doc_id", pa.int64()), ("words", pa.list_(pa.int32())), ("theta", pa.list_(pa.float64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = np.zeros(spec.t * spec.v, np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            ids, words = b.column("doc_id").to_pylist(), b.column("words").to_pylist()
            theta = np.array(b.column("theta").to_pylist(), float)
            z, w, doc = lda.topics_block(ids, words, theta, phi, spec, it)
            g += np.bincount(z * spec.v + w - 1, minlength=len(g))
            new = lda.theta_block(ids, z, doc, spec, it)
            none = pa.nulls(b.num_rows)
            yield pa.RecordBatch.from_arrays([pa.array(["d"] * b.num_rows), none.cast(pa.int32()), none.cast(pa.int32()), none.cast(pa.int64()), b.column("doc_id").cast(pa.int64()), b.column("words"), pa.array(list(new), pa.list_(pa.float64()))], schema=schema)
        at = np.flatnonzero(g)
        none = pa.nulls(len(at))
        yield pa.RecordBatch.from_arrays([pa.array(["g"] * len(at), pa.string()), pa.array((at // spec.v).astype(np.int32)), pa.array((at % spec.v + 1).astype(np.int32)), pa.array(g[at]), none.cast(pa.int64()), none.cast(pa.list_(pa.int32())), none.cast(pa.list_(pa.float64()))], schema=schema)

    return run


LDA_TAGGED = "kind string, t int, word int, n long, doc_id long, words array<int>, theta array<double>"


def lda_collapsed(g: np.ndarray | None, spec: lda.Spec, it: int):
    """Arrow kernel: (kind, ...) rows, documents with new topics (d) and counts of (topic, word) of the task (g)."""
    schema = pa.schema([("kind", pa.string()), ("t", pa.int32()), ("word", pa.int32()), ("n", pa.int64()), ("doc_id", pa.int64()), ("words", pa.list_(pa.int32())), ("z", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(spec.t * spec.v, np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            old = None if g is None else b.column("z").to_pylist()
            z, w, n = lda.collapsed_block(b.column("doc_id").to_pylist(), b.column("words").to_pylist(), old, g, spec, it)
            counts += np.bincount(z * spec.v + w - 1, minlength=len(counts))
            none = pa.nulls(b.num_rows)
            new = pa.array([x.astype(np.int32) for x in np.split(z, np.cumsum(n)[:-1])], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(["d"] * b.num_rows), none.cast(pa.int32()), none.cast(pa.int32()), none.cast(pa.int64()), b.column("doc_id").cast(pa.int64()), b.column("words"), new], schema=schema)
        at = np.flatnonzero(counts)
        none = pa.nulls(len(at))
        yield pa.RecordBatch.from_arrays([pa.array(["g"] * len(at), pa.string()), pa.array((at // spec.v).astype(np.int32)), pa.array((at % spec.v + 1).astype(np.int32)), pa.array(counts[at]), none.cast(pa.int64()), none.cast(pa.list_(pa.int32())), none.cast(pa.list_(pa.int32()))], schema=schema)

    return run


LDA_COLLAPSED = "kind string, t int, word int, n long, doc_id long, words array<int>, z array<int>"


# --- blocks: what every style runs on one packed block; the styles differ in how the model gets there and where the statistics go ----------

HMM_MOVED = "states array<array<int>>, counts array<struct<kind:string,a:int,b:int,n:bigint>>"
LDA_MOVED = "theta array<array<double>>, counts array<struct<t:int,word:int,n:bigint>>"


def cells_ddl(spec: gmm.Spec) -> str:
    return f"array<struct<k:int,m:array<{whole(spec)}>>>"


def impute_ddl(spec: gmm.Spec) -> str:
    return f"fs array<array<bigint>>, cs array<int>, cells {cells_ddl(spec)}"


def nested(x, dtype) -> np.ndarray:
    """Equal-length rows as a matrix."""
    if isinstance(x, np.ndarray) and x.ndim == 2:
        return x.astype(dtype, copy=False)
    return np.array([np.asarray(row, dtype) for row in x]) if len(x) else np.empty((0, 0), dtype)


def cells(q: np.ndarray, k: np.ndarray, spec: gmm.Spec) -> list[dict]:
    """A block's statistics as one cell for each cluster that has points: count, sums and sums of products in one array."""
    s = gmm.block_stats(q, k, spec.k)
    at = np.flatnonzero(s.n)
    return [{"k": int(c), "m": m} for c, m in zip(at, sums_list([[s.n[c], *s.s1[c], *s.s2[c]] for c in at], spec), strict=True)]


def gmm_cells(ids, xs, w: np.ndarray, spec: gmm.Spec, it: int) -> list[dict]:
    if not len(ids):
        return []
    q = nested(xs, np.int64)
    return cells(q, gmm_members(list(ids), q, w, spec, it), spec)


def block_sse(xs, rs, beta: np.ndarray, mean: float) -> float:
    e = np.asarray(rs, np.float64) - mean - nested(xs, np.float64) @ beta if len(rs) else np.zeros(0)
    return float(e @ e)


def count_rows(words, states, spec: hmm.Spec, flat: np.ndarray | None = None) -> pa.StructArray:
    """A block's counts as rows (kind, a, b, n); ``flat`` are the states of all its tokens, if they are known already."""
    counts = hmm.count_block(words, hmm.flatten(words, states)[1] if flat is None else flat, spec)
    parts = []
    for kind, c in counts.items():
        grid = np.atleast_2d(c) if kind != "g" else c[:, None]
        i, j = np.nonzero(grid)
        parts.append(pa.StructArray.from_arrays([pa.repeat(kind, len(i)), pa.array(i, pa.int32()), pa.array(j + (kind == "f"), pa.int32()), pa.array(grid[i, j], pa.int64())], names=["kind", "a", "b", "n"]))
    return pa.concat_arrays(parts)


def lists(flat: np.ndarray, n: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    """Numbers end to end as lists of lengths ``n``."""
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(flat, kind))


def hmm_moved(ids, words, states, m: hmm.Model, spec: hmm.Spec, it: int) -> dict:
    words, states = ragged(words), ragged(states)
    new = hmm.step_block(list(ids), words, states, m, spec, it)
    return {"states": lists(new, words.n, pa.int32()), "counts": count_rows(words, states, spec, new)}


def lda_moved(ids, words, theta, phi: np.ndarray, spec: lda.Spec, it: int) -> dict:
    z, w, doc = lda.topics_block(list(ids), words, nested(theta, np.float64).reshape(len(ids), spec.t), phi, spec, it)
    cell, n = np.unique(z * spec.v + w - 1, return_counts=True)
    new = lda.theta_block(list(ids), z, doc, spec, it)
    counts = pa.StructArray.from_arrays([pa.array(cell // spec.v, pa.int32()), pa.array(cell % spec.v + 1, pa.int32()), pa.array(n, pa.int64())], names=["t", "word", "n"])
    return {"theta": lists(new.ravel(), np.full(len(new), spec.t), pa.float64()), "counts": counts}


def impute_moved(ids, masks, fs, cs, model: gmm.Model, spec: gmm.Spec, it: int) -> dict:
    from chainframe.models import impute

    if not len(ids):
        return {"fs": [], "cs": [], "cells": []}
    filled, new = impute.sweep_block(list(ids), nested(fs, np.int64), np.asarray(masks, np.int64), np.asarray(cs, np.int64), model, spec, it)
    return {"fs": filled.tolist(), "cs": [int(c) for c in new], "cells": cells(filled, new, spec)}


def opened(a: pa.Array):
    """Arrow values as the kernels take them: numbers as an array, lists of 32-bit numbers end to end, other lists (of one length) as a matrix,
    structs as dictionaries.  Nothing becomes a Python object for each number."""
    if pa.types.is_struct(a.type):
        columns = [opened(c) for c in a.flatten()]
        return [dict(zip(a.type.names, row, strict=True)) for row in zip(*columns, strict=True)]
    if pa.types.is_list(a.type):
        flat = a.flatten().to_numpy(zero_copy_only=False)
        return Ragged(flat.astype(np.int64), pc.list_value_length(a).to_numpy(zero_copy_only=False).astype(np.int64)) if a.type.value_type == pa.int32() else flat.reshape(len(a), -1) if len(a) else np.empty((0, 0))
    return a.to_pylist() if pa.types.is_string(a.type) else a.to_numpy(zero_copy_only=False)


def packed(rows: list, kind: pa.DataType) -> pa.Array:
    """Results of kernels as one Arrow array; dictionaries become structs, arrays become lists."""
    if pa.types.is_struct(kind):
        return pa.StructArray.from_arrays([packed([r[f.name] for r in rows], f.type) for f in kind], fields=list(kind))
    if rows and all(isinstance(r, pa.Array) for r in rows):
        return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(r) for r in rows])]), pa.int32()), pa.concat_arrays(rows).cast(kind.value_type), type=kind)
    return pa.array(rows, kind)


def block_udf(f, ddl: str):
    """A function over columns of packed blocks in Arrow, one call of ``f`` for each block."""
    kind = to_arrow_type(_parse_datatype_string(ddl))

    def run(*columns):
        return packed([f(*[opened(x.values) for x in values]) for values in zip(*columns, strict=True)], kind)

    run.__annotations__ = {"columns": pa.Array, "return": pa.Array}
    return F.arrow_udf(run, ddl)


def unpacked_sums(table, d: int):
    """(k, n, s1, s2) from (k, m)."""
    return table.select("k", F.get("m", F.lit(0)).cast("long").alias("n"), F.slice("m", 2, d).alias("s1"), F.slice("m", d + 2, d * (d + 1) // 2).alias("s2"))
