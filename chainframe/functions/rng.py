"""Random variates addressed by counters (V1-V11).

A draw is a pure function of its address (seed, chain, sweep, site, key, slot): it does not depend on partitioning, order
or retries, so a lost executor recomputes the same chain.  Every variate comes as a column expression and as a numpy twin
(class ``Draws``) of the same value.  Three generators: ``md5`` (portable, same in other SQL engines), ``xx`` (a hash of the address as text)
and ``counter`` (a chain of hashes of whole numbers: no text is made, and the numpy twin works on whole arrays).

Under ``counter`` the leading constants of an address are folded into one number; strings stand for their hash; columns must hold whole
numbers (string keys are hashed by the caller first, as ``fits`` does).
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import xxhash
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Attempts of the gamma sampler as a column: the first accepted one counts.  Each fails with a chance below 0.05; if all do, the query fails rather
#: than give a value that was not accepted.  The numpy twin tries as long as it takes.
ATTEMPTS = 64
#: Attempts that are written out; later ones are walked only by rows that need them.
WRITTEN_OUT = 2
MASK64 = (1 << 64) - 1
#: The primes of the 64-bit hash.
P1, P2, P3, P4, P5 = 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` evaluated once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def address(*parts) -> Column:
    """Parts joined to one string; null parts are written as such, so that addresses cannot collide."""
    as_text: list = []
    for p in parts:
        if isinstance(p, Column):
            as_text.append(F.coalesce(p.cast("string"), F.lit("null")))
        elif as_text and isinstance(as_text[-1], str):  # neighbouring constants are one piece of text, made once
            as_text[-1] += f"|{p}"
        else:
            as_text.append(str(p))
    return F.concat_ws("|", *[F.lit(p) if isinstance(p, str) else p for p in as_text])


def chain_hash(x, seed):
    """The engine's 64-bit hash of whole numbers under seeds; numpy arrays of unsigned numbers."""
    with np.errstate(over="ignore"):
        turn = lambda v, k: (v << np.uint64(k)) | (v >> np.uint64(64 - k))
        h = seed + np.uint64(P5 + 8 & MASK64)
        h = h ^ turn(x * np.uint64(P2), 31) * np.uint64(P1)
        h = turn(h, 27) * np.uint64(P1) + np.uint64(P4)
        h = (h ^ h >> np.uint64(33)) * np.uint64(P2)
        h = (h ^ h >> np.uint64(29)) * np.uint64(P3)
        return h ^ h >> np.uint64(32)


def _number(part) -> int:
    """A constant part as an unsigned number: whole numbers themselves, anything else by the hash of its text."""
    return int(part) & MASK64 if isinstance(part, (int, np.integer)) and not isinstance(part, bool) else xxhash.xxh64_intdigest(str(part), 42)


def folded(parts) -> int:
    """Constant parts as one unsigned number."""
    h = np.uint64(42)
    for p in parts:
        h = chain_hash(np.array([_number(p)], np.uint64), h)[0]
    return int(h)


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def numbers(*parts) -> list[Column]:
    """An address as columns of whole numbers: the leading constants folded into one, then part by part."""
    first = next((k for k, p in enumerate(parts) if isinstance(p, Column)), len(parts))
    tail = [p.cast("long") if isinstance(p, Column) else F.lit(_signed(_number(p))).cast("long") for p in parts[first:]]
    return [F.lit(_signed(folded(parts[:first]))).cast("long"), *tail]


def uniform(*parts, rng: str = "md5") -> Column:
    """Uniform on (0, 1), never 0 or 1."""
    if rng == "counter":
        return (F.shiftrightunsigned(F.xxhash64(*numbers(*parts)), 12).cast("double") + 0.5) / float(1 << 52)
    a = address(*parts)
    if rng == "xx":
        return (F.shiftrightunsigned(F.xxhash64(a), 12).cast("double") + 0.5) / float(1 << 52)
    return (F.conv(F.substring(F.md5(a), 1, 13), 16, 10).cast("double") + 0.5) / float(1 << 52)


def normal(*parts, rng: str = "md5") -> Column:
    """Standard normal by the cosine of two uniforms."""
    return F.sqrt(-2.0 * F.ln(uniform(*parts, "r", rng=rng))) * F.cos(2.0 * math.pi * uniform(*parts, "a", rng=rng))


def gumbel(*parts, rng: str = "md5") -> Column:
    return -F.ln(-F.ln(uniform(*parts, rng=rng)))


def exponential(*parts, rng: str = "md5") -> Column:
    return -F.ln(uniform(*parts, rng=rng))


def gamma(shape, *parts, rng: str = "md5") -> Column:
    """Gamma of unit scale by squeezed normals; a shape below 1 is raised by 1 and scaled by a power of a uniform."""
    a = shape if isinstance(shape, Column) else F.lit(float(shape))
    raised = F.when(a < 1.0, a + 1.0).otherwise(a)
    d = raised - 1.0 / 3.0

    def attempt(t):
        def tried(s):
            z, u, c = s["z"], s["u"], 1.0 / F.sqrt(9.0 * s["d"])
            v = F.pow(1.0 + c * z, F.lit(3.0))
            ok = (v > 0) & (F.ln(u) < 0.5 * z * z + s["d"] - s["d"] * v + s["d"] * F.ln(v))
            return F.struct((s["d"] * v).alias("g"), F.coalesce(ok, F.lit(False)).alias("ok"))

        return let(F.struct(normal(*parts, "n", t, rng=rng).alias("z"), uniform(*parts, "u", t, rng=rng).alias("u"), d.alias("d")), tried)

    # nested choices: a later attempt is evaluated only where the earlier ones failed
    def chosen(t):
        if t == WRITTEN_OUT:
            later = F.aggregate(F.sequence(F.lit(t), F.lit(ATTEMPTS - 1)), F.lit(None).cast("double"), lambda got, k: F.when(got.isNotNull(), got).otherwise(let(attempt(k), lambda x: F.when(x["ok"], x["g"]))))
            return F.coalesce(later, F.raise_error(F.lit("no attempt of the gamma sampler was accepted")).cast("double"))
        return let(attempt(t), lambda x: F.when(x["ok"], x["g"]).otherwise(chosen(t + 1)))

    return chosen(0) * F.when(a < 1.0, F.pow(uniform(*parts, "b", rng=rng), 1.0 / a)).otherwise(F.lit(1.0))


def inv_gamma(shape, scale, *parts, rng: str = "md5") -> Column:
    b = scale if isinstance(scale, Column) else F.lit(float(scale))
    return b / gamma(shape, *parts, rng=rng)


def inv_gaussian(mean: Column, shape: Column, *parts, rng: str = "md5") -> Column:
    """Inverse Gaussian by the smaller root of a squared normal; the root is written without cancellation for large means."""
    y = F.pow(normal(*parts, "n", rng=rng), F.lit(2.0))

    def root(s):
        m, lam = s["m"], s["l"]
        w = m * s["y"] / (2.0 * lam)
        x = m / (1.0 + w + F.sqrt(w * (w + 2.0)))
        return F.when(s["u"] <= m / (m + x), x).otherwise(m * m / x)

    return let(F.struct(mean.alias("m"), shape.alias("l"), y.alias("y"), uniform(*parts, "u", rng=rng).alias("u")), root)


def beta(a, b, *parts, rng: str = "md5") -> Column:
    """Beta from two gammas; Beta(1, 1) is a uniform."""
    if a == 1 and b == 1:
        return uniform(*parts, rng=rng)
    return let(F.struct(gamma(a, *parts, "x", rng=rng).alias("x"), gamma(b, *parts, "y", rng=rng).alias("y")), lambda s: s["x"] / (s["x"] + s["y"]))


def flip(p, *parts, rng: str = "md5") -> Column:
    return uniform(*parts, rng=rng) < p


def categorical_cdf(weights: Column, *parts, rng: str = "md5") -> Column:
    """Place (from 0) drawn with the weights of an array; their running sum is taken in order."""

    def picked(w):
        total = F.aggregate(w, F.lit(0.0), lambda a, x: a + x)

        def count(goal):
            walk = F.aggregate(w, F.struct(F.lit(0.0).alias("c"), F.lit(0).alias("k")), lambda a, x: F.struct((a["c"] + x).alias("c"), (a["k"] + F.when(a["c"] + x <= goal, 1).otherwise(0)).alias("k")))
            return F.least(walk["k"], F.size(w) - 1)

        return let(uniform(*parts, rng=rng) * total, count)

    return let(weights, picked)


def categorical_gumbel(log_weights: Column, *parts, rng: str = "md5") -> Column:
    """Place (from 0) of the largest log weight plus Gumbel noise."""
    noisy = F.transform(log_weights, lambda x, k: x + gumbel(*parts, k, rng=rng))
    return let(noisy, lambda a: F.array_position(a, F.array_max(a)).cast("int") - 1)


def dirichlet(alphas: Column, *parts, rng: str = "md5") -> Column:
    """Dirichlet over an array of weights."""
    drawn = F.transform(alphas, lambda a, k: gamma(a, *parts, k, rng=rng))
    return let(drawn, lambda g: F.transform(g, lambda x: x / F.aggregate(g, F.lit(0.0), lambda a, y: a + y)))


# --- numpy twins -----------------------------------------------------------------------------------------------------


def _is_array(p) -> bool:
    return isinstance(p, (list, np.ndarray))


def _taken(p, at: np.ndarray):
    return p[at] if isinstance(p, np.ndarray) else [p[k] for k in at]


def _numbers_of(p) -> np.ndarray:
    """An array part as unsigned numbers; strings by their hash."""
    x = np.asarray(p)
    return x.astype(np.int64).view(np.uint64) if x.dtype.kind in "iu" else np.array([_number(v) for v in x.tolist()], np.uint64)


#: Start, turns and constants of the 128-bit digest.
MD5_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
MD5_TURNS = [s for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for s in four * 4]
MD5_ADD = [int(abs(math.sin(i + 1)) * (1 << 32)) for i in range(64)]
#: Rows hashed at a time, so that the arrays stay in the cache; fewer rows of one layout than the second are hashed one by one.
MD5_RUN, MD5_FEW = 16384, 128


def _md5_heads(block: list) -> np.ndarray:
    """First 52 bits of the digests of texts of up to 55 bytes; ``block`` has 16 words of 32 bits: arrays, or numbers that hold for all rows."""
    n = next(len(w) for w in block if isinstance(w, np.ndarray))
    a, b, c, d = (np.full(n, v, np.uint32) for v in MD5_START)
    x = np.empty(n, np.uint32)
    for i in range(64):
        if i < 16:
            at = i
            np.bitwise_xor(c, d, out=x)
            x &= b
            x ^= d
        elif i < 32:
            at = (5 * i + 1) % 16
            np.bitwise_xor(b, c, out=x)
            x &= d
            x ^= c
        elif i < 48:
            at = (3 * i + 5) % 16
            np.bitwise_xor(b, c, out=x)
            x ^= d
        else:
            at = 7 * i % 16
            np.invert(d, out=x)
            x |= b
            x ^= c
        x += a
        w, k = block[at], MD5_ADD[i]
        if isinstance(w, np.ndarray):
            x += w
        else:
            k = (k + w) & 0xFFFFFFFF
        x += np.uint32(k)
        np.right_shift(x, np.uint32(32 - MD5_TURNS[i]), out=a)
        x <<= np.uint32(MD5_TURNS[i])
        x |= a
        np.add(x, b, out=a)
        a, b, c, d = d, a, b, c
    first, second = (a + np.uint32(MD5_START[0])).byteswap(), (b + np.uint32(MD5_START[1])).byteswap()
    return first.astype(np.uint64) << np.uint64(20) | second.astype(np.uint64) >> np.uint64(12)


def _md5_block(pieces: list, width: dict[int, int], at) -> list | None:
    """The padded words of 32 bits of texts in which the numbers of piece k have ``width[k]`` digits; none if they are longer than one block."""
    size = sum(width[k] if k in width else len(p) for k, p in enumerate(pieces))
    if size > 55:
        return None
    block, end = [0] * 16, 0
    block[14] = 8 * size
    for k, p in enumerate(pieces):
        if k not in width:
            for j, v in enumerate(p, end):
                block[j // 4] += v << 8 * (j % 4)
            end += len(p)
            continue
        rest, end = p[at], end + width[k]
        for j in range(end - 1, end - 1 - width[k], -1):
            more = rest // 10
            block[j // 4] = block[j // 4] + ((rest - 10 * more + 48).astype(np.uint32) << np.uint32(8 * (j % 4)))
            rest = more
    block[end // 4] = block[end // 4] + (128 << 8 * (end % 4))
    return block


def _md5_uniforms(prefix: str, parts: tuple, n: int) -> np.ndarray:
    """First 52 bits of the digests of addresses, as reals.  Addresses of whole numbers are hashed many at a time, others one by one."""
    md5 = hashlib.md5

    def one_by_one(parts, n):
        columns = [map(str, p.tolist() if isinstance(p, np.ndarray) else p) if _is_array(p) else [str(p)] * n for p in parts]
        texts = map("|".join, zip(*columns, strict=True))
        return np.fromiter((int(md5(f"{prefix}|{a}".encode()).hexdigest()[:13], 16) for a in texts), np.float64, n)

    arrays = {k: np.asarray(p) for k, p in enumerate(parts) if _is_array(p)}
    if n < MD5_FEW or any(a.ndim != 1 or a.dtype.kind != "i" or len(a) and a.min() < 0 for a in arrays.values()):
        return one_by_one(parts, n)
    out, pieces = np.empty(n), [f"{prefix}|".encode()]
    where = {}
    for k, p in enumerate(parts):
        if k in arrays:
            where[len(pieces)] = k
            pieces.append(None)
        else:
            pieces.append(str(p).encode())
        if k < len(parts) - 1:
            pieces.append(b"|")
    for a in range(0, n, MD5_RUN):
        run = slice(a, min(n, a + MD5_RUN))
        mine = {k: arrays[k][run].astype(np.int64) for k in arrays}
        digits = {k: np.searchsorted(POWERS, x, side="right") + 1 for k, x in mine.items()}
        layout = sum(w * 20**j for j, w in enumerate(digits.values()))
        for code in np.unique(layout):
            at = np.flatnonzero(layout == code)
            block = None
            if len(at) >= MD5_FEW:
                block = _md5_block([mine[where[j]] if j in where else p for j, p in enumerate(pieces)], {j: int(digits[k][at[0]]) for j, k in where.items()}, at)
            out[a + at] = _md5_heads(block) if block else one_by_one([_taken(mine[k], at) if k in mine else p for k, p in enumerate(parts)], len(at))
    return out


#: 10, 100, ... of 63 bits.
POWERS = np.array([10**k for k in range(1, 19)], np.int64)


class Draws:
    """The same variates on the driver or inside an Arrow kernel, from the same addresses."""

    def __init__(self, *prefix, rng: str = "md5"):
        self.parts, self.prefix, self.rng = prefix, "|".join(map(str, prefix)), rng

    def uniforms(self, *parts) -> np.ndarray:
        """Uniforms of addresses that follow the prefix; parts are arrays (or lists) of one length, or constants for all."""
        n = next((len(p) for p in parts if _is_array(p)), 1)
        if self.rng == "counter":
            first = next((k for k, p in enumerate(parts) if _is_array(p)), len(parts))
            h = chain_hash(np.array([folded([*self.parts, *parts[:first]])], np.uint64), np.uint64(42))
            for p in parts[first:]:
                h = chain_hash(_numbers_of(p) if _is_array(p) else np.array([_number(p)], np.uint64), h)
            h = np.broadcast_to(h, (n,))
            return ((h >> np.uint64(12)).astype(np.float64) + 0.5) / float(1 << 52)
        if self.rng != "xx":
            return (_md5_uniforms(self.prefix, parts, n) + 0.5) / float(1 << 52)
        columns = [map(str, p.tolist() if isinstance(p, np.ndarray) else p) if _is_array(p) else [str(p)] * n for p in parts]
        texts = map("|".join, zip(*columns, strict=True))
        p = self.prefix
        h = np.fromiter((xxhash.xxh64_intdigest(f"{p}|{a}", 42) for a in texts), np.uint64, n)
        return ((h >> np.uint64(12)).astype(np.float64) + 0.5) / float(1 << 52)

    def normals(self, *parts) -> np.ndarray:
        return np.sqrt(-2.0 * np.log(self.uniforms(*parts, "r"))) * np.cos(2.0 * math.pi * self.uniforms(*parts, "a"))

    def gammas(self, shapes: np.ndarray, *parts) -> np.ndarray:
        a = np.asarray(shapes, float)
        d = np.where(a < 1, a + 1, a) - 1.0 / 3.0
        out, open_, t = np.zeros(len(a)), np.arange(len(a)), 0
        some = lambda at: [_taken(p, at) if _is_array(p) else p for p in parts]
        while len(open_):
            z, u = self.normals(*some(open_), "n", t), self.uniforms(*some(open_), "u", t)
            dd = d[open_]
            v = (1.0 + z / np.sqrt(9.0 * dd)) ** 3.0
            ok = (v > 0) & (np.log(u) < 0.5 * z * z + dd - dd * v + dd * np.log(np.where(v > 0, v, 1.0)))
            out[open_[ok]] = (dd * v)[ok]
            open_, t = open_[~ok], t + 1
        small = np.flatnonzero(a < 1)
        if len(small):
            out[small] *= self.uniforms(*some(small), "b") ** (1.0 / a[small])
        return out

    def dirichlets(self, alphas: np.ndarray, key, rows: np.ndarray | None = None) -> np.ndarray:
        """One Dirichlet per row of ``alphas``; address (key, row, column); rows are numbered from 0 unless ``rows`` names them."""
        alphas = np.atleast_2d(alphas)
        r, c = alphas.shape
        g = self.gammas(alphas.ravel(), key, np.repeat(np.arange(r) if rows is None else rows, c), np.tile(np.arange(c), r)).reshape(r, c)
        return g / np.cumsum(g, axis=1)[:, -1:]  # summed in order

    def mvn(self, mean: np.ndarray, chol: np.ndarray, key) -> np.ndarray:
        """Normal of covariance chol chol'."""
        return mean + chol @ self.normals(key, np.arange(len(mean)))

    def mvn_precision(self, precision: np.ndarray, b: np.ndarray, scale: float, key) -> np.ndarray:
        """Normal of mean precision^-1 b and covariance scale^2 precision^-1."""
        c = np.linalg.cholesky(precision)
        z = self.normals(key, np.arange(len(b)))
        return np.linalg.solve(c.T, np.linalg.solve(c, b) + scale * z)

    def inv_wishart(self, nu: float, psi: np.ndarray, key) -> np.ndarray:
        """Inverse Wishart from the lower factor of a unit Wishart."""
        d = len(psi)
        t = np.zeros((d, d))
        t[np.diag_indices(d)] = np.sqrt(2.0 * self.gammas(np.array([(nu - i) / 2.0 for i in range(d)]), key, "d", np.arange(d)))
        lower = [(i, j) for i in range(d) for j in range(i)]
        if lower:
            i, j = np.array(lower).T
            t[i, j] = self.normals(key, "l", i, j)
        m = np.linalg.solve(t, np.linalg.cholesky(psi).T).T
        return m @ m.T

    def inv_gamma(self, shape: float, scale: float, key) -> float:
        return float(scale / self.gammas(np.array([shape]), key)[0])

    def inv_gaussians(self, means: np.ndarray, shape: float, *parts) -> np.ndarray:
        """An infinite mean gives the limit, shape over a squared normal."""
        y = self.normals(*parts, "n") ** 2.0
        u = self.uniforms(*parts, "u")
        m = np.where(np.isfinite(means), means, 1.0)
        w = m * y / (2.0 * shape)
        x = m / (1.0 + w + np.sqrt(w * (w + 2.0)))
        return np.where(np.isfinite(means), np.where(u <= m / (m + x), x, m * m / x), shape / y)


def dirichlet_rows(counts, rows: int, width: int, prior: float, draws: Draws, key: str) -> np.ndarray:
    """One Dirichlet per row of a table of counts (r, c, n), c from 0: the same draws as ``Draws.dirichlets``, each row in a task of its own.

    Counts never come to the driver one by one; what comes back is the drawn rows, ``rows`` times ``width`` numbers.
    """
    import pyarrow as pa

    def drawn(batches):
        for b in batches:
            for r, cells in zip(b.column("r").to_pylist(), b.column("cells").to_pylist(), strict=True):
                alpha = np.full(width, prior)
                for c in cells or ():
                    alpha[c["c"]] += c["n"]
                p = draws.dirichlets(alpha[None, :], key, np.array([r]))[0]
                yield pa.RecordBatch.from_arrays([pa.array([r], pa.int64()), pa.array([p], pa.list_(pa.float64()))], names=["r", "p"])

    packed = counts.groupBy(F.col("r").alias("of")).agg(F.collect_list(F.struct("c", "n")).alias("cells"))  # a row's cells: ``width`` at most
    grid = counts.sparkSession.range(0, rows, 1, rows).select(F.col("id").alias("r"))
    found = grid.join(packed, F.col("r") == F.col("of"), "left").select("r", "cells").mapInArrow(drawn, "r long, p array<double>").collect()
    out = np.empty((rows, width))
    for x in found:
        out[x["r"]] = x["p"]
    return out


#: Cells of a table of parameters up to which the driver draws them; larger tables are drawn row by row on the executors.
DRIVER_CELLS = 50_000


def pick_cdf(weights: np.ndarray, u: np.ndarray) -> np.ndarray:
    """Places drawn with the rows of ``weights``; running sums in order, as in ``categorical_cdf``."""
    c = np.cumsum(weights, axis=1)
    return np.minimum((c <= (u * c[:, -1])[:, None]).sum(1), weights.shape[1] - 1)
