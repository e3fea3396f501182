"""Cost and accuracy measures (C1-C11)."""

from __future__ import annotations

import io
import math
import time
import tokenize
from collections.abc import Callable
from dataclasses import dataclass
from pathlib import Path
from types import ModuleType

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

# --- time, code, failure ---------------------------------------------------------------------------------------------


def end_to_end(result, m: int = 12) -> float:
    """Start plus m sweeps, from the measured means."""
    init, sweep = result.seconds()
    return init + m * sweep


def timing_table(spark: SparkSession, results: dict) -> DataFrame:
    """(name, phase, iter, seconds) of several chains."""
    return spark.createDataFrame([(n, p, i, s) for n, r in results.items() for p, i, s in r.timings], "name string, phase string, iter int, seconds double")


def loc(module: ModuleType | str) -> int:
    """Code lines of a module: those that hold a token other than comments, blank lines and doc strings."""
    path = module if isinstance(module, str) else module.__file__
    lines: set[int] = set()
    last = tokenize.INDENT
    for t in tokenize.generate_tokens(io.StringIO(Path(path).read_text()).readline):
        if t.type in (tokenize.COMMENT, tokenize.NL, tokenize.NEWLINE, tokenize.INDENT, tokenize.DEDENT, tokenize.ENDMARKER):
            last = t.type if t.type != tokenize.COMMENT else last
            continue
        if t.type == tokenize.STRING and last in (tokenize.INDENT, tokenize.NEWLINE, tokenize.NL, tokenize.DEDENT):
            continue
        lines |= set(range(t.start[0], t.end[0] + 1))
        last = t.type
    return len(lines)


# Pages are source too.  The patterns mean the same in Java and, without the possessive "+", in RE2; no branch of them ever has to go back.
_SPACE = r"[ \t\n\f\r]"
_TAG_REST = rf"(?:={_SPACE}*+(?:\x22[^\x22]*+(?:\x22|\z)|\x27[^\x27]*+(?:\x27|\z)|[^ \t\n\f\r>\x22\x27][^ \t\n\f\r>]*+|)|[^>=])*+(?:>|\z)"
_BLOCK_COMMENT = r"/\*.*?(?:\*/|\z)"
_STRINGS = [rf"{q}(?:\\.|[^{q}\\\n])*+{q}?" for q in (r"\x22", r"\x27")]


def _name(tag: str) -> str:
    return "".join(f"[{c}{c.upper()}]" for c in tag)


def raw_element(tag: str) -> str:
    """Pattern of an element without tags or comments inside, in three groups: start tag, content, end tag; what is not closed goes to the end."""
    rest = rf"(?:>|(?:{_SPACE}|/){_TAG_REST})"
    return rf"(?s)(<{_name(tag)}{rest})(.*?)(</{_name(tag)}{rest}|\z)"


#: Pieces of a page: comments, raw elements, tags and text.
PAGE_PIECES = "|".join([r"(?s)<!--(?:-?>|.*?(?:--!?>|\z))", *map(raw_element, ("script", "style", "title", "textarea", "iframe", "xmp", "noembed", "noframes")), rf"</?[a-zA-Z]{_TAG_REST}", "[^<]+", "<"])
_BLANKS = r"[ \t\f]"


def _regex(end: str) -> str:
    """Pattern of a script's regular expression; with ``end`` "?", what is not closed goes to the end of the line."""
    in_set = rf"\[(?:\\[^\n]|[^\]\\\n])*+\]{end}"
    return rf"/(?:\\[^\n]|[^*/\\\[\n]|{in_set})(?:\\[^\n]|[^/\\\[\n]|{in_set})*+/{end}"


_OPERATOR = r"(?:=>|[({\[,;:=!?&|~^%+*-])"
_KEYWORD = "(?:return|typeof|case|in|of|instanceof|delete|void|throw|new|else|do|yield|await)"
#: Pieces of a script: strings, comments, regular expressions with what is before them, words, and anything else.
SCRIPT_PIECES = "|".join([
    r"(?s)" + _STRINGS[0], _STRINGS[1], r"\x60(?:\\.|[^\x60\\])*+\x60?", r"//[^\n]*", r"<!--[^\n]*", _BLOCK_COMMENT, rf"(?:^|\n){_BLANKS}*+-->[^\n]*", r"\+\+|--",
    rf"(?:^|{_OPERATOR}|{_KEYWORD})(?:{_BLANKS}|\n)*+{_regex('?')}", rf"\n{_BLANKS}*+{_regex('')}", r"[^ \t\n\f\x22\x27\x60/(){}\[\],;:=!?&|~^%+*<>-]+", rf"{_BLANKS}+", ".",
])
#: Pieces of a style sheet; an address without quotation marks is one.
STYLE_PIECES = "|".join([r"(?s)" + _STRINGS[0], _STRINGS[1], _BLOCK_COMMENT, rf"{_name('url')}\([^)\x22\x27\n]*", r"[^\x22\x27/uU]+", "."])
#: How comments begin, by language.
COMMENT = {"script": rf"^(?://|/\*|<!--|\n?{_BLANKS}*-->)", "style": r"^/\*"}
CODE_LINE = r"[^ \t\f\n][^\n]*"


def page_loc(pages: DataFrame) -> DataFrame:
    """(page_id, markup, style, script): code lines of each page by language, which are those that hold something of it other than comments and blanks.

    Lines end as Python reads them (\\n, \\r\\n or \\r); a line of several languages counts for each; text between tags is markup; no html is no line.
    In a script, "/" after a comment, ")", "]" or "}" of the same line divides, and one that begins a line and is closed in it begins a regular expression.
    A script ends at its first end tag, also where "<!-- <script" before it would make a browser read on.
    """
    blank = lambda x: F.regexp_replace(x, r"[^\n]+", " ")  # noqa: E731  only the ends of lines stay
    part = lambda t, tag, k: F.regexp_extract(t, raw_element(tag), k)
    is_raw = lambda t, tag: t.rlike(rf"^<{_name(tag)}(?:{_SPACE}|[/>])")
    joined = lambda pieces, f: F.array_join(F.transform(pieces, f), "")

    def code(text, tag, pieces):
        return joined(F.regexp_extract_all(text, F.lit(pieces), F.lit(0)), lambda p: F.when(p.rlike(COMMENT[tag]), blank(p)).otherwise(p))

    def inside(tag, pieces):
        return joined("pieces", lambda t: F.when(is_raw(t, tag), F.concat(blank(part(t, tag, 1)), code(part(t, tag, 2), tag, pieces), blank(part(t, tag, 3)))).otherwise(blank(t)))

    def around(t):
        bare = lambda tag: F.concat(part(t, tag, 1), blank(part(t, tag, 2)), part(t, tag, 3))
        return F.when(t.startswith("<!--"), blank(t)).when(is_raw(t, "script"), bare("script")).when(is_raw(t, "style"), bare("style")).otherwise(t)

    cut = pages.select("page_id", F.regexp_extract_all(F.regexp_replace(F.coalesce("html", F.lit("")), r"\r\n?", "\n"), F.lit(PAGE_PIECES), F.lit(0)).alias("pieces"))
    texts = {"markup": joined("pieces", around), "style": inside("style", STYLE_PIECES), "script": inside("script", SCRIPT_PIECES)}
    return cut.select("page_id", *[F.regexp_count(x, F.lit(CODE_LINE)).cast("long").alias(n) for n, x in texts.items()])


@dataclass
class Guarded:
    status: str
    cause: str
    seconds: float
    value: object = None


def guard(spark: SparkSession, fn: Callable[[], object], timeout: float) -> Guarded:
    """Runs ``fn``; its jobs are cancelled after ``timeout`` seconds.  Failure and its cause are results, not errors."""
    import threading

    tag, sc = f"guard-{time.monotonic_ns()}", spark.sparkContext
    began, over = time.perf_counter(), threading.Event()

    def stop():
        over.set()
        sc.cancelJobsWithTag(tag)

    timer = threading.Timer(timeout, stop)
    sc.addJobTag(tag)
    timer.start()
    try:
        value = fn()
        return Guarded("ok", "", time.perf_counter() - began, value)
    except Exception as e:  # the cause is the measure
        text = str(e)
        cause = "time" if over.is_set() else "memory" if "OutOfMemory" in text else type(e).__name__
        return Guarded("fail", cause, time.perf_counter() - began)
    finally:
        timer.cancel()
        sc.removeJobTag(tag)


def variability(fn: Callable[[], object], reps: int = 5) -> tuple[float, float]:
    """Mean and standard deviation of the time of repeats."""
    times = []
    for _ in range(reps):
        began = time.perf_counter()
        fn()
        times.append(time.perf_counter() - began)
    return float(np.mean(times)), float(np.std(times, ddof=1)) if reps > 1 else 0.0


# --- sizes -----------------------------------------------------------------------------------------------------------


def blowup(model: str, style: str, *, n: int = 0, d: int = 0, k: int = 0, v: int = 0, tokens: int = 0, p: int = 1, b: int = 1, e: int = 1) -> tuple[int, int]:
    """Values made and sent per sweep by formula: n points, d dimensions or regressors, k clusters, states or topics, v words, p map partitions, b blocks, e executors."""
    gmm_row = 1 + d + d * d
    table = {
        ("gmm", "dataflow"): (n * gmm_row, p * k * gmm_row + e * k * d * d),
        ("gmm", "relational"): (n * k * d * d + n * d * d, n * k * d + p * k * d * d),
        ("gmm", "pullgraph"): (n * k * (d + d * d), n * k * (d + d * d)),
        ("gmm", "pushgraph"): (n * (d + d * d), p * k * (d + d * d)),
        ("gmm", "pushgraph_no_combiner"): (n * (d + d * d), n * (d + d * d)),
        ("gmm", "superblock"): (b * k * gmm_row, b * k * gmm_row),
        ("blasso_init", "longform"): (n * d * d, p * d * d),
        ("blasso_init", "superblock"): (b * d * d, b * d * d),
        ("blasso", "pass"): (n, p),
        ("blasso", "gram"): (0, 0),
        ("hmm", "element"): (tokens * k // 2, tokens),
        ("hmm", "document"): (tokens, p * k * (v + k) + e * k * (v + k)),
        ("hmm", "pullgraph"): (b * k * (v + k), b * k * (v + k)),
        ("hmm", "pushgraph"): (tokens, p * k * (v + k)),
        ("hmm", "superblock"): (b * k * (v + k), p * k * (v + k)),
        ("lda", "element"): (tokens * k, p * k * v + e * k * v),
        ("lda", "document"): (tokens, p * k * v + e * k * v),
        ("lda", "superblock"): (b * k * v, p * k * v + e * k * v),
        ("impute", "dataflow"): (n * gmm_row + n * d, p * k * gmm_row + n * (1 + d // 2)),
    }
    return table[model, style]


def model_bytes(model: str, *, k: int = 0, d: int = 0, v: int = 0) -> int:
    """Bytes of a model in doubles."""
    return 8 * {"gmm": k * (1 + d + d * d), "blasso": d * d + 2 * d, "hmm": k * (v + k + 1), "lda": k * v}[model]


def observed_rows(df: DataFrame, name: str = "rows") -> tuple[int, DataFrame]:
    """Rows that an action on ``df`` passes, measured while it runs."""
    from pyspark.sql import Observation

    o = Observation(name)
    out = df.observe(o, F.count(F.lit(1)).alias("n"))
    out.write.format("noop").mode("overwrite").save()
    return o.get["n"], out


def shuffles(df: DataFrame) -> int:
    """Exchanges in the physical plan, before adaptive changes."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return sum(line.strip(" :+-").startswith(("Exchange", "ShuffleQueryStage")) for line in plan.split("== Initial Plan ==")[-1].splitlines())


# --- accuracy --------------------------------------------------------------------------------------------------------


def adjusted_rand(pairs: DataFrame, a: str, b: str) -> float:
    """Adjusted Rand index of two labellings: only their contingency table comes to the driver."""
    t = pairs.groupBy(a, b).agg(F.count(F.lit(1)).alias("n")).collect()
    c2 = lambda x: x * (x - 1) / 2
    rows: dict = {}
    cols: dict = {}
    for r in t:
        rows[r[a]] = rows.get(r[a], 0) + r["n"]
        cols[r[b]] = cols.get(r[b], 0) + r["n"]
    n = sum(rows.values())
    both, sa, sb = sum(c2(r["n"]) for r in t), sum(map(c2, rows.values())), sum(map(c2, cols.values()))
    expected = sa * sb / c2(n) if n > 1 else 0.0
    top = (sa + sb) / 2
    return 1.0 if top == expected else (both - expected) / (top - expected)


def match_means(found: np.ndarray, truth: np.ndarray) -> float:
    """Largest distance between planted and found means, greedily matched (labels may have switched)."""
    open_, worst = list(range(len(found))), 0.0
    for m in truth:
        j = min(open_, key=lambda k: float(np.linalg.norm(found[k] - m)))
        worst = max(worst, float(np.linalg.norm(found[j] - m)))
        open_.remove(j)
    return worst


def imputation_rmse(state: DataFrame, truth: DataFrame, bits: int) -> float:
    """Root mean squared error over the hidden cells; ``state`` (id, q, f), ``truth`` (id, truth)."""
    cells = state.join(truth, "id").select(F.explode(F.arrays_zip("q", "f", "truth")).alias("x")).where("x.q is null")
    e = (F.col("x.f") - F.col("x.truth")).cast("double") / float(1 << bits)
    return float(cells.agg(F.sqrt(F.avg(e * e))).first()[0])


def coverage(trace: DataFrame, truth: DataFrame, level: float = 0.9) -> float:
    """Share of planted values within the central credible interval; ``truth`` (param, idx, value)."""
    lo, hi = (1 - level) / 2, (1 + level) / 2
    q = trace.groupBy("param", "idx").agg(F.percentile("value", lo).alias("lo"), F.percentile("value", hi).alias("hi"))
    return float(q.join(truth.withColumnRenamed("value", "true"), ["param", "idx"]).agg(F.avg(F.when(F.col("true").between(F.col("lo"), F.col("hi")), 1.0).otherwise(0.0))).first()[0])


def mixture_log_likelihood(points: DataFrame, model, bits: int) -> DataFrame:
    """One row: n and the log likelihood of the points under a mixture, members summed out."""
    from chainframe.models import gmm
    from chainframe.operators.ops import logsumexp
    from chainframe.styles.dataflow import gmm_log_weights

    d = model.mu.shape[1]
    both = points.crossJoin(F.broadcast(gmm.model_table(points.sparkSession, model)))  # one row: the model
    each = both.select(logsumexp(gmm_log_weights(F.col("w"), F.col("q"), bits)).alias("l"))
    return each.agg(F.count(F.lit(1)).alias("n"), (F.sum("l") - F.count(F.lit(1)) * F.lit(0.5 * d * math.log(2 * math.pi))).alias("log_likelihood"))


def log_prior_mixture(model, h, alpha: float = 1.0) -> float:
    """Log prior density of a mixture's proportions and means, up to a constant; with the likelihood, a chain's log joint to watch."""
    means = -0.5 * float((((model.mu - h.mean) ** 2) / h.var).sum())
    return means + (alpha - 1.0) * float(np.log(model.pi).sum())


def topics_log_likelihood(docs: DataFrame, phi: np.ndarray) -> tuple[float, int]:
    """Log likelihood of the tokens of ``docs`` (words, theta), and their number; summed in each task, so only two numbers a task come back."""
    import pyarrow as pa

    from chainframe.models.lda import log_likelihood_block

    def sums(batches):
        total, n = 0.0, 0
        for b in batches:
            part = log_likelihood_block(b.column("words").to_pylist(), np.array(b.column("theta").to_pylist(), float), phi) if b.num_rows else (0.0, 0)
            total, n = total + part[0], n + part[1]
        yield pa.RecordBatch.from_arrays([pa.array([total]), pa.array([n], pa.int64())], names=["ll", "n"])

    row = docs.select("words", "theta").mapInArrow(sums, "ll double, n long").agg(F.sum("ll").alias("ll"), F.sum("n").alias("n")).first()
    return float(row["ll"] or 0.0), int(row["n"] or 0)


def perplexity(log_likelihood: float, tokens: int) -> float:
    return math.exp(-log_likelihood / max(1, tokens))


# --- traces ----------------------------------------------------------------------------------------------------------


def posterior_summary(trace: DataFrame, burn: int = 0) -> DataFrame:
    """(param, idx, mean, sd, q05, q50, q95)."""
    t = trace.where(F.col("iter") > burn)
    return t.groupBy("param", "idx").agg(F.avg("value").alias("mean"), F.stddev_samp("value").alias("sd"), *[F.percentile("value", q).alias(f"q{round(q * 100):02d}") for q in (0.05, 0.5, 0.95)])


def autocorrelation(trace: DataFrame, lag: int) -> DataFrame:
    """(chain, param, idx, r) at a lag, by a window over each chain."""
    by = W.partitionBy("chain", "param", "idx")
    c = trace.withColumn("m", F.avg("value").over(by)).withColumn("later", F.lead("value", lag).over(by.orderBy("iter")))
    dev = F.col("value") - F.col("m")
    return c.groupBy("chain", "param", "idx").agg((F.sum(dev * (F.col("later") - F.col("m"))) / F.sum(dev * dev)).alias("r"))


def ess(trace: DataFrame, max_lag: int = 20) -> DataFrame:
    """(param, idx, n, ess): draws over 1 + 2 times the positive autocorrelations, averaged over chains."""
    n = trace.groupBy("param", "idx").agg(F.count(F.lit(1)).alias("n"))
    total = None
    for lag in range(1, max_lag + 1):
        r = autocorrelation(trace, lag).select("chain", "param", "idx", F.lit(lag).alias("lag"), F.coalesce("r", F.lit(0.0)).alias("r"))
        total = r if total is None else total.union(r)
    mean = total.groupBy("param", "idx", "lag").agg(F.avg("r").alias("r"))
    # the sum stops at the first lag that is not positive
    stop = F.min(F.when(F.col("r") <= 0, F.col("lag"))).over(W.partitionBy("param", "idx"))
    s = mean.withColumn("stop", stop).where(F.col("stop").isNull() | (F.col("lag") < F.col("stop"))).groupBy("param", "idx").agg(F.sum("r").alias("s"))
    return n.join(s, ["param", "idx"], "left").select("param", "idx", "n", (F.col("n") / (1 + 2 * F.coalesce("s", F.lit(0.0)))).alias("ess"))


def split_rhat(trace: DataFrame) -> DataFrame:
    """(param, idx, rhat) from halves of each chain."""
    half = W.partitionBy("chain", "param", "idx").orderBy("iter")
    t = trace.withColumn("half", F.ntile(2).over(half))
    parts = t.groupBy("param", "idx", "chain", "half").agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("m"), F.var_samp("value").alias("v"))
    g = parts.groupBy("param", "idx").agg(F.avg("n").alias("n"), F.var_samp("m").alias("between"), F.avg("v").alias("within"))
    return g.select("param", "idx", F.sqrt((F.col("n") - 1) / F.col("n") + F.coalesce("between", F.lit(0.0)) / F.col("within")).alias("rhat"))


def geweke(trace: DataFrame, first: float = 0.1, last: float = 0.5) -> DataFrame:
    """(chain, param, idx, z): difference of the means of the first and the last part of a chain in standard errors."""
    t = trace.withColumn("place", F.percent_rank().over(W.partitionBy("chain", "param", "idx").orderBy("iter")))
    part = lambda cond: (F.avg(F.when(cond, F.col("value"))), F.var_samp(F.when(cond, F.col("value"))), F.count(F.when(cond, 1)))
    (ma, va, na), (mb, vb, nb) = part(F.col("place") <= first), part(F.col("place") >= 1 - last)
    return t.groupBy("chain", "param", "idx").agg(((ma - mb) / F.sqrt(va / na + vb / nb)).alias("z"))


def exact_states(words: list[int], emit: np.ndarray, trans: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Posterior of each position's state by enumeration of all paths: for tiny documents, to test the sampler."""
    k, n = len(start), len(words)
    out = np.zeros((n, k))
    grids = np.array(np.meshgrid(*[range(k)] * n, indexing="ij")).reshape(n, -1)
    p = start[grids[0]] * emit[grids[0], words[0] - 1]
    for t in range(1, n):
        p = p * trans[grids[t - 1], grids[t]] * emit[grids[t], words[t] - 1]
    for t in range(n):
        out[t] = np.bincount(grids[t], weights=p, minlength=k)
    return out / p.sum()


def ratio_table(report: DataFrame, name: str, against: str) -> DataFrame:
    """Speed-up of one code over another by workload: a self-join of the report (workload, name, seconds)."""
    a = report.where(F.col("name") == name).select("workload", F.col("seconds").alias("own"))
    b = report.where(F.col("name") == against).select("workload", F.col("seconds").alias("other"))
    return a.join(b, "workload").select("workload", (F.col("other") / F.col("own")).alias("speedup"))


