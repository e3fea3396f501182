"""Language identification by Bayesian fusion of evidence.

Four kinds of evidence are added as logarithms: the likelihood of the text under byte-trigram models, the declared markup language, and
the prior of the host, which is smoothed towards the prior of its address suffix and that towards the overall one.
The trigram models are fitted to a bounded sample of the rows of each declared language (``SAMPLE_DOCS``); the priors come
from grouped counts over all rows, by the languages that the texts alone point to.  ``und`` (undetermined) is a class with a flat
trigram model, so that text in none of the languages falls to it.

Texts are scored by a vectorized function inside the row and never shuffled; the counts have one row per host, and the
join back is broadcast up to a checked size; beyond it both sides are dealt by host and adaptive execution splits hot ones.

Defined results: a text without letters (null, empty, digits) is ``und`` and rejected; null declared language, host or suffix
gives no evidence beyond the level above (null is a host of its own); repeated rows count one by one; an empty table
gives an empty result; other columns stay as they are, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.llm.common import written
from chainframe.sources.corpus import strip_html

#: Texts of each declared language that its model is fitted to, about.
SAMPLE_DOCS = 1000
BUCKETS = 1 << 14
#: Trigrams that a text's evidence counts as at most: neighbouring trigrams are not independent.
EFFECTIVE_TRIGRAMS = 60
#: Weight of a level's prior in the level below, in documents.
SMOOTHING = 20.0
DECLARED_RIGHT = 0.9
UNDETERMINED, UNDETERMINED_PRIOR = "und", 0.01
MIN_CONFIDENCE = 0.5
#: Numbers in the table of host priors up to which it is broadcast (8 MB).
MAX_BROADCAST_NUMBERS = 1_000_000

_LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def trigram_buckets(text: str | None) -> np.ndarray:
    """Buckets of the byte trigrams of the letters of a text, one blank between words."""
    if not text:
        return np.empty(0, np.int64)
    b = np.frombuffer(b" " + b" ".join(text.lower().encode("utf-8", "replace").translate(_LETTERS).split()) + b" ", np.uint8).astype(np.int32)
    if len(b) < 3:
        return np.empty(0, np.int64)
    return (b[:-2] * 7919 + b[1:-1] * 131 + b[2:] * 2) % BUCKETS


def _count_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums: dict[str, np.ndarray] = {}
    for b in batches:
        for lang, text in zip(b.column("declared").to_pylist(), b.column("text").to_pylist(), strict=True):
            sums.setdefault(lang, np.zeros(BUCKETS, np.int64))
            sums[lang] += np.bincount(trigram_buckets(text), minlength=BUCKETS)
    for lang, n in sums.items():
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int64()), pa.array(n[at], pa.int64())], names=["lang", "bucket", "n"])


def sampled(told: DataFrame, sample_docs: int) -> DataFrame:
    """Of (declared, text): about ``sample_docs`` texts of each language, those of smallest hash; one of each set of copies.

    The share of a language's rows that enters follows from its count, so no language is left out and none is ranked in one task.
    """
    counts = told.groupBy(F.col("declared").alias("of_declared")).agg(F.count(F.lit(1)).alias("n"))
    share = counts.select("of_declared", F.least(F.lit(1.0), F.lit(float(sample_docs)) / F.col("n")).alias("share"))
    place = F.shiftrightunsigned(F.xxhash64("text", "declared"), 11).cast("double") / float(1 << 53)
    # one row per language
    chosen = told.join(F.broadcast(share), F.col("declared") == F.col("of_declared")).where(place < F.col("share"))
    return chosen.groupBy("declared", F.xxhash64("text", "declared").alias("h")).agg(F.first("text").alias("text")).select("declared", "text")


def fit(rows: DataFrame, sample_docs: int = SAMPLE_DOCS) -> tuple[list[str], np.ndarray]:
    """Languages and the log ratios (bucket by language) of their trigram models to the flat one.

    From about ``sample_docs`` distinct texts of every declared language.  For each declared language at most BUCKETS counts come to the driver.
    """
    told = rows.where(F.col("declared").isNotNull() & F.col("text").isNotNull()).select("declared", "text")
    sample = sampled(told, sample_docs)
    counts = sample.mapInArrow(_count_rows, "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    found = counts.toPandas()
    langs = sorted(set(found["lang"]))
    if not langs:
        return [], np.zeros((BUCKETS, 0), np.float32)
    model = np.zeros((BUCKETS, len(langs)))
    for k, lang in enumerate(langs):
        own = found[found["lang"] == lang]
        model[own["bucket"].to_numpy(), k] = own["n"].to_numpy()
    model = (model + 0.05) / (model.sum(0) + 0.05 * BUCKETS)
    return langs, np.log(model * BUCKETS).astype(np.float32)


def scorer(model: np.ndarray):
    """Vectorized function: text to the array of its log ratios by language; null where there are no letters."""

    def scores(texts: pd.Series) -> pd.Series:
        out = []
        for t in texts:
            at = trigram_buckets(t)
            if not len(at):
                out.append(None)
                continue
            total = sum((model[at[k : k + 65536]].sum(0, dtype=np.float64) for k in range(0, len(at), 65536)), np.zeros(model.shape[1]))
            out.append(np.round(total * (min(len(at), EFFECTIVE_TRIGRAMS) / len(at)), 6))
        return pd.Series(out, dtype=object)

    return F.pandas_udf(scores, "array<double>")


def _best(logs: Column) -> Column:
    """Place (from 0) of the largest element, the first of equals."""
    return F.array_position(logs, F.array_max(logs)).cast("int") - 1


def priors(scored: DataFrame, n: int) -> DataFrame:
    """Log prior of each language by (suffix, host), smoothed level by level; counts are grouped over all rows."""
    ones = [F.count(F.when(F.col("text_best") == k, 1)).alias(f"n{k}") for k in range(n)]
    hosts = scored.groupBy("suffix", "host").agg(*ones)
    sums = [F.sum(f"n{k}").alias(f"n{k}") for k in range(n)]
    suffixes = hosts.groupBy("suffix").agg(*sums)
    total = suffixes.agg(*sums)
    arr = lambda: F.array(*[F.col(f"n{k}").cast("double") for k in range(n)])
    add = lambda x: F.aggregate(x, F.lit(0.0), lambda a, b: a + b)
    smooth = lambda own, above: F.zip_with(own, above, lambda a, p: (a + SMOOTHING * p) / (add(own) + SMOOTHING))
    overall = total.select(arr().alias("t")).select(F.transform("t", lambda a: (a + 1.0) / (add(F.col("t")) + n)).alias("p_all"))
    by_suffix = suffixes.select("suffix", arr().alias("s")).crossJoin(F.broadcast(overall)).select(F.col("suffix").alias("of_suffix"), smooth(F.col("s"), F.col("p_all")).alias("p_suffix"))
    joined = hosts.select("suffix", "host", arr().alias("h")).join(by_suffix, F.col("suffix").eqNullSafe(F.col("of_suffix")))
    return joined.select("of_suffix", F.col("host").alias("of_host"), F.transform(smooth(F.col("h"), F.col("p_suffix")), lambda p: F.log(p)).alias("log_prior"))


def identify(docs: DataFrame, text_col: str = "text", declared_col: str | None = "lang", host_col: str | None = "source", suffix_col: str | None = None, sample_docs: int = SAMPLE_DOCS, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """``docs`` with ``identified`` (language, confidence, kept), which replaces a column of that name."""
    return judged(docs, text_col, declared_col, host_col, suffix_col, sample_docs, min_confidence).select(*[f"row.`{c}`" for c in docs.columns if c.lower() != "identified"], "identified")


def kept_only(docs: DataFrame, **how) -> DataFrame:
    """Those of ``docs`` whose language the evidence determines; every column stays as it is."""
    return judged(docs, **how).where("identified.kept").select("row.*")


def judged(docs: DataFrame, text_col: str = "text", declared_col: str | None = "lang", host_col: str | None = "source", suffix_col: str | None = None, sample_docs: int = SAMPLE_DOCS, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """(row, identified): the rows of ``docs`` as structs, and language, confidence and verdict."""
    pick = lambda c: F.col(c).cast("string") if c else F.lit(None).cast("string")
    base = F.struct(*[F.col(c) for c in docs.columns]).alias("row")
    rows = docs.select(base, F.col(text_col).alias("text"), pick(declared_col).alias("declared"), pick(host_col).alias("host"), pick(suffix_col).alias("suffix"))
    langs, model = fit(rows.select("text", "declared"), sample_docs)
    n = len(langs)
    if not n:
        none = F.struct(F.lit(UNDETERMINED).alias("language"), F.lit(0.0).alias("confidence"), F.lit(False).alias("kept"))
        return docs.select(base, none.alias("identified"))
    scored = rows.withColumn("ll", scorer(model)("text"))
    by_host = written(priors(scored.select("host", "suffix", _best(F.col("ll")).alias("text_best")), n), "host_priors")
    # written first, so its size is known: small, it goes to the texts; beyond the bound both sides are dealt by host and hot hosts split
    by_host = F.broadcast(by_host) if by_host.count() * n <= MAX_BROADCAST_NUMBERS else by_host.hint("merge")
    both = scored.join(by_host, F.col("suffix").eqNullSafe(F.col("of_suffix")) & F.col("host").eqNullSafe(F.col("of_host")))
    wrong = np.log((1 - DECLARED_RIGHT) / max(1, n - 1))
    evidence = F.array(*[F.when(F.col("declared").isin(langs), F.when(F.col("declared") == lang, float(np.log(DECLARED_RIGHT))).otherwise(float(wrong))).otherwise(0.0) for lang in langs])
    known = F.zip_with(F.zip_with("ll", "log_prior", lambda a, b: a + b + float(np.log(1 - UNDETERMINED_PRIOR))), evidence, lambda a, b: a + b)
    flat = F.lit(float(np.log(UNDETERMINED_PRIOR) + np.log(1.0 / n)))
    both = both.withColumn("logs", F.concat(known, F.array(flat))).withColumn("top", F.array_max("logs"))
    confidence = F.lit(1.0) / F.aggregate("logs", F.lit(0.0), lambda a, x: a + F.exp(x - F.col("top")))
    language = F.coalesce(F.get(F.array(*[F.lit(x) for x in [*langs, UNDETERMINED]]), _best(F.col("logs"))), F.lit(UNDETERMINED))
    sure = F.coalesce(confidence, F.lit(0.0))
    return both.select("row", F.struct(language.alias("language"), F.round(sure, 6).alias("confidence"), ((language != UNDETERMINED) & (sure >= min_confidence)).alias("kept")).alias("identified"))


def page_evidence(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``pages`` with page_text, page_lang (of the markup), page_host and page_suffix (of the address); null where there is none."""
    found = lambda c, pattern: F.nullif(F.lower(F.regexp_extract(c, pattern, 1)), F.lit(""))
    out = pages.withColumn("page_text", strip_html(F.col(html_col))).withColumn("page_lang", found(F.col(html_col), r"(?is)<html\b[^>]*?\slang\s*=\s*[\"']?([a-z]{2,3})\b"))
    out = out.withColumn("page_host", found(F.col(url_col), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:@]+)"))
    return out.withColumn("page_suffix", found(F.col("page_host"), r"\.([a-z][a-z0-9-]*)$"))


def identify_pages(pages: DataFrame) -> DataFrame:
    """``pages`` with ``identified``, by all four kinds of evidence."""
    return identify(page_evidence(pages), "page_text", "page_lang", "page_host", "page_suffix").select(*[c for c in pages.columns if c.lower() != "identified"], "identified")
