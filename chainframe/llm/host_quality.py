"""Quality rules at host level (native: DataFrame expressions only).

Every document gets rule metrics from expressions over its whole text.  Rule failures are counted by host, the failure
rates are shrunk by a beta prior fitted to all hosts, and a host whose shrunken rate is too high is rejected with all its
documents.  Two passes: the narrow metrics are written once, so texts are read once and never shuffled; the counts by host
are combined before their shuffle, so a host with a third of all rows costs one partial row per task; the verdicts come
back through a join that adaptive execution broadcasts when small and splits when skewed.

Defined results: a null text counts as empty (and fails the length rule); a null host is a host of its own; repeated rows are judged and
counted one by one; an empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.llm.common import let, words, written

#: Fixed value: the symbols counted by the symbol rule.
SYMBOLS = "#*$%&|<>"

MIN_WORDS = 50
#: Rule limits: repeated words and repeated lines as shares in percent, symbols per word.
MAX_REPEAT_PERCENT = 50
MAX_DUP_LINES_PERCENT = 30
MAX_SYMBOLS_PER_WORD = 1
#: A host is rejected when its shrunken failure rate exceeds this.
MAX_HOST_RATE = 0.5
#: Bounds of the prior's weight, in documents.
PRIOR_WEIGHT = (2.0, 1000.0)


def repeated_words(w: Column) -> Column:
    """Words that lie in a three-word window found twice or more in the array ``w``; the first finding counts too."""
    windows = F.when(F.size(w) >= 3, F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.concat_ws(" ", F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))).otherwise(F.array().cast("array<string>"))

    def covered(s):
        again = F.filter(s, lambda x, k: F.coalesce(F.get(s, k - 1)["t"] == x["t"], F.lit(False)) | F.coalesce(F.get(s, k + 1)["t"] == x["t"], F.lit(False)))
        return F.size(F.array_distinct(F.flatten(F.transform(again, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))

    def counted(t):
        by_text = F.sort_array(F.transform(t, lambda x, i: F.struct(x.alias("t"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(t)) == F.size(t), F.lit(0)).otherwise(let(by_text, covered))

    return let(windows, counted).cast("long")


def metrics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """id, host and the rule metrics of every document."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(host_col).alias("host"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    text = F.col("text")
    lines = F.filter(F.split(text, "\n"), lambda x: F.length(F.translate(x, " \t\x0b\x0c\r", "")) > 0)
    of_words = let(words(text), lambda w: F.struct(F.size(w).cast("long").alias("n"), repeated_words(w).alias("r")))
    of_lines = let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("d")))
    return rows.select(
        "doc_id", "host", of_words.alias("w"), of_lines.alias("l"),
        F.length(F.translate(text, " \t\n\x0b\x0c\r", "")).cast("long").alias("word_chars"),
        (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).cast("long").alias("n_symbols"),
    ).select("doc_id", "host", F.col("w.n").alias("n_words"), "word_chars", "n_symbols", F.col("l.d").alias("n_dup_lines"), F.col("w.r").alias("n_repeat_words"), F.col("l.n").alias("n_lines"))


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MAX_REPEAT_PERCENT)


def soft_failed() -> Column:
    return (F.col("n_symbols") > F.col("n_words") * MAX_SYMBOLS_PER_WORD) | (F.col("n_dup_lines") * 100 > F.col("n_lines") * MAX_DUP_LINES_PERCENT)


def host_verdicts(measured: DataFrame, max_rate: float = MAX_HOST_RATE) -> DataFrame:
    """One row per host: documents, failures, the rate shrunk by the empirical beta prior, the verdict.

    The prior's mean is the overall rate; its weight follows from the spread of the rates between hosts beyond the
    binomial one (method of moments), within ``PRIOR_WEIGHT``.
    """
    hosts = measured.groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.sum((base_failed() | soft_failed()).cast("long")).alias("f"))
    total = hosts.agg(F.sum("n").alias("tn"), F.sum("f").alias("tf"), F.count(F.lit(1)).alias("k"), F.sum(F.col("n") * F.col("n")).alias("nn"))
    mean = F.col("tf") / F.col("tn")
    spread = hosts.crossJoin(F.broadcast(total)).groupBy("tn", "tf", "k", "nn").agg(F.sum(F.col("n") * F.pow(F.col("f") / F.col("n") - mean, F.lit(2))).alias("ss"))
    own = F.col("tn") - F.col("nn") / F.col("tn")
    between = F.when(own > 0, (F.col("ss") - (F.col("k") - 1) * mean * (1 - mean)) / own)
    weight = F.when(between > 0, mean * (1 - mean) / between - 1).otherwise(F.lit(PRIOR_WEIGHT[1]))
    prior = spread.select(mean.alias("prior_rate"), F.least(F.lit(PRIOR_WEIGHT[1]), F.greatest(F.lit(PRIOR_WEIGHT[0]), weight)).alias("prior_weight"))
    rate = (F.col("f") + F.col("prior_rate") * F.col("prior_weight")) / (F.col("n") + F.col("prior_weight"))
    # one row: the prior
    return hosts.crossJoin(F.broadcast(prior)).select("host", F.col("n").alias("host_docs"), F.col("f").alias("host_failures"), rate.alias("host_rate"), (rate <= max_rate).alias("host_kept"))


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", max_rate: float = MAX_HOST_RATE) -> DataFrame:
    """Metrics, host figures and verdict of every document."""
    measured = written(metrics(docs, id_col, text_col, host_col), "rule_metrics")
    hosts = host_verdicts(measured, max_rate).withColumnRenamed("host", "joined_host")
    both = measured.join(hosts, measured["host"].eqNullSafe(hosts["joined_host"]), "left").drop("joined_host")
    return both.withColumn("base_failed", base_failed()).withColumn("kept", ~base_failed() & ~soft_failed() & F.col("host_kept"))
