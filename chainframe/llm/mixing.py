"""Mixing sources to target weights.

Every document gets a hash-random key.  Within each source the documents stand in key order, prefix sums of their word
counts are taken, and the source is cut at its exact budget; a budget beyond the source's size takes whole epochs first.

The prefix sums are distributed: the key's leading digits put a document in one of many ranges of its source; the sums of
the ranges (one row each) are prefix-summed and show the range that holds the cut; only that range is sorted, and a
window over it gives the cut key.  One row per source (epochs, cut key, words left for it) then decides every document in
a join on the source, so texts are never shuffled or sorted.  The number of ranges grows with the table, so a range holds a
bounded share of rows even for a source with a third of them.

Defined results: a null text has size 0; a null source is a source of its own, last in order; rows that are equal in id and text
share a key, and where the cut falls on them they share the words left evenly, rounded down; an empty table gives an
empty result; other columns are ignored by ``mix_documents`` and kept by ``mixed_texts``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from chainframe.llm.common import n_words, written

#: Weights dealt to the sources in order, again and again; share of all words to take; most epochs of a source.
WEIGHTS = (3, 1, 2)
SHARE = 1.5
MAX_EPOCHS = 2
SEED = "mix-1"
#: Rows that a range of keys should hold, about.
ROWS_PER_RANGE = 2000


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = SEED, carry: tuple[Column, ...] = ()) -> DataFrame:
    """doc_id, source, size in words, hash-random key (and what is carried along)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    key = F.md5(F.concat_ws("|", F.lit(seed), F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.md5(text)))
    return docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), n_words(F.col(text_col)).alias("size"), key.alias("key"), *carry)


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """Budget of each source, from (source, source_size).

    The words to take are shared by weight; a source stops at ``max_epochs`` times its size and what it leaves is shared
    among the rest by weight, until none is above.  With the sources in order of limit / weight that is a prefix of stopped
    sources and one common level for the others.  Both orders are taken by ranges (``running``), so the table of sources may be large too.
    """
    sizes = written(sizes, "mix_sources")  # one narrow row for each source, read several times
    placed = running(sizes.withColumn("one", F.lit(1).cast("long")), [F.col("source").asc_nulls_last()], ["one"], "source")
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("before_one") % len(weights) + 1).cast("int"))
    limited = placed.select("source", "source_size", weight.alias("weight"), (F.col("source_size") * max_epochs).cast("double").alias("most"))
    walked = running(limited.withColumn("rate", F.col("most") / F.col("weight")), [F.col("rate").asc(), F.col("source").asc_nulls_last()], ["most", "weight"], "rate")
    sums = limited.agg(F.sum("source_size").alias("all_size"), F.sum("weight").alias("all_weight"))  # one row
    level = (F.col("all_size") * F.lit(share) - F.col("before_most")) / (F.col("all_weight") - F.col("before_weight"))
    free = walked.crossJoin(F.broadcast(sums)).withColumn("level", level).withColumn("free", F.when(F.col("rate") > F.col("level"), F.col("level")))
    top = free.agg(F.max("free").alias("top"))  # one row
    return free.crossJoin(F.broadcast(top)).select("source", "source_size", F.when(F.col("top").isNull(), F.col("most")).otherwise(F.least(F.col("most"), F.col("top") * F.col("weight"))).alias("target"))


#: Sources in a range of an order, about.
SOURCES_PER_RANGE = 100_000


def running(df: DataFrame, order: list[Column], values: list[str], name: str) -> DataFrame:
    """``df`` with ``before_x`` for each value x: its sum over the rows that come first in ``order``.

    Rows are dealt by ranges of the order and written with the number of their range; the ranges' totals are added up (one row each), then each range.
    """
    ranges = max(1, df.count() // SOURCES_PER_RANGE)
    if ranges > 1:
        held = written(df.repartitionByRange(ranges, *order).withColumn("range", F.spark_partition_id()), f"mix_order_{name}")
    else:
        held = df.withColumn("range", F.lit(0))
    sums = held.groupBy("range").agg(*[F.sum(v).alias(f"total_{v}") for v in values])
    earlier = W.orderBy("range").rowsBetween(W.unboundedPreceding, -1)  # one row for each range
    starts = sums.select("range", *[F.coalesce(F.sum(f"total_{v}").over(earlier), F.lit(0)).alias(f"start_{v}") for v in values])
    inside = W.partitionBy("range").orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
    both = held.join(F.broadcast(starts), "range")  # one row for each range
    return both.select(*df.columns, *[(F.coalesce(F.sum(v).over(inside), F.lit(0)) + F.col(f"start_{v}")).alias(f"before_{v}") for v in values])


def n_ranges(n_rows: int, rows_per_range: int = ROWS_PER_RANGE) -> int:
    """Ranges of keys for a source: a power of two of the whole table's size, up to 2^32."""
    return 1 << min(32, max(0, (n_rows // rows_per_range).bit_length()))


def whole_epochs(target: Column, source_size: Column) -> tuple[Column, Column]:
    """Whole passes over a source, and the words left to take after them."""
    goal = F.floor(target + F.lit(0.5)).cast("long")
    epochs = F.when(source_size > 0, F.floor(goal / source_size)).otherwise(F.lit(0)).cast("long")
    return epochs, goal - epochs * source_size


def cuts(narrow: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, max_epochs: int = MAX_EPOCHS, rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """One row per source: size, target, whole epochs, the key at which the rest ends and the words each row there gives."""
    ranges = n_ranges(narrow.count(), rows_per_range)
    bucket = F.floor(F.conv(F.substring("key", 1, 8), 16, 10).cast("long") / F.lit((1 << 32) // ranges)).cast("long")
    ranged = narrow.select("source", "key", "size", bucket.alias("bucket"))
    sums = ranged.groupBy("source", "bucket").agg(F.sum("size").alias("words"))
    budget = targets(sums.groupBy("source").agg(F.sum("words").alias("source_size")), weights, share, max_epochs)
    epochs, rest = whole_epochs(F.col("target"), F.col("source_size"))
    budget = budget.withColumn("epochs", epochs).withColumn("rest", rest)
    goal = budget.select(F.col("source").alias("of"), "rest")
    upto = F.sum("words").over(W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, 0))
    placed = sums.withColumn("start", upto - F.col("words")).join(goal, F.col("source").eqNullSafe(F.col("of")))
    at = placed.where((F.col("start") < F.col("rest")) & (F.col("rest") <= F.col("start") + F.col("words"))).select("of", F.col("bucket").alias("at"), "start", "rest")
    inside = ranged.join(at, F.col("source").eqNullSafe(F.col("of")) & (F.col("bucket") == F.col("at"))).groupBy("source", "start", "rest", "key").agg(F.sum("size").alias("words"), F.count(F.lit(1)).alias("copies"))
    so_far = F.sum("words").over(W.partitionBy("source").orderBy("key").rowsBetween(W.unboundedPreceding, 0)) - F.col("words") + F.col("start")
    cut = inside.withColumn("before", so_far).where((F.col("before") < F.col("rest")) & (F.col("rest") <= F.col("before") + F.col("words")))
    cut = cut.select(F.col("source").alias("cut_source"), F.col("key").alias("cut_key"), F.floor((F.col("rest") - F.col("before")) / F.col("copies")).cast("long").alias("cut_words"))
    return budget.join(cut, F.col("source").eqNullSafe(F.col("cut_source")), "left").select("source", "source_size", "target", "epochs", "cut_key", "cut_words")


def taken(rows: DataFrame, cut: DataFrame) -> DataFrame:
    """``rows`` (with source, size, key) and ``source_size``, ``target``, ``taken`` (words taken, repeats counted)."""
    cut = cut.withColumnRenamed("source", "of_source")
    part = F.when(F.col("key") < F.col("cut_key"), F.col("size")).when(F.col("key") == F.col("cut_key"), F.col("cut_words")).otherwise(F.lit(0).cast("long"))
    return rows.join(cut, F.col("source").eqNullSafe(F.col("of_source"))).withColumn("taken", F.col("epochs") * F.col("size") + part).drop("of_source", "epochs", "cut_key", "cut_words")


def mix_documents(docs: DataFrame, **how) -> DataFrame:
    """The mix of ``docs``: doc_id, source, size, source_size, target, taken.  The narrow keyed table is written once."""
    narrow = written(keyed(docs), "mix_keys")
    return taken(narrow, written(cuts(narrow, **how), "mix_cuts")).drop("key")


def mixed_texts(docs: DataFrame, **how) -> DataFrame:
    """Whole rows of ``docs`` that the mix takes from, with size, source_size, target and taken (which replace columns of these names)."""
    cut = written(cuts(written(keyed(docs), "mix_keys"), **how), "mix_cuts")
    own = ("size", "source_size", "target", "taken")
    row = F.struct(*[F.col(c) for c in docs.columns if c.lower() not in own]).alias("row")
    return taken(keyed(docs, carry=(row,)), cut).where(F.col("taken") > 0).select("row.*", *own)
