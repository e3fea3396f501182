"""Corpora: tokens, dictionary, encoded documents, spliced pairs, segments of long documents."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from chainframe.functions import rng

TOKEN = "([a-z]+)"


def tokenize(text: Column) -> Column:
    """Runs of a-z in lower-cased text; a null text has none."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(TOKEN), 1)


def strip_html(html: Column) -> Column:
    """Text of a page: scripts, styles and tags out."""
    return F.regexp_replace(F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</\1>", " "), r"<[^>]*>", " ")


#: Bytes of text whose tokens are found at a time.
TOKEN_RUN = 1 << 20


def token_runs(texts: list[str | None]) -> Iterator[tuple[np.ndarray, pa.StringArray]]:
    """The tokens of texts, a run of whole texts at a time: the number of each text of the run, and all of them in order."""
    a = 0
    while a < len(texts):
        run, size = [], 0
        while a < len(texts) and size < TOKEN_RUN:
            run.append((texts[a] or "").lower().encode())
            size, a = size + len(run[-1]) + 1, a + 1
        raw = np.frombuffer(b"\n".join([*run, b""]), np.uint8)
        letter = raw - np.uint8(97) < 26  # bytes of other alphabets are above
        edge = np.flatnonzero(letter[1:] != letter[:-1]) + 1
        edge = np.concatenate([[0], edge]) if len(letter) and letter[0] else edge  # each text ends with a byte that is no letter
        start, end = edge[::2], edge[1::2]
        offsets = np.concatenate([[0], np.cumsum(end - start)]).astype(np.int32)
        tokens = pa.StringArray.from_buffers(len(start), pa.py_buffer(offsets), pa.py_buffer(raw[letter]))
        n = np.diff(np.searchsorted(start, np.cumsum([len(x) + 1 for x in run])), prepend=0)
        yield n, tokens


def vocabulary(docs: DataFrame, size: int, text_col: str = "text") -> DataFrame:
    """(w, word, n): the ``size`` most frequent words, ties by word; w from 1."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, tokens in token_runs(b.column("text").to_pylist()):
                c = tokens.value_counts()
                yield pa.RecordBatch.from_arrays([c.field("values"), c.field("counts")], names=["word", "n"])

    counts = docs.select(F.col(text_col).alias("text")).mapInArrow(counted, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    top = counts.orderBy(F.desc("n"), "word").limit(size)
    # a window over ``size`` rows
    return top.select(F.row_number().over(W.orderBy(F.desc("n"), "word")).alias("w"), "word", "n")


def token_table(docs: DataFrame, vocab: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Element form (doc_id, pos, word): words outside the dictionary are dropped, pos counts the rest from 1."""
    tokens = docs.select(F.col(id_col).alias("doc_id"), F.posexplode(tokenize(F.col(text_col))).alias("at", "token"))
    kept = tokens.join(F.broadcast(vocab.select("word", "w")), F.col("token") == F.col("word"))  # the dictionary has a fixed size
    return kept.select("doc_id", F.row_number().over(W.partitionBy("doc_id").orderBy("at")).alias("pos"), F.col("w").alias("word"))


def encode(docs: DataFrame, vocab: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Document form (doc_id, words): the same in one row per document, without a shuffle."""
    found = vocab.select("word", "w").collect()  # the dictionary has a fixed size
    known, numbers = pa.array([r["word"] for r in found], pa.string()), np.array([r["w"] for r in found], np.int32)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            a = 0
            for n, tokens in token_runs(b.column("text").to_pylist()):
                at = pc.index_in(tokens, value_set=known).fill_null(-1).to_numpy(zero_copy_only=False)
                kept = np.concatenate([[0], np.cumsum(at >= 0)])[np.concatenate([[0], np.cumsum(n)])]  # tokens of the dictionary before each text
                words = pa.ListArray.from_arrays(pa.array(kept, pa.int32()), pa.array(numbers[at[at >= 0]], pa.int32()))
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(a, len(n)), words], names=["doc_id", "words"])
                a += len(n)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(rows, "doc_id long, words array<int>")


def pack_tokens(tokens: DataFrame) -> DataFrame:
    """Document form from the element form."""
    return tokens.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pos", "word"))).alias("s")).select("doc_id", F.transform("s", lambda x: x["word"].cast("int")).alias("words"))


def running_before(df: DataFrame, key: str, value: str, rows_per_range: int = 50_000) -> DataFrame:
    """(key, before): the sum of ``value`` over all rows of smaller key, without one sort of the whole table.

    Keys are whole numbers.  They are cut in ranges of equal width between the smallest and the largest; the sums of ranges (one row each) are
    added up first, then each range by itself.
    """
    low, high, n = df.agg(F.min(key), F.max(key), F.count(F.lit(1))).first()
    if not n:
        return df.select(key, F.lit(0).cast("long").alias("before"))
    ranges = max(1, n // rows_per_range)
    width = (high - low) // ranges + 1
    ranged = df.select(key, value, F.floor((F.col(key) - low) / F.lit(width)).cast("long").alias("range"))
    sums = ranged.groupBy("range").agg(F.sum(value).alias("total"))
    start = F.sum("total").over(W.orderBy("range").rowsBetween(W.unboundedPreceding, 0)) - F.col("total")  # one row for each range
    inside = F.sum(value).over(W.partitionBy("range").orderBy(key).rowsBetween(W.unboundedPreceding, 0)) - F.col(value)
    return ranged.withColumn("inside", inside).join(sums.select("range", start.alias("start")), "range").select(key, (F.col("start") + F.col("inside")).cast("long").alias("before"))


def pieces(docs: DataFrame, length: int = 105) -> DataFrame:
    """(piece_id, words): whole pieces of ``length`` words of encoded documents; piece ids count from 0 in (doc, place) order."""
    long_enough = docs.where(F.size("words") >= length)
    cut = long_enough.select("doc_id", F.explode(F.transform(F.sequence(F.lit(1), F.floor(F.size("words") / length).cast("int")), lambda k: F.struct(k.alias("k"), F.slice("words", (k - 1) * length + 1, length).alias("words")))).alias("c"))
    # numbers without one global sort: pieces of earlier documents from a narrow table of counts
    n = long_enough.select("doc_id", F.floor(F.size("words") / length).cast("long").alias("n"))
    return cut.join(running_before(n, "doc_id", "n"), "doc_id").select((F.col("before") + F.col("c.k") - 1).alias("piece_id"), F.col("c.words").alias("words"))


def splice_pairs(parts: DataFrame, m: int, n_parts: int, seed: int = 3) -> DataFrame:
    """(doc_id, a, b, words): ``m`` documents, each two pieces drawn by counter and joined end to end."""
    draw = lambda site: F.floor(rng.uniform(seed, site, F.col("id")) * float(n_parts)).cast("long")
    pairs = parts.sparkSession.range(m).select(F.col("id").alias("doc_id"), draw("a").alias("a"), draw("b").alias("b"))
    first = parts.select(F.col("piece_id").alias("a"), F.col("words").alias("wa"))
    second = parts.select(F.col("piece_id").alias("b"), F.col("words").alias("wb"))
    return pairs.join(first, "a").join(second, "b").select("doc_id", "a", "b", F.concat("wa", "wb").alias("words"))


def segments(docs: DataFrame, length: int = 4096) -> DataFrame:
    """(doc_id, segment, offset, words, before, after): long documents in segments with one word of halo on each side."""
    starts = F.sequence(F.lit(0), F.greatest(F.lit(0), F.size("words") - 1), F.lit(length))
    cut = docs.select("doc_id", "words", F.posexplode(starts).alias("segment", "offset"))
    return cut.select("doc_id", "segment", "offset", F.slice("words", F.col("offset") + 1, F.lit(length)).alias("words"), F.get("words", F.col("offset") - 1).alias("before"), F.get("words", F.col("offset") + length).alias("after"))


def stats(docs: DataFrame, text_col: str = "text", approx: bool = False) -> DataFrame:
    """One row: documents, tokens, distinct words."""
    words = docs.select(F.explode_outer(tokenize(F.col(text_col))).alias("word"))
    distinct = F.approx_count_distinct("word") if approx else F.count_distinct("word")
    n = docs.agg(F.count(F.lit(1)).alias("n_docs"))
    return words.agg(F.count("word").alias("n_tokens"), distinct.alias("n_words")).crossJoin(F.broadcast(n)).select("n_docs", "n_tokens", "n_words")
