"""Benchmark decontamination by seeds and local alignment.

Test items are cut in word n-grams; all of them are seeds, however many documents hold them.  One pass joins documents to items
by seeds and scores each place where seeds gather by a Smith-Waterman alignment of words, so edited and paraphrased copies
are found as well, if they keep one run of NGRAM words.  An exact bound spares the alignment of places that cannot reach the score.

The item side is the only thing sent to the executors: it goes in blocks of about ``BLOCK_CHARS`` characters of item text, one
pass per block, each pass's matches written before the next, so memory has a bound whatever the size of the benchmark.  The corpus side is
never shuffled (with several blocks, ``clean`` meets the narrow table of matches in one join).

Defined results: null or empty texts match nothing, nor do items of fewer than ``MIN_ITEM_WORDS`` words; words are compared in
lower case without punctuation; equal items are found under each of their ids; of equal scores the smallest item id
stands first; repeated rows are scored one by one; empty tables give an empty result; other columns stay as they are, whatever their names.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.llm.common import fresh, written

NGRAM = 3
MIN_ITEM_WORDS = 5
#: Score (share of the best possible) from which an alignment counts.
MIN_SCORE = 0.5
BLOCK_CHARS = 16_000_000
#: Scores of the alignment.
MATCH, MISMATCH, GAP = 2, -1, -1

#: ASCII characters other than letters and digits become blanks; bytes of other characters stay.
_BLANKS = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))


def normal_words(text: str | None) -> list[bytes]:
    return text.lower().encode("utf-8", "replace").translate(_BLANKS).split() if text else []


class Seeds:
    """The items of a block: their words, and what finds n-grams in a document."""

    def __init__(self, items: list[tuple[int, str]], n: int = NGRAM):
        self.n, held = n, {i: w for i, t in items if len(w := normal_words(t)) >= MIN_ITEM_WORDS}
        self.ids: dict[bytes, int] = {}
        for w in held.values():
            for x in w:
                self.ids.setdefault(x, len(self.ids) + 1)
        self.base = len(self.ids) + 1
        self.items = {i: self.numbers(w) for i, w in held.items()}
        self.bags = {i: Counter(w.tolist()) for i, w in self.items.items()}
        self.places: dict[int, list[tuple[int, int]]] = defaultdict(list)  # n-gram to (item, place)
        for i, w in self.items.items():
            for k, g in enumerate(self.grams(w)):
                self.places[int(g)].append((i, k))
        self.sorted = np.array(sorted(self.places), np.int64)

    def numbers(self, words: list[bytes]) -> np.ndarray:
        """Words as numbers, 0 for those that no item has."""
        return np.fromiter(map(self.ids.get, words, repeat(0)), np.int64, len(words))

    def grams(self, a: np.ndarray) -> np.ndarray:
        """The n-grams of numbered words as numbers; -1 where a word is in no item."""
        if len(a) < self.n:
            return np.empty(0, np.int64)
        g, known = np.zeros(len(a) - self.n + 1, np.int64), np.ones(len(a) - self.n + 1, bool)
        for k in range(self.n):
            part = a[k : len(a) - self.n + 1 + k]
            g, known = g * self.base + part, known & (part > 0)
        return np.where(known, g, -1)

    def found(self, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in a numbered document that hold an item's n-gram, and those n-grams."""
        if not len(self.sorted):
            return np.empty(0, np.int64), np.empty(0, np.int64)
        g = self.grams(text)
        at = np.flatnonzero(g >= 0)
        k = np.searchsorted(self.sorted, g[at])
        hit = self.sorted[np.minimum(k, len(self.sorted) - 1)] == g[at]
        return at[hit], g[at][hit]


#: An alignment is held as one number, its score in units of ONE plus the place where it starts.
ONE = 1 << 32


def align(item: np.ndarray, window: np.ndarray) -> tuple[int, int, int]:
    """Best local alignment of word numbers: score, and first and last place (exclusive) in the window.

    Row by row over the item; a row is a few vector operations, as gaps along it are a running maximum of scores plus places.  Of
    equal scores in a cell the later start counts, of equal scores of cells the first.
    """
    places = np.arange(len(window) + 1, dtype=np.int64)
    slope = places * (-GAP * ONE)
    above, best = places, (0, 0, 0)
    for x in item.tolist():
        row = np.empty_like(places)
        row[0] = 0
        np.maximum(above[:-1] + np.where(window == x, MATCH * ONE, MISMATCH * ONE), above[1:] + GAP * ONE, out=row[1:])
        row = np.maximum.accumulate(row + slope) - slope
        row = np.where(row < ONE, places, row)  # nothing below zero: an empty alignment starts at its own place
        score = int(row.max() >> 32)
        if score > best[0]:
            k = int(np.argmax(row >> 32 == score))
            best = (score, int(row[k]) & (ONE - 1), k)
        above = row
    return best


def matches(seeds: Seeds, words: list[bytes], min_score: float = MIN_SCORE) -> list[tuple[int, float, int, int]]:
    """(item, score, first word, last word exclusive) of every item found in a document, best place of each."""
    text = seeds.numbers(words)
    at, grams = seeds.found(text)
    if not len(at):
        return []
    hits: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
    for p, g in zip(at.tolist(), grams.tolist(), strict=True):
        for i, k in seeds.places[g]:
            hits[i].append((p, k, g))
    out = []
    for i, found in hits.items():
        item, best = seeds.items[i], (0.0, 0, 0)
        groups: list[list[tuple[int, int, int]]] = []
        for h in sorted(found, key=lambda h: (h[0], h[1])):
            if groups and h[0] - groups[-1][-1][0] <= len(item):
                groups[-1].append(h)
            else:
                groups.append([h])
        for group in groups:
            lo = max(0, min(p - k for p, k, _ in group) - len(item) // 2)
            hi = min(len(words), max(p - k for p, k, _ in group) + len(item) + len(item) // 2 + 1)
            for a in range(lo, hi, 4 * len(item)):  # a long group is aligned in overlapping windows
                window = text[a : min(hi, a + 6 * len(item))]
                # an alignment matches at most the words that both hold: an exact bound, so windows below it are not aligned
                if len(item) - (seeds.bags[i] - Counter(window.tolist())).total() >= min_score * len(item):
                    score, s, e = align(item, window)
                    best = max(best, (score / (MATCH * len(item)), -(a + s), a + e))
                if a + 6 * len(item) >= hi:
                    break
        if best[0] >= min_score:
            out.append((i, round(best[0], 6), -best[1], best[2]))
    return sorted(out, key=lambda m: (-m[1], m[0]))


def _items(benchmark: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return benchmark.select(F.col(id_col).cast("long").alias("i"), F.col(text_col).alias("t")).where("i is not null and t is not null")


def n_blocks(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", block_chars: int | None = None) -> int:
    chars = _items(benchmark, id_col, text_col).agg(F.sum(F.length("t"))).first()[0] or 0
    return -(-chars // (block_chars or BLOCK_CHARS))


def blocks(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", block_chars: int | None = None) -> Iterator[list[tuple[int, str]]]:
    """The items in blocks of about ``block_chars`` characters each."""
    items = _items(benchmark, id_col, text_col)
    n = n_blocks(benchmark, id_col, text_col, block_chars)
    for k in range(n):
        yield [(r["i"], r["t"]) for r in items.where(F.pmod(F.xxhash64("i", "t"), F.lit(n)) == k).orderBy("i", "t").collect()]


MATCHES = "array<struct<item_id:long,score:double,first_word:int,last_word:int>>"


def _matcher(seeds: Seeds, min_score: float):
    def found(texts: pd.Series) -> pd.Series:
        return pd.Series([[{"item_id": i, "score": s, "first_word": a, "last_word": e} for i, s, a, e in matches(seeds, normal_words(t), min_score)] for t in texts], dtype=object)

    return F.pandas_udf(found, MATCHES)


def with_matches(docs: DataFrame, items: list[tuple[int, str]], text_col: str, out_col: str, min_score: float = MIN_SCORE) -> DataFrame:
    """``docs`` with ``out_col``: the items of one block found in each document, best first."""
    return docs.withColumn(out_col, _matcher(Seeds(items), min_score)(F.col(text_col)))


def contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_score: float = MIN_SCORE, carry: tuple[Column, ...] = ()) -> DataFrame:
    """One row per document and item found in it: doc_id (and what is carried), item_id, score, first_word, last_word (exclusive).

    Each block of items is a pass of its own, written before the next begins, so that only one block's seeds are in memory.
    """
    narrow = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), *carry)
    kept = [c for c in narrow.columns if c != "text"]
    one = lambda items: with_matches(narrow, items, "text", "leaks", min_score).select(*kept, F.explode("leaks").alias("m")).select(*kept, "m.*")
    n, out = n_blocks(benchmark), None
    for items in blocks(benchmark):
        found = one(items) if n <= 1 else written(one(items), "decontamination_block")
        out = found if out is None else out.union(found)
    return one([]) if out is None else out


def clean(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_score: float = MIN_SCORE) -> DataFrame:
    """``docs`` without the documents that hold a test item."""
    if n_blocks(benchmark) <= 1:
        leaks = fresh(docs, "leaks")
        for items in blocks(benchmark):
            docs = with_matches(docs, items, text_col, leaks, min_score).where(F.size(leaks) == 0).drop(leaks)
        return docs
    # several passes: what they find is narrow, and documents found are known by id and hash of the text
    key = F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))
    found = contaminated(docs, benchmark, id_col, text_col, min_score, (key.alias("found_key"),)).select(F.col("doc_id").alias("found_id"), "found_key").distinct()
    rows = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("row_id"), key.alias("row_key"))
    return rows.join(found, F.col("row_id").eqNullSafe(F.col("found_id")) & (F.col("row_key") == F.col("found_key")), "left_anti").select("row.*")
