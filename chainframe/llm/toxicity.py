"""Toxicity: a lexicon trie met by Levenshtein automata, and context windows that separate quotation from abuse.

The lexicon is a fixed list and the words that the labels point to.  Its trie is intersected with the automaton that
allows one edit; the product is made deterministic lazily, state by state, so most words of a text die after a few
letters and each distinct word is decided once per task.  Every hit is weighed by its context: quotation marks around it or words of
reporting near it speak for quotation, second persons, exclamation and further hits near it for abuse.  A logistic
model over these figures, fitted in numpy, gives the score.

Labels are learned from a bounded sample of the training rows (``SAMPLE_DOCS`` of smallest hash); it is small enough to be
broadcast, so texts are not shuffled.  Scoring is one pass over all texts.

Defined results: null and empty texts get the score of a text without hits; texts of any length are read whole; repeated
rows are scored one by one; repeated labels of a document count as toxic if one is; without any label of either kind the built-in weights are used; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.llm.common import written

SAMPLE_DOCS = 20_000
#: Share and number of the toxic documents that must hold a learned word; log odds from which one counts.
MIN_SHARE, MIN_DOCS, MIN_LOG_ODDS = 0.02, 5, 3.0
#: Letters from which a term may be misspelled by one edit.
FUZZY_FROM = 5
#: Words looked at on each side of a hit.
WINDOW = 8

#: Common terms of abuse; words of reporting; second persons (English, French, German, Spanish).
TERMS = ("idiot", "moron", "stupid", "scum", "trash", "loser", "pathetic", "worthless", "disgusting", "clown", "imbecile", "bastard", "bitch", "asshole", "retard", "dumbass", "faggot", "whore", "slut", "vermin", "cretin", "connard", "salope", "abruti", "arschloch", "idioten", "abschaum", "cabron", "estupido", "gilipollas")
REPORTING = frozenset(("said", "says", "called", "quoted", "quote", "wrote", "term", "word", "slur", "defined", "definition", "dit", "mot", "cite", "sagte", "wort", "zitat", "dijo", "palabra", "cita"))
SECOND = frozenset(("you", "your", "youre", "ur", "u", "tu", "te", "vous", "votre", "du", "dich", "dein", "ihr", "usted", "ti"))
LEET = str.maketrans("013457@$", "oieastas")
QUOTES = "\"'“”‘’«»„"

TOKEN = re.compile(r"[\w@$]+")


class Automaton:
    """The lexicon's trie intersected with the one-edit Levenshtein automaton, made deterministic on demand."""

    def __init__(self, terms: dict[str, float]):
        self.terms = terms
        self.children: list[dict[str, int]] = [{}]
        self.ends: list[str | None] = [None]
        for t in sorted(terms):
            node = 0
            for c in t:
                if c not in self.children[node]:
                    self.children[node][c] = len(self.children)
                    self.children.append({})
                    self.ends.append(None)
                node = self.children[node][c]
            self.ends[node] = t
        self.states: list[frozenset] = []
        self.number: dict[frozenset, int] = {}
        self.moves: list[dict[str, int]] = []
        self.accepts: list[tuple[str, int] | None] = []
        self.dead = self._state(frozenset())
        self.start = self._state(self._closed({(0, 0)}))

    def _closed(self, places: set[tuple[int, int]]) -> frozenset:
        """With the places that a letter missing from the text leads to."""
        return frozenset(places | {(child, 1) for node, e in places if not e for child in self.children[node].values()})

    def _state(self, places: frozenset) -> int:
        if places not in self.number:
            self.number[places] = len(self.states)
            self.states.append(places)
            self.moves.append({})
            ends = [(e, self.ends[node]) for node, e in places if self.ends[node] and (not e or len(self.ends[node]) >= FUZZY_FROM)]
            self.accepts.append((min(ends)[1], min(ends)[0]) if ends else None)
        return self.number[places]

    def _move(self, state: int, c: str) -> int:
        to: set[tuple[int, int]] = set()
        for node, e in self.states[state]:
            if c in self.children[node]:
                to.add((self.children[node][c], e))
            if not e:
                to |= {(child, 1) for child in self.children[node].values()} | {(node, 1)}
        self.moves[state][c] = n = self._state(self._closed(to))
        return n

    def find(self, word: str) -> tuple[str, int] | None:
        """The term that ``word`` is, or is one edit from, and the edits."""
        s, moves, dead = self.start, self.moves, self.dead
        for c in word:
            n = moves[s].get(c)
            s = self._move(s, c) if n is None else n
            if s == dead:
                return None
        return self.accepts[s]


FIGURES = ("abuse", "quoted", "fuzzy", "terms", "density")


class Scanner:
    """Figures of texts; decisions on words are kept between texts."""

    def __init__(self, terms: dict[str, float]):
        self.automaton, self.seen = Automaton(terms), {}

    def lookup(self, word: str) -> tuple[str, int] | None:
        found = self.seen.get(word, 0)
        if found == 0:
            if len(self.seen) > 300_000:
                self.seen.clear()
            found = self.seen[word] = self.automaton.find(word) or (self.automaton.find(word.translate(LEET)) if not word.isalpha() and not word.isdigit() else None)
        return found

    def figures(self, text: str | None) -> list[float]:
        if not text:
            return [0.0] * len(FIGURES)
        low = text.lower()
        words = TOKEN.findall(low)
        bad = {w: f for w in set(words) if (f := self.lookup(w))}
        if not bad:
            return [0.0] * len(FIGURES)
        places = [m for m in TOKEN.finditer(low)]
        hits = [k for k, m in enumerate(places) if m.group() in bad]
        abuse = quoted = fuzzy = 0.0
        for k in hits:
            term, edits = bad[places[k].group()]
            near = [places[j].group() for j in range(max(0, k - WINDOW), min(len(places), k + WINDOW + 1)) if j != k]
            start, end = places[k].span()
            marks = any(c in QUOTES for c in low[max(0, start - 2) : start]) and any(c in QUOTES for c in low[end : end + 2])
            said = 2.0 * marks + sum(w in REPORTING for w in near) - 0.5 * sum(w in SECOND for w in near) - 0.5 * ("!" in low[end : end + 3]) - 0.5 * sum(w in bad for w in near)
            weight = self.automaton.terms[term]
            as_quote = 1.0 / (1.0 + np.exp(-2.0 * (said - 1.5)))
            quoted += weight * as_quote
            abuse += weight * (1.0 - as_quote) * (1.0 if not edits else 0.0)
            fuzzy += weight * (1.0 - as_quote) * (1.0 if edits else 0.0)
        return [min(abuse, 12.0), min(quoted, 12.0), min(fuzzy, 12.0), min(float(len({bad[places[k].group()][0] for k in hits})), 8.0), min(100.0 * len(hits) / len(words), 10.0)]


#: Weights where labels are missing: intercept, then one for each figure.
BUILT_IN = np.array([-3.0, 2.5, 0.2, 1.5, 1.0, 0.1])


def fit_logistic(x: np.ndarray, y: np.ndarray, steps: int = 60, ridge: float = 1e-2) -> np.ndarray:
    """Newton's method for a ridge logistic model; the intercept is first and not shrunk."""
    a = np.hstack([np.ones((len(x), 1)), x])
    w, shrink = np.zeros(a.shape[1]), ridge * np.r_[0.0, np.ones(a.shape[1] - 1)]
    for _ in range(steps):
        p = 1.0 / (1.0 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve(a.T @ (a * (p * (1 - p) + 1e-9)[:, None]) + len(y) * np.diag(shrink) * 1e-2 + 1e-6 * np.eye(len(w)), a.T @ (p - y) + len(y) * 1e-2 * shrink * w)
        w -= np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return w


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """(text, y) of at most ``sample_docs`` labelled documents that are not held out."""
    told = labels.select(F.col("doc_id").alias("id"), F.col("toxic").cast("int").alias("y")).where(F.col("id").isNotNull() & F.col("y").isNotNull() & ~held_out(F.col("id")))
    chosen = told.groupBy("id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("id"), "id").limit(sample_docs)
    # bounded by sample_docs, so it may be broadcast
    return docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("id")).groupBy("id").agg(F.max_by("text", F.xxhash64("text")).alias("text"), F.max("y").alias("y"))


def learned_terms(rows: DataFrame) -> dict[str, float]:
    """Words whose share among toxic documents is far above that among others, with weights up to 1."""
    n = rows.agg(F.count(F.when(F.col("y") == 1, 1)).alias("toxic"), F.count(F.when(F.col("y") == 0, 1)).alias("other")).first()
    if not n["toxic"] or not n["other"]:
        return {}
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce("text", F.lit(""))), F.lit(r"([\p{L}]{3,})"), 1))
    counts = rows.select("y", F.explode(words).alias("w")).groupBy("w").agg(F.count(F.when(F.col("y") == 1, 1)).alias("t"), F.count(F.when(F.col("y") == 0, 1)).alias("o"))
    odds = F.log((F.col("t") + 0.5) / (n["toxic"] + 1.0)) - F.log((F.col("o") + 0.5) / (n["other"] + 1.0))
    # no cap: a word that counts stands in MIN_SHARE of the toxic texts of the sample, so there are few
    return {r["w"]: 1.0 for r in counts.where((F.col("t") >= max(MIN_DOCS, int(MIN_SHARE * n["toxic"]))) & (odds >= MIN_LOG_ODDS)).select("w").collect()}


def _figure_rows(terms: dict[str, float], weights: np.ndarray | None):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(terms)
        for b in batches:
            f = np.array([scanner.figures(t.as_py()) for t in b.column("text")]).reshape(-1, len(FIGURES))
            if weights is None:
                yield pa.RecordBatch.from_arrays([b.column("y"), *[pa.array(f[:, k]) for k in range(len(FIGURES))]], names=["y", *FIGURES])
            else:
                score = 1.0 / (1.0 + np.exp(-np.clip(weights[0] + f @ weights[1:], -30, 30)))
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(np.round(score, 6))], names=["doc_id", "score"])

    return rows


def fit(docs: DataFrame, labels: DataFrame, sample_docs: int = SAMPLE_DOCS) -> tuple[dict[str, float], np.ndarray]:
    """Lexicon and weights; at most ``sample_docs`` rows of figures come to the driver."""
    rows = written(training_rows(docs, labels, sample_docs), "toxicity_sample")
    terms = {t: 1.0 for t in TERMS} | learned_terms(rows)
    found = rows.select("text", F.col("y").cast("double").alias("y")).mapInArrow(_figure_rows(terms, None), "y double, " + ", ".join(f"{k} double" for k in FIGURES)).collect()
    y, x = np.array([r["y"] for r in found]), np.array([[r[k] for k in FIGURES] for r in found])
    # sums below do not depend on the order that rows come in
    order = np.lexsort((*x.T, y)) if len(y) else []
    return terms, fit_logistic(x[order], y[order]) if len(y) and 0 < y.sum() < len(y) else BUILT_IN


def score(docs: DataFrame, labels: DataFrame, sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""
    terms, weights = fit(docs, labels, sample_docs)
    scored = docs.select("doc_id", "text").mapInArrow(_figure_rows(terms, weights), "doc_id long, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
