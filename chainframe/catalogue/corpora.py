"""Queries of corpora: tokens, dictionary, encodings, spliced pairs."""

from __future__ import annotations

from pyspark.sql import functions as F

from chainframe.catalogue.registry import query, u
from chainframe.operators import ops
from chainframe.sources import corpus
from chainframe.sources.tables import load

#: Words of the dictionary: the size that the method is run at.  The naive forms, which copy the model for each document, take SMALL_V words.
V, SMALL_V = 10_000, 200
TOKENS_SQL = "t as (select doc_id, unnest(l) as word, unnest(range(1, len(l) + 1)) as nth from (select doc_id, regexp_extract_all(lower(text), '[a-z]+') as l from documents))"


def vocab_sql(v: int) -> str:
    return f"{TOKENS_SQL}, voc as (select row_number() over (order by n desc, word) as w, word, n from (select word, count(*) as n from t group by word) order by n desc, word limit {v})"


def encoded_sql(v: int) -> str:
    return f"{vocab_sql(v)}, tok as (select doc_id, row_number() over (partition by doc_id order by nth) as pos, w as word from t join voc using (word))"


VOCAB_SQL, ENCODED_SQL = vocab_sql(V), encoded_sql(V)


def docs(spark, d):
    return load(spark, d, "documents").select("doc_id", "text", "lang")


def encoded(spark, d, v: int = V):
    base = docs(spark, d)
    return corpus.encode(base, corpus.vocabulary(base, v))


@query("corpus_vocab", f"with {VOCAB_SQL} select w::int as w, word, n::bigint as n from voc")
def vocab(spark, d):
    return corpus.vocabulary(docs(spark, d), V)


@query("vocab_stats", f"with {TOKENS_SQL} select (select count(*) from documents)::bigint as n_docs, count(*)::bigint as n_tokens, count(distinct word)::bigint as n_words from t")
def stats(spark, d):
    return corpus.stats(docs(spark, d))


@query("vocab_stats_approx")
def stats_approx(spark, d):
    return corpus.stats(docs(spark, d), approx=True)


@query("hmm_tokens", f"with {ENCODED_SQL} select doc_id, pos::int as pos, word::int as word from tok")
def tokens(spark, d):
    return corpus.token_table(docs(spark, d), corpus.vocabulary(docs(spark, d), V))


@query("corpus_encode", f"with {ENCODED_SQL} select doc_id, pos::int as pos, word::int as word from tok")
def encode(spark, d):
    """The document form, exploded again: the same tokens."""
    return encoded(spark, d).select("doc_id", F.posexplode("words").alias("p", "word")).select("doc_id", (F.col("p") + 1).alias("pos"), "word")


_PIECES = f"""{ENCODED_SQL}, n as (select doc_id, count(*) // 105 as n from tok group by doc_id),
b as (select doc_id, n, sum(n) over (order by doc_id) - n as before from n where n > 0),
pc as (select before + (pos - 1) // 105 as piece, pos, word from tok join b using (doc_id) where pos <= 105 * n)"""


@query("corpus_pairs", f"""with {_PIECES}, k as (select count(distinct piece) as k from pc),
pr as (select i as doc_id, floor(({u(3, 'a', '=i')}) * k::double)::bigint as a, floor(({u(3, 'b', '=i')}) * k::double)::bigint as b from (select unnest(range(1000)) as i), k),
s as (select piece, count(*) as n, sum(word) as s from pc group by piece)
select doc_id::bigint as doc_id, a, b, (x.n + y.n)::bigint as n, (x.s + y.s)::bigint as s from pr join s x on x.piece = a join s y on y.piece = b""")
def pairs(spark, d):
    """A thousand spliced documents: their length and the sum of their words."""
    parts = corpus.pieces(encoded(spark, d))
    m = corpus.splice_pairs(parts, 1000, parts.count())
    return m.select("doc_id", "a", "b", F.size("words").cast("long").alias("n"), F.aggregate("words", F.lit(0).cast("long"), lambda a, w: a + w).alias("s"))


@query("corpus_segments", f"with {ENCODED_SQL}, s as (select doc_id, (pos - 1) // 256 as segment, count(*) as n, sum(word) as s from tok group by all) select doc_id, segment::int as segment, n::bigint as n, s::bigint as s from s")
def segments(spark, d):
    s = corpus.segments(encoded(spark, d).where("size(words) > 0"), 256)
    return s.select("doc_id", "segment", F.size("words").cast("long").alias("n"), F.aggregate("words", F.lit(0).cast("long"), lambda a, w: a + w).alias("s"))


_BY = "select distinct word from (select unnest(regexp_extract_all(lower(text), '[a-z]+')) as word from documents where lang = '{lang}')"


def _words(spark, d, lang):
    return docs(spark, d).where(F.col("lang") == lang).select(F.explode(corpus.tokenize(F.col("text"))).alias("word")).distinct()


@query("vocab_common", f"{_BY.format(lang='en')} intersect {_BY.format(lang='fr')}")
def common(spark, d):
    return _words(spark, d, "en").intersect(_words(spark, d, "fr"))


@query("vocab_only_en", f"{_BY.format(lang='en')} except {_BY.format(lang='fr')}")
def only_en(spark, d):
    return _words(spark, d, "en").exceptAll(_words(spark, d, "fr"))


@query("join_semi", f"with {VOCAB_SQL} select doc_id, count(*)::bigint as n from t where word in (select word from voc) group by doc_id")
def semi(spark, d):
    t = docs(spark, d).select("doc_id", F.explode(corpus.tokenize(F.col("text"))).alias("word"))
    return ops.in_vocab(t, corpus.vocabulary(docs(spark, d), V)).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


@query("join_anti", f"with {VOCAB_SQL} select doc_id, count(*)::bigint as n from t where word not in (select word from voc) group by doc_id")
def anti(spark, d):
    t = docs(spark, d).select("doc_id", F.explode(corpus.tokenize(F.col("text"))).alias("word"))
    return ops.out_of_vocab(t, corpus.vocabulary(docs(spark, d), V)).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


@query("pages_words")
def pages(spark, d):
    """Words of pages after their tags are stripped."""
    p = load(spark, d, "pages")
    return p.select("page_id", F.size(corpus.tokenize(corpus.strip_html(F.col("html")))).alias("n"))
