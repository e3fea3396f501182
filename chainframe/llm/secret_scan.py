"""Secret scans (native: DataFrame expressions only).

Candidates are runs of key-like characters with a digit, or private-key headers.  A random forest trained on labelled
findings removes the false ones.  Its features: length, shares of character classes, transitions between them, distinct
characters, dictionary coverage, path-like form, known prefixes, and the words next to the candidate.

Everything happens inside a row, with array functions: the pieces between candidates come from one split, the
candidates from one extraction, features from expressions, and the trees are compiled to conditional expressions.  No
shuffle, no Python on the executors.  The labelled findings are generated from a counter by expressions; their number
is a parameter (``N_FINDINGS``), and the forest is fitted on the driver from their features only.

Defined results: a null or empty text has no findings; texts of any length are scanned whole; repeated rows are scanned one by one; an
empty table gives an empty result; other columns are ignored, or kept by ``redact``.
"""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chainframe.llm.common import let, starts

#: What can be a secret, by form.
KEY_RUN = r"(?<![A-Za-z0-9_+/.\-])(?=[A-Za-z_+/.\-]*[0-9])[A-Za-z0-9_+/.\-]{16,}={0,2}"
KEY_HEADER = r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"
CANDIDATE = f"{KEY_HEADER}|{KEY_RUN}"
#: Words that point to a secret, words that point to something else, words that names and paths are made of.
SECRET_WORDS = ("token", "secret", "passw", "pwd", "api_key", "apikey", "api-key", "access_key", "private", "credential", "auth", "bearer", "signing")
OTHER_WORDS = ("sha1", "sha256", "sha512", "md5", "checksum", "digest", "commit", "revision", "etag", "hash", "uuid", "guid", "example", "sample", "version", "build", "order", "card", "phone", "isbn", "invoice", "path", "file", "url", "href", "src")
NAME_WORDS = ("example", "test", "sample", "version", "release", "image", "file", "static", "assets", "index", "html", "data", "user", "config", "build", "http", "www", "com", "org", "net", "mail", "your", "here", "token", "secret", "key", "password", "change", "this", "demo", "local", "home", "page", "main", "model", "train", "table", "row", "run", "log", "src", "lib", "report", "final")
PREFIXES = ("AKIA", "ASIA", "ghp_", "gho_", "glpat-", "xoxb-", "xoxp-", "sk_live_", "AIza", "eyJ", "-----BEGIN")

N_FINDINGS, N_TREES, DEPTH, SEED = 1600, 15, 5, 11
THRESHOLD = 0.5
BEFORE, AFTER = 48, 24
MASK = "<secret>"

_LOWER, _UPPER, _DIGIT = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
FEATURES = ("length", "digits", "uppers", "lowers", "others", "transitions", "distinct", "hex", "coverage", "slashes", "dots", "extension", "uuid", "prefix", "secret_word", "other_word", "assigned", "quoted")


def _any(words: tuple[str, ...]) -> str:
    return "(?i)(" + "|".join(w.replace("-", r"\-") for w in words) + ")"


def features(c: Column, before: Column, after: Column) -> Column:
    """Struct of the features of candidate ``c`` between ``before`` and ``after``."""
    n = F.length(c).cast("double")
    share = lambda pattern: F.regexp_count(c, F.lit(pattern)).cast("double") / n
    yes = lambda x: F.when(x, 1.0).otherwise(0.0)
    classes = F.translate(c, _LOWER + _UPPER + _DIGIT + "_+/.-=", "a" * 26 + "A" * 26 + "0" * 10 + "------")
    named = F.length(F.regexp_replace(F.lower(c), "(" + "|".join(NAME_WORDS) + ")", "")).cast("double")
    values = {
        "length": n, "digits": share("[0-9]"), "uppers": share("[A-Z]"), "lowers": share("[a-z]"), "others": share("[^A-Za-z0-9]"),
        "transitions": (F.length(F.regexp_replace(classes, r"(.)\1+", "$1")) - 1).cast("double") / n,
        "distinct": F.size(F.array_distinct(F.split(c, ""))).cast("double"), "hex": yes(c.rlike("^([0-9a-f]+|[0-9A-F]+)$")),
        "coverage": (n - named) / n, "slashes": F.regexp_count(c, F.lit("/")).cast("double"), "dots": F.regexp_count(c, F.lit(r"\.")).cast("double"),
        "extension": yes(c.rlike(r"(?i)\.(png|jpg|gif|html?|js|css|py|txt|json|xml|gz|zip|pdf|csv|md)$")), "uuid": yes(c.rlike("(?i)^[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}$")),
        "prefix": yes(c.rlike("^(" + "|".join(PREFIXES) + ")")), "secret_word": yes(before.rlike(_any(SECRET_WORDS))), "other_word": yes(before.rlike(_any(OTHER_WORDS))),
        "assigned": yes(before.rlike(r"[=:]\s*[\"'`]?$")), "quoted": yes(before.rlike("[\"'`]$") & after.rlike("^[\"'`]")),
    }
    return F.struct(*[values[k].alias(k) for k in FEATURES])


def labelled_findings(spark: SparkSession, n: int = N_FINDINGS, seed: int = SEED) -> DataFrame:
    """``n`` findings (value, before, after, label) made from a counter: real keys of many forms and what is mistaken for them."""
    s = lambda k: F.sha2(F.concat_ws("|", F.lit(f"{seed}-{k}"), F.col("id").cast("string")), 256)
    pick = lambda k, n: F.conv(F.substring(s(k), 1, 7), 16, 10).cast("long") % n
    one = lambda k, words: F.element_at(F.array(*[F.lit(w) for w in words]), (pick(k, len(words)) + 1).cast("int"))
    hexes = F.substring(s("hex"), F.lit(1), F.element_at(F.array(*[F.lit(x) for x in (32, 40, 40, 48, 64)]), (pick("hexlen", 5) + 1).cast("int")))
    b64 = F.substring(F.translate(F.base64(F.unhex(s("b64"))), "+/=", "xyz"), F.lit(1), (pick("b64len", 24) + 20).cast("int"))
    digits = F.translate(F.substring(s("dig"), F.lit(1), (pick("diglen", 5) + 16).cast("int")), "abcdef", "012345")
    uuid = F.concat_ws("-", *[F.substring(s("uuid"), a, k) for a, k in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))])
    prose = one("prose", ("the report of ", "and then in ", "was seen at ", "le texte de la ", "der und die ", "que los de ", "it is of "))
    secret = one("sw", ("token", "secret", "password", "api_key", "API_KEY", "auth_token", "client_secret", "access_key", "signing_key", "TOKEN", "Secret"))
    other = one("ow", ("sha256", "md5", "checksum", "commit", "etag", "revision", "file hash", "digest"))
    assign = one("as", (' = "', ": '", "=", ": ", '="', " = "))
    kind = F.col("id") % 20
    number = pick("num", 9000).cast("string")
    cases = [  # value, before, label; the first eight kinds are real
        (hexes, F.concat(prose, secret, F.lit(' = "')), 1), (F.upper(hexes), F.concat(prose, secret, assign), 1), (b64, F.concat(prose, secret, assign), 1),
        (F.concat(F.lit("AKIA"), F.upper(F.substring(b64, 1, 16))), F.concat(prose, one("k", ("key ", "aws ", "", "id: "))), 1),
        (F.concat(one("p", ("ghp_", "gho_", "glpat-", "sk_live_", "xoxb-")), b64), prose, 1), (hexes, F.concat(prose, secret, assign), 1),
        (F.concat(F.lit("eyJ"), b64, F.lit("."), b64), F.concat(prose, F.lit("Authorization: Bearer ")), 1), (F.lit("-----BEGIN RSA PRIVATE KEY-----"), prose, 1),
        (hexes, F.concat(prose, other, assign), 0), (digits, prose, 0), (uuid, F.concat(prose, one("u", ("id ", "uuid: ", "request ", ""))), 0),
        (F.concat(F.lit("static/assets/image-"), number, F.lit("/index.html")), prose, 0), (F.concat(F.lit("mail"), number, F.lit(".example.com")), F.concat(prose, F.lit("info@")), 0),
        (F.concat(F.lit("your_token_here_"), number), F.concat(secret, assign), 0), (F.concat(F.lit("release-version-"), number, F.lit(".0.1")), prose, 0),
        (F.concat(F.lit("2024-01-01T00:00:00."), number), prose, 0), (F.concat(F.lit("test_user_config_"), number), F.concat(prose, secret, F.lit(" of ")), 0),
        (hexes, F.concat(F.lit("commit "), prose), 0), (digits, F.concat(prose, one("d", ("card ", "order ", "phone ", "invoice ", "isbn ", ""))), 0), (F.concat(F.lit("model.train-run-"), number, F.lit(".report.csv")), prose, 0),
    ]
    chosen = F.element_at(F.array(*[F.struct(v.alias("value"), b.alias("before"), F.lit(y).alias("label")) for v, b, y in cases]), (kind + 1).cast("int"))
    rows = spark.range(0, n, 1, 1).select("id", chosen.alias("c")).select("id", "c.*")
    return rows.withColumn("after", F.when(F.col("before").rlike("[\"']$"), F.substring("before", -1, 1)).otherwise(F.lit(" ")))


def grow(x: np.ndarray, y: np.ndarray, depth: int, rng: np.random.Generator):
    """A tree as nested tuples (feature, threshold, left, right), leaves as shares of label 1."""
    if depth == 0 or len(y) < 4 or y.min() == y.max():
        return float(y.mean()) if len(y) else 0.5
    best = (1e9, None, None)
    for f in rng.permutation(x.shape[1])[: int(np.sqrt(x.shape[1])) + 1]:
        values = np.unique(x[:, f])
        middles = (values[1:] + values[:-1]) / 2
        for t in middles[:: max(1, len(middles) // 24)]:
            left = x[:, f] <= t
            a, b = left.sum(), (~left).sum()
            impurity = sum(k * p * (1 - p) for k, p in ((a, y[left].mean()), (b, y[~left].mean())))
            if impurity < best[0]:
                best = (impurity, int(f), float(t))
    if best[1] is None:
        return float(y.mean())
    left = x[:, best[1]] <= best[2]
    return best[1], best[2], grow(x[left], y[left], depth - 1, rng), grow(x[~left], y[~left], depth - 1, rng)


@functools.cache
def _fitted(rows: tuple, n_trees: int, depth: int, seed: int) -> tuple:
    data = np.array(rows)
    x, y, rng = data[:, :-1], data[:, -1], np.random.default_rng(seed)
    trees = []
    for _ in range(n_trees):
        some = rng.integers(0, len(y), len(y))
        trees.append(grow(x[some], y[some], depth, rng))
    return tuple(trees)


def forest(spark: SparkSession, n_findings: int = N_FINDINGS, n_trees: int = N_TREES, depth: int = DEPTH, seed: int = SEED) -> tuple:
    """Trees fitted to ``n_findings`` labelled findings (that many rows come to the driver, no more)."""
    found = labelled_findings(spark, n_findings, seed)
    rows = found.select("id", let(features(F.col("value"), F.col("before"), F.col("after")), lambda f: F.array(*[f[k] for k in FEATURES])).alias("x"), "label").orderBy("id").collect()
    return _fitted(tuple((*r["x"], float(r["label"])) for r in rows), n_trees, depth, seed)


def score(trees: tuple, f: Column) -> Column:
    """Mean vote of the trees as one expression over the struct ``f``."""

    def tree(t):
        return F.lit(t) if isinstance(t, float) else F.when(f[FEATURES[t[0]]] <= t[1], tree(t[2])).otherwise(tree(t[3]))

    return functools.reduce(lambda a, b: a + b, map(tree, trees)) / F.lit(float(len(trees)))


def findings(text: Column, trees: tuple, threshold: float = THRESHOLD) -> Column:
    """Struct of ``gaps`` (text between candidates) and ``found``: value, start, end (code points, end exclusive), score, secret."""
    text = F.coalesce(text, F.lit(""))
    cut = F.struct(F.split(text, CANDIDATE).alias("gaps"), F.regexp_extract_all(text, F.lit(f"({CANDIDATE})"), 1).alias("values"))

    def judged(p):
        gaps, values = p["gaps"], p["values"]

        def one(v, k, at):
            before, after = F.right(F.get(gaps, k), F.lit(BEFORE)), F.left(F.get(gaps, k + 1), F.lit(AFTER))
            start = F.get(at, k) + F.length(F.get(gaps, k))
            vote = let(features(v, before, after), lambda f: score(trees, f))
            return F.struct(v.alias("value"), start.alias("start"), (start + F.length(v)).alias("end"), vote.alias("score"), (vote >= threshold).alias("secret"))

        lengths = F.transform(values, lambda v, k: (F.length(F.get(gaps, k)) + F.length(v)).cast("long"))
        return F.struct(gaps.alias("gaps"), let(starts(lengths), lambda at: F.transform(values, lambda v, k: one(v, k, at))).alias("found"))

    return let(cut, judged)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """doc_id and ``found`` (every candidate with its place, score and verdict) of every document."""
    trees = forest(docs.sparkSession, **how)
    return docs.select(F.col(id_col).alias("doc_id"), findings(F.col(text_col), trees)["found"].alias("found"))


def redact(docs: DataFrame, text_col: str = "text", **how) -> DataFrame:
    """``docs`` with every secret in ``text_col`` replaced by a mark; all other columns and rows stay."""
    trees = forest(docs.sparkSession, **how)
    clean = let(findings(F.col(text_col), trees), lambda p: F.concat(F.array_join(F.transform(p["found"], lambda x, k: F.concat(F.get(p["gaps"], k), F.when(x["secret"], F.lit(MASK)).otherwise(x["value"]))), ""), F.element_at(p["gaps"], -1)))
    return docs.withColumn(text_col, F.when(F.col(text_col).isNotNull(), clean))
