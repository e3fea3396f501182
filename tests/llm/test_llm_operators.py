import base64
import hashlib
import random
import re
from collections import Counter

import duckdb
import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from chainframe.llm import chat_format, decontaminate, host_quality, language_id, mixing, pii, queries, secret_scan, simhash, toxicity, warc
from chainframe.llm.common import even_join, n_words, parted_join, starts, words

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, "  \n\t ", "en", "s", 5), (3, "  \n\t ", "en", "s", 5), (None, "word " * 3, "fr", None, 15), (5, "x" * 70_000, "de", "t", 70_000), (6, "the and of it " * 12_000, "en", "t", 168_000)]


def odd(spark):
    """Nulls, blanks, repeated rows, long texts, and a column whose name clashes with inner names."""
    return spark.createDataFrame(ODD, DOCS).withColumn("key", F.lit("k")).withColumn("data", F.lit(1)).withColumn("host", F.lit("h"))


def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "conversations"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = queries.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    key = lambda r: tuple((x is None, str(x)) for x in r)
    want = con.sql(queries.ORACLE_SQL[name]).select(*[f'"{c}"' for c in cols]).fetchall()
    assert sorted(map(tuple, df.select(*cols).collect()), key=key) == sorted(want, key=key)


def test_every_operator_takes_odd_and_empty_tables(spark):
    bench = spark.createDataFrame([(1, "one two three four five six seven"), (2, None), (3, "")], "item_id long, text string")
    labels = spark.createDataFrame([(2, 0), (6, 1), (None, 1), (6, 0)], "doc_id long, toxic int")
    for docs, n in ((odd(spark), len(ODD)), (empty(spark), 0)):
        assert host_quality.judge(docs).count() == n
        assert mixing.mix_documents(docs).count() == n
        assert pii.digests(pii.find_spans(docs, n_examples=120)).count() == n
        assert toxicity.score(docs, labels).count() == n
        assert secret_scan.scan(docs, n_findings=200).count() == n
        assert simhash.near_duplicates(docs).count() == n
        assert language_id.identify(docs).count() == n
        assert decontaminate.contaminated(docs, bench).count() == 0
        assert decontaminate.clean(docs, bench).columns == docs.columns
        assert simhash.one_of_each(docs).columns == docs.columns
        assert secret_scan.redact(docs, n_findings=200).columns == docs.columns
    assert decontaminate.contaminated(odd(spark), bench.limit(0)).count() == 0
    assert toxicity.score(odd(spark), labels.limit(0)).count() == len(ODD)


def test_clashing_columns_stay(spark):
    names = ("identified", "leaks", "row", "kept_id", "kept_rows", "declared", "host", "ll", "size", "target", "taken", "key", "source_size")
    docs = odd(spark)
    for c in names:
        docs = docs.withColumn(c, F.lit(f"my {c}"))
    bench = spark.createDataFrame([(1, "one two three four five six seven")], "item_id long, text string")
    for out in (language_id.kept_only(docs), simhash.one_of_each(docs), decontaminate.clean(docs, bench), secret_scan.redact(docs, n_findings=200)):
        assert out.columns == docs.columns
        assert all(r[c] == f"my {c}" for r in out.collect() for c in names)
    mixed = mixing.mixed_texts(docs)
    assert mixed.columns == [*[c for c in docs.columns if c not in ("size", "source_size", "target", "taken")], "size", "source_size", "target", "taken"]
    assert all(r["key"] == "my key" and r["taken"] > 0 for r in mixed.collect())
    assert language_id.identify(docs).columns.count("identified") == 1
    assert host_quality.judge(docs).count() == mixing.mix_documents(docs).count() == len(ODD)


# --- words -----------------------------------------------------------------------------------------------------------


def test_words(spark):
    df = spark.createDataFrame([("a b c\x0bd  e\n",), (None,), ("",)], "t string")
    assert [r[0] for r in df.select(words(F.col("t"))).collect()] == [["a b", "c", "d", "e"], [], []]
    assert [r[0] for r in df.select(n_words(F.col("t"))).collect()] == [4, 0, 0]


def test_starts_of_pieces(spark):
    for n in (0, 1, 63, 64, 65, 200, 5000):
        lengths = [(7 * k) % 11 for k in range(n)]
        got = spark.createDataFrame([(lengths,)], "x array<long>").select(starts(F.col("x")).alias("s")).first()["s"]
        assert got == [sum(lengths[:k]) for k in range(n)][: len(lengths)]


# --- op1 -------------------------------------------------------------------------------------------------------------


def plain_spans(text):
    out = [(m.start(), m.end(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(m.start(), m.end(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub(r"[ -]", "", m.group())
        total = sum(int(c) if k % 2 == 0 else sum(map(int, str(2 * int(c)))) for k, c in enumerate(reversed(d)))
        if 12 <= len(d) <= 19 and total % 10 == 0:
            out.append((m.start(), m.end(), "card"))
    out += [(m.start(), m.end(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15]
    return sorted(out, key=lambda s: (s[0], pii.KINDS.index(s[2])))


@settings(max_examples=400, deadline=None)
@given(st.text(alphabet="ab@.-+_ 0123456789()é\n", max_size=60))
def test_base_spans_equal_the_patterns(text):
    assert pii.base_spans(text) == plain_spans(text)


def test_base_spans_of_long_runs_are_linear():
    assert pii.base_spans("1" * 200_000) == [] and pii.base_spans("a" * 200_000 + "@") == []
    assert pii.base_spans("9" * 5000 + ".1.1.1") == []


PII_RECALL, PII_PRECISION = 0.9, 0.9


def other_texts(n, seed):
    """Texts of another generator than the one that the network learns from: other words, names, hosts, numbers and sentences."""
    r = random.Random(seed)
    names, hosts, ends = ["marta", "john", "li", "petra", "omar", "anna", "kurt", "ines"], ["mailbox", "acme", "uni-x", "work", "post", "lab"], ["com", "org", "net", "de"]
    filler = "we met near the river and spoke about the plan for next week ; la lettre est sur la table ; das haus am see ist alt ; el tren llega a las ocho".split()
    d = lambda k: "".join(r.choices("0123456789", k=k))

    def email():
        at, dot = r.choice([(" (at) ", "."), ("(at)", "."), (" [at] ", " [dot] "), ("[at]", "."), (" at ", " dot "), (" (AT) ", "."), ("@", " . ")])
        return r.choice(names) + r.choice(["", "." + r.choice(names), d(2)]) + at + r.choice(hosts) + dot + r.choice(ends)

    def card():
        x = "4" + d(14)
        x += next(k for k in "0123456789" if pii.luhn(x + k))
        return r.choice([".", " - ", "/"]).join(x[k : k + 4] for k in range(0, 16, 4))

    make = {
        "email": email, "card": card, "ip": lambda: r.choice([" . ", "[.]", "(.)"]).join(str(r.randrange(256)) for _ in range(4)),
        "phone": lambda: r.choice([f"({d(3)}) {d(3)}-{d(4)}", f"({d(3)}) {d(3)} {d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"{d(3)}.{d(3)}.{d(4)}", f"0049 {d(3)} {d(7)}"]),
    }
    out = []
    for _ in range(n):
        text, spans = " ".join(r.choices(filler, k=r.randint(3, 25))), []
        for _ in range(r.randint(1, 3)):
            kind = r.choice(list(make))
            s, lead = make[kind](), r.choice([" ", ": ", " write to ", " call ", " see "])
            spans.append((len(text) + len(lead), len(text) + len(lead) + len(s), kind))
            text += lead + s + r.choice([" ", ", ", ". ", "\n"]) + " ".join(r.choices([*filler, f"{d(2)} km", f"{d(2)}:{d(2)}", f"20{d(2)}", f"{d(1)},{d(2)} euro"], k=r.randint(2, 20)))
        out.append((text, spans))
    return out


def test_network_adds_broken_up_spans_and_leaves_prose_alone(spark, sf):
    weights = pii.trained()
    f = pii.Finder(weights)
    tp = fn = fp = 0
    fresh = other_texts(400, 77)
    for (text, want), got in zip(fresh, f.added([t for t, _ in fresh]), strict=True):
        tp, fn, fp = tp + len(set(want) & set(got)), fn + len(set(want) - set(got)), fp + len(set(got) - set(want))
    print(f"recall {tp / (tp + fn):.3f} precision {tp / (tp + fp):.3f}")
    assert tp / (tp + fn) > PII_RECALL and tp / (tp + fp) > PII_PRECISION
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    found = pii.find_spans(docs).collect()
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in found:
        assert [(s["start"], s["end"], s["kind"]) for s in r["base"]] == plain_spans(text[r["doc_id"]])
    assert sum(len(r["added"]) for r in found) <= 0.02 * len(found)  # prose has none


def test_windows_are_merged_over_long_texts():
    f = pii.Finder(pii.trained())
    filler = "la casa de la mar y el sol " * 40
    text = filler + "(555) 010-0199 " + filler + "call (555) 010-0142 now " + filler
    got = f.added([text])[0]
    assert all(text[a:b].count("0") >= 3 and k == "phone" for a, b, k in got)
    assert f.find([text, "", "plain"])[1:] == [([], []), ([], [])]


# --- op2 -------------------------------------------------------------------------------------------------------------


def plain_alignment(item, window):
    best, above = (0, 0, 0), [(0, k) for k in range(len(window) + 1)]
    for x in item:
        row = [(0, 0)]
        for k, y in enumerate(window, 1):
            s, start = above[k - 1]
            step = max((s + (2 if x == y else -1), start if s else k - 1), (above[k][0] - 1, above[k][1]), (row[-1][0] - 1, row[-1][1]))
            row.append(step if step[0] > 0 else (0, k))
            if step[0] > best[0]:
                best = (step[0], step[1], k)
        above = row
    return best


@settings(max_examples=300, deadline=None)
@given(st.lists(st.integers(1, 5), max_size=14), st.lists(st.integers(0, 5), max_size=30))
def test_alignment_equals_the_plain_one(item, window):
    assert decontaminate.align(np.array(item, np.int64), np.array(window, np.int64)) == plain_alignment(item, window)


def test_decontamination_equals_brute_force(spark):
    r = random.Random(4)
    vocab = [f"w{k}" for k in range(300)]
    items = [(i, " ".join(r.choices(vocab, k=r.randint(8, 30)))) for i in range(12)]
    docs = []
    for i in range(120):
        w = r.choices(vocab, k=r.randint(0, 150))
        if i % 3 == 0:
            part = items[r.randrange(12)][1].split()
            for _ in range(r.choice([0, 1, 2, 4])):
                part[r.randrange(len(part))] = "edited"
            at = r.randrange(len(w) + 1)
            w[at:at] = part
        docs.append((i, " ".join(w).capitalize().replace(" ", ", ", 1)))
    want = set()
    for i, t in docs:
        for j, b in items:
            item = decontaminate.normal_words(b)
            w = decontaminate.normal_words(t)
            shared = {tuple(item[k : k + 3]) for k in range(len(item) - 2)} & {tuple(w[k : k + 3]) for k in range(len(w) - 2)}
            if shared and plain_alignment(item, w)[0] / (2 * len(item)) >= 0.5:
                want.add((i, j))
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    found = decontaminate.contaminated(d, b).collect()
    assert {(r["doc_id"], r["item_id"]) for r in found} == want
    assert {r["doc_id"] for r in decontaminate.clean(d, b).collect()} == {i for i, _ in docs} - {i for i, _ in want}
    for m in found:
        w = decontaminate.normal_words(dict(docs)[m["doc_id"]])
        assert set(w[m["first_word"] : m["last_word"]]) & set(decontaminate.normal_words(dict(items)[m["item_id"]]))


def test_passages_of_many_documents_are_found(spark):
    words = [f"q{k}" for k in range(20)]
    whole, part = " ".join(words), " ".join(words[:11])  # 11 of 20 words: 22 of 40
    docs = [(i, f"lead{i} {whole if i < 30 else part} tail{i}") for i in range(130)] + [(200 + i, f"other{i} words q3 q4") for i in range(20)]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame([(1, whole)], "item_id long, text string")
    found = {r["doc_id"]: r["score"] for r in decontaminate.contaminated(d, b).collect()}
    assert found == {i: 1.0 if i < 30 else 0.55 for i in range(130)}
    assert sorted(r["doc_id"] for r in decontaminate.clean(d, b).collect()) == list(range(200, 220))


def test_blocks_of_items_give_the_same(spark, monkeypatch):
    items = [(i, f"alpha{i} beta gamma{i} delta epsilon{i} zeta") for i in range(6)]
    d = spark.createDataFrame([(i, "lead " + t + " tail") for i, t in items], "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    rows = lambda: sorted((r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(d, b).collect())
    whole = rows()
    d = d.withColumn("leaks", F.lit("mine")).withColumn("found_id", F.lit(7))
    left = lambda: sorted((r["doc_id"], r["leaks"], r["found_id"]) for r in decontaminate.clean(d.union(d.limit(0)).unionByName(spark.createDataFrame([(50, "none of it", "mine", 7)], d.schema)), b).collect())
    assert left() == [(50, "mine", 7)]
    monkeypatch.setattr(decontaminate, "BLOCK_CHARS", 60)
    assert decontaminate.n_blocks(b) > 2
    assert rows() == whole and len(whole) >= 6 and left() == [(50, "mine", 7)]


# --- op3 -------------------------------------------------------------------------------------------------------------


def test_rule_metrics_equal_brute_force(spark):
    r = random.Random(1)
    texts = ["".join(r.choices(["a ", "b ", "c\n", "d# ", "é ", "\n", "x|y "], k=r.randint(0, 80))) for _ in range(80)]
    df = spark.createDataFrame([(i, t, None if i % 9 == 0 else f"h{i % 3}") for i, t in enumerate(texts)], "doc_id long, text string, source string")
    for row in host_quality.metrics(df).collect():
        t = texts[row["doc_id"]]
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        tri = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        cover = {p for k in range(len(w) - 2) if tri[tuple(w[k : k + 3])] > 1 for p in (k, k + 1, k + 2)}
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        assert (row["n_words"], row["word_chars"], row["n_symbols"], row["n_dup_lines"], row["n_repeat_words"]) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(cover))


def test_bad_host_is_rejected_and_good_one_kept(spark):
    good = " ".join(f"word{k}" for k in range(80))
    rows = [(i, "short text" if i < 90 else good, "bad") for i in range(100)] + [(200 + i, good, "good") for i in range(100)] + [(400, good, "new")]
    kept = {r["doc_id"]: r["kept"] for r in host_quality.judge(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert not kept[95] and kept[250] and kept[400]


# --- op4 -------------------------------------------------------------------------------------------------------------


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, last = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(last[j - 1] + (x != y), last[j] + 1, row[j - 1] + 1))
    return row[-1]


def test_automaton_equals_edit_distance():
    terms = {t: 1.0 for t in ("idiot", "moron", "trash", "scum", "loser", "closet")}
    a = toxicity.Automaton(terms)
    r = random.Random(2)
    pool = [*terms, "idoit", "idot", "xidiot", "idiots", "losers", "loset", "scums", "tras", "", "trashh"]
    pool += ["".join(r.choices("idotmrnslec", k=r.randint(1, 7))) for _ in range(3000)]
    for w in pool:
        near = [(distance(w, t), t) for t in terms if distance(w, t) <= (1 if len(t) >= toxicity.FUZZY_FROM else 0)]
        got = a.find(w)
        assert (got is None) == (not near) and (got is None or (got[1], got[0]) in near and got[1] == min(near)[0])


def test_quotation_scores_below_abuse():
    s = toxicity.Scanner({t: 1.0 for t in toxicity.TERMS})
    w = toxicity.BUILT_IN
    score = lambda t: float(w[0] + np.array(s.figures(t)) @ w[1:])
    abuse, quote, clean = score("you are an idiot and a loser !"), score('the word "idiot" was called a slur , the term quoted here'), score("a fine day in the park")
    assert abuse > quote > clean - 1e-9 and abuse > 0 > clean
    assert s.figures("such an 1d1ot")[0] > 0


def test_held_out_accuracy_and_no_peeking(spark):
    r = random.Random(3)
    filler = [f"filler{k}" for k in range(200)]
    rows, labels = [], []
    for i in range(600):
        w = r.choices(filler, k=40)
        toxic = int(i % 4 == 0)
        if toxic:
            w[r.randrange(40)] = r.choice(["idiot", "zorgle", "blarfen"])  # two words that only labels can teach
        rows.append((i, " ".join(w)))
        labels.append((i, toxic))
    docs, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    out = toxicity.score(docs, lab).join(lab, "doc_id").where("held_out").collect()
    assert len(out) > 60 and sum(x["predicted"] == x["toxic"] for x in out) / len(out) >= 0.95
    flipped = lab.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert toxicity.fit(docs, lab)[1].tolist() == toxicity.fit(docs, flipped)[1].tolist()


def test_score_equals_a_plain_version(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    terms, w = toxicity.fit(docs, labels)
    s = toxicity.Scanner(terms)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in toxicity.score(docs, labels).collect():
        p = 1 / (1 + np.exp(-(w[0] + np.array(s.figures(texts[r["doc_id"]])) @ w[1:])))
        assert abs(r["score"] - p) < 2e-6 and r["predicted"] == int(r["score"] >= 0.5)


# --- op5 -------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("per_range", [100_000, 2])
def test_mix_meets_targets(spark, monkeypatch, per_range):
    monkeypatch.setattr(mixing, "SOURCES_PER_RANGE", per_range)
    r = random.Random(5)
    rows = [(i, " ".join(["w"] * r.randint(0, 30)), r.choice(["a", "b", "c", "d", None])) for i in range(3000)]
    out = mixing.mix_documents(spark.createDataFrame(rows, "doc_id long, text string, source string"), rows_per_range=50).collect()
    sizes = {s: sum(len(t.split()) for _, t, x in rows if x == s) for s in ("a", "b", "c", "d", None)}
    open_, total, target = dict(zip(sizes, (3, 1, 2, 3, 1), strict=True)), 1.5 * sum(sizes.values()), {}
    while open_:
        level = (total - sum(target.values())) / sum(open_.values())
        over = [s for s, w in open_.items() if level * w > 2 * sizes[s]]
        for s in over or list(open_):
            target[s] = 2.0 * sizes[s] if over else level * open_[s]
            del open_[s]
    for s in sizes:
        own = [x for x in out if x["source"] == s]
        assert abs(own[0]["target"] - target[s]) < 1e-6 and abs(sum(x["taken"] for x in own) - target[s]) <= 1
        assert all(0 <= x["taken"] <= 2 * x["size"] and x["source_size"] == sizes[s] for x in own)


# --- op6 -------------------------------------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    r = random.Random(6)
    bits = ["<|im_end|>", "<|im_start|>", "<|im_sep|>", "<|nl|>", "<", "|", "\\", "\\|", "<\\|", "\n", "a", "é", "", "<|"]
    rows = [(c, t, r.choice(["user", "assistant", "assistant", "sys\ntem<|x", ""]), "".join(r.choices(bits, k=r.randint(0, 7)))) for c in range(150) for t in range(r.randint(1, 6))]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    for row in chat_format.format_conversations(df).withColumn("back", chat_format.read_back(F.col("formatted"))).collect():
        want = [(x, t) for c, _, x, t in rows if c == row["conv_id"]]
        assert [(b["role"], b["text"]) for b in row["back"]] == want
        assert sum(x["length"] for x in row["runs"]) == len(row["formatted"])
        at, masked = 0, []
        for run in row["runs"]:
            if run["trained"]:
                masked.append(row["formatted"][at : at + run["length"]])
            at += run["length"]
        undo = lambda s: s.replace("<\\|", "<|").replace("\\\\", "\\")
        assert [undo(m) for m in masked] == [t for x, t in want if x == "assistant"]
    formatted = chat_format.format_conversations(df)
    for row in chat_format.digests(formatted).collect():
        said = "".join(t for c, _, x, t in rows if c == row["conv_id"] and x == "assistant")
        assert (row["loss_chars"], row["loss_sha256"]) == (len(said), hashlib.sha256(said.encode()).hexdigest())
    unmasked = formatted.withColumn("runs", F.transform("runs", lambda r: r.withField("trained", F.lit(False))))
    assert all(r["loss_chars"] == 0 for r in chat_format.digests(unmasked).collect())  # the figures come from the mask
    long = spark.createDataFrame([(1, k, ("user", "assistant")[k % 2], f"é<|{k}" * (k % 5)) for k in range(400)], df.schema)
    assert chat_format.digests(chat_format.format_conversations(long)).first()["loss_sha256"] == hashlib.sha256("".join(f"é<|{k}" * (k % 5) for k in range(1, 400, 2)).encode()).hexdigest()
    merged = chat_format.format_conversations(spark.createDataFrame([(1, 0, "user", "a"), (1, 1, "user", "b")], df.schema)).first()["formatted"]
    assert merged == "<|im_start|>user\na<|im_sep|>b<|im_end|>\n"


# --- op7 -------------------------------------------------------------------------------------------------------------


def test_forest_on_fresh_findings(spark):
    trees = secret_scan.forest(spark)
    fresh = secret_scan.labelled_findings(spark, 800, seed=99)
    judged = fresh.select("label", secret_scan.let(secret_scan.features(F.col("value"), F.col("before"), F.col("after")), lambda f: secret_scan.score(trees, f)).alias("p")).collect()
    assert sum((r["p"] >= 0.5) == bool(r["label"]) for r in judged) / len(judged) >= 0.95


def plain_features(c, before, after):
    n, yes = float(len(c)), lambda x: 1.0 if x else 0.0
    share = lambda p: len(re.findall(p, c)) / n
    kinds = "".join("a" if "a" <= x <= "z" else "A" if "A" <= x <= "Z" else "0" if "0" <= x <= "9" else "-" if x in "_+/.-=" else x for x in c)
    named = len(re.sub("|".join(secret_scan.NAME_WORDS), "", c.lower()))
    has = lambda words, t: yes(any(w in t.lower() for w in words))
    values = {
        "length": n, "digits": share("[0-9]"), "uppers": share("[A-Z]"), "lowers": share("[a-z]"), "others": share("[^A-Za-z0-9]"), "transitions": sum(a != b for a, b in zip(kinds, kinds[1:], strict=False)) / n,
        "distinct": float(len(set(c))), "hex": yes(re.fullmatch("[0-9a-f]+|[0-9A-F]+", c)), "coverage": (n - named) / n, "slashes": float(c.count("/")), "dots": float(c.count(".")),
        "extension": yes(re.search(r"(?i)\.(png|jpg|gif|html?|js|css|py|txt|json|xml|gz|zip|pdf|csv|md)$", c)), "uuid": yes(re.fullmatch("(?i)[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}", c)),
        "prefix": yes(c.startswith(secret_scan.PREFIXES)), "secret_word": has(secret_scan.SECRET_WORDS, before), "other_word": has(secret_scan.OTHER_WORDS, before),
        "assigned": yes(re.search(r"[=:]\s*[\"'`]?$", before)), "quoted": yes(before[-1:] in "\"'`" and before and after[:1] in "\"'`" and after),
    }
    return values


def plain_vote(trees, x):
    def leaf(t):
        while not isinstance(t, float):
            t = t[2] if x[secret_scan.FEATURES[t[0]]] <= t[1] else t[3]
        return t

    return sum(map(leaf, trees)) / len(trees)


def test_secret_scan_equals_a_plain_version(spark, sf):
    trees = secret_scan.forest(spark)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    n = 0
    for r in secret_scan.scan(docs).collect():
        t = texts[r["doc_id"]]
        want, last = [], 0
        places = [(m.start(), m.end()) for m in re.finditer(secret_scan.CANDIDATE, t)]
        for k, (a, b) in enumerate(places):
            after = t[b : places[k + 1][0] if k + 1 < len(places) else len(t)][: secret_scan.AFTER]
            vote = plain_vote(trees, plain_features(t[a:b], t[last:a][-secret_scan.BEFORE :], after))
            want.append((a, b, round(vote, 9), vote >= secret_scan.THRESHOLD))
            last = b
        assert [(f["start"], f["end"], round(f["score"], 9), f["secret"]) for f in r["found"]] == want
        n += len(want)
    assert n > 10


@pytest.mark.parametrize("size", [2000, 8000])
def test_many_findings_in_one_text_stay_linear(spark, size):
    key = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"
    text = f'x token = "{key}" y\n' * (size // 2)
    found = secret_scan.scan(spark.createDataFrame([(1, text)], "doc_id long, text string"), n_findings=400).first()["found"]
    assert len(found) == size // 2 and all(text[f["start"] : f["end"]] == key for f in found[:: size // 20])


def test_redaction_keeps_everything_else(spark):
    key = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"
    text = f'start token = "{key}" and card 4111111111111111 middle\npath static/assets/image-12/index.html end\n\n'
    df = spark.createDataFrame([(1, text), (2, "plain words only"), (3, key), (4, None)], "doc_id long, text string")
    out = {r["doc_id"]: r["text"] for r in secret_scan.redact(df).collect()}
    assert out[1] == text.replace(key, secret_scan.MASK) and out[2] == "plain words only" and out[4] is None
    for r in secret_scan.scan(df).collect():
        t = {1: text, 2: "plain words only", 3: key, 4: ""}[r["doc_id"]]
        assert all(t[f["start"] : f["end"]] == f["value"] for f in r["found"])


# --- op8 -------------------------------------------------------------------------------------------------------------


def test_archives_give_payloads_back(spark, tmp_path):
    nasty = ["a\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\n\r\n", "", None, "é" * 1000, "same", "same", "same", "\r\n", "z" * 200_000]
    pages = spark.createDataFrame([(i, f"http://h/{i}\r\nx", t) for i, t in enumerate(nasty)] + [(6, "http://h/6", "same"), (None, None, "lone")], "page_id long, url string, html string").withColumn("digest", F.lit("clash"))
    path = str(tmp_path / "warc")
    warc.write_archives(pages, path, records_per_file=7)
    rows = warc.assemble(warc.read_records(spark, path)).collect()
    assert len(rows) == 11
    for r in rows:
        i, a = r["metadata"]["page_id"], r["answer"]
        want = ("lone" if i is None else nasty[i] or "").encode()
        assert a["payload_bytes"] == len(want) and a["payload_digest"] == base64.b32encode(hashlib.sha1(want).digest()).decode() == a["declared_digest"]
        assert a["kind"] == "revisit" or bytes(a["payload"]) == want
        assert r["request"]["record_id"] != r["metadata"]["record_id"]
    flat = sorted(((r["page_id"] if r["page_id"] is not None else -1, r["record_type"], r["refers_to"]) for r in warc.captures(warc.assemble(warc.read_records(spark, path, False))).collect()), key=str)
    assert flat.count((6, "response", None)) == 2 and (4, "revisit", 6) in flat and (5, "revisit", 6) in flat and (1, "revisit", 2) in flat and (2, "response", None) in flat
    assert warc.captures(warc.archive_and_read(pages.limit(0))).count() == 0


# --- op9 -------------------------------------------------------------------------------------------------------------


def test_language_evidence(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = language_id.identify(docs).collect()
    told = [r for r in out if r["identified"]["kept"]]
    assert len(told) >= 0.97 * len(out) and sum(r["identified"]["language"] == r["lang"] for r in told) >= 0.98 * len(told)
    # texts decide against a wrong declaration; hosts decide for short texts; digits are undetermined
    long = {r["lang"]: r["text"] for r in docs.where("length(text) > 800 and length(text) < 4000 and text not like '%###%'").collect()}
    extra = spark.createDataFrame([(9001, long["fr"], "en", "src1", 1), (9002, "12 34 !!", "en", "src1", 1), (9003, "жзи привет мир " * 40, None, None, 1)], DOCS)
    got = {r["doc_id"]: r["identified"] for r in language_id.identify(docs.unionByName(extra)).where("doc_id > 9000").collect()}
    assert got[9001]["language"] == "fr" and not got[9002]["kept"] and not got[9003]["kept"]


def test_identification_equals_a_plain_version(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    langs, model = language_id.fit(docs.select("text", F.col("lang").alias("declared")))
    rows, n = docs.collect(), len(langs)
    ll = {}
    for r in rows:
        at = language_id.trigram_buckets(r["text"])
        ll[r["doc_id"]] = None if not len(at) else np.round(model[at].sum(0, dtype=np.float64) * (min(len(at), language_id.EFFECTIVE_TRIGRAMS) / len(at)), 6)
    counts = {}
    for r in rows:
        x = counts.setdefault(r["source"], np.zeros(n))
        if ll[r["doc_id"]] is not None:
            x[int(ll[r["doc_id"]].argmax())] += 1
    total = sum(counts.values())
    smooth = lambda own, above: (own + language_id.SMOOTHING * above) / (own.sum() + language_id.SMOOTHING)
    suffix = smooth(total, (total + 1) / (total.sum() + n))  # no addresses here: one suffix
    wrong = np.log((1 - language_id.DECLARED_RIGHT) / (n - 1))
    got = {r["doc_id"]: r["identified"] for r in language_id.identify(docs).collect()}
    for r in rows:
        if ll[r["doc_id"]] is None:
            assert not got[r["doc_id"]]["kept"]
            continue
        told = np.array([0.0 if r["lang"] not in langs else np.log(language_id.DECLARED_RIGHT) if r["lang"] == x else wrong for x in langs])
        logs = np.r_[ll[r["doc_id"]] + np.log(smooth(counts[r["source"]], suffix)) + np.log(1 - language_id.UNDETERMINED_PRIOR) + told, np.log(language_id.UNDETERMINED_PRIOR / n)]
        p = np.exp(logs - logs.max())
        assert got[r["doc_id"]]["language"] == [*langs, "und"][int(logs.argmax())] and abs(got[r["doc_id"]]["confidence"] - p.max() / p.sum()) < 1e-4


def test_host_priors_are_smoothed_by_level(spark):
    rows = [("x", "a", 0)] * 90 + [("x", "b", 1)] * 10 + [("y", "c", 1)] * 50
    p = {(r["of_suffix"], r["of_host"]): np.exp(r["log_prior"]) for r in language_id.priors(spark.createDataFrame(rows, "suffix string, host string, text_best int"), 2).collect()}
    all_ = (np.array([90, 60]) + 1) / 152
    x = (np.array([90, 10]) + 20 * all_) / 120
    assert np.allclose(p["x", "b"], (np.array([0, 10]) + 20 * x) / 30, atol=1e-9)


def test_pages_use_markup_and_suffix(spark, sf):
    pages = spark.createDataFrame([(1, "http://u:p@A.Example.FR:80/x?y", "<!doctype html><HTML class=a LANG='fr-CA'><p>le mot</p>"), (2, "http://10.0.0.1/", "<html><p>x</p>"), (3, None, None)], "page_id long, url string, html string")
    got = {r["page_id"]: (r["page_lang"], r["page_host"], r["page_suffix"]) for r in language_id.page_evidence(pages).collect()}
    assert got == {1: ("fr", "a.example.fr", "fr"), 2: (None, "10.0.0.1", None), 3: (None, None, None)}
    text = {"en": "the cat and the dog of this house", "fr": "le chat et le chien de cette maison"}
    rows = [(k, f"http://h{k % 7}.{'com' if k % 2 else 'fr'}/{k}", f"<html lang={'en' if k % 2 else 'fr'}>{text['en' if k % 2 else 'fr']} {k}") for k in range(80)]
    rows += [(900, "http://new.fr/", "<html>c"), (901, "http://new.com/", "<html>c")]  # the suffix alone tells
    out = {r["page_id"]: r["identified"] for r in language_id.identify_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert out[900]["language"] == "fr" and out[901]["language"] == "en" and len(out) == 82
    assert queries.QUERIES["op9_language_id_pages"](spark, sf).where("kept").count() >= 48


# --- op10 ------------------------------------------------------------------------------------------------------------


def test_fingerprint_equals_plain_version(spark):
    texts = ["", None, "One", "one TWO", "The cat sat on the mat and The CAT sat", "é É x y z " * 30]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in simhash.near_duplicates(df).collect():
        t = (texts[r["doc_id"]] or "").translate({c: chr(c + 32) for c in range(65, 91)})
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        sh = [" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))] if w else []
        h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
        want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
        assert r["fingerprint"] == f"{want:016x}"


@pytest.mark.parametrize(("limit", "n_blocks"), [(48, None), (2, None), (48, 6), (2, 8)])
def test_links_and_components_equal_brute_force(spark, limit, n_blocks):
    r = random.Random(8)
    fps = {0}
    for _ in range(60):
        x = r.getrandbits(64)
        fps.add(x)
        for _ in range(r.randint(0, 6)):  # chains of near ones
            x ^= 1 << r.randrange(64)
            if r.random() < 0.5:
                x ^= 1 << r.randrange(64)
            fps.add(x)
    fps |= {1 << k for k in range(64)}  # a crowd around zero
    fps = sorted(fps)
    parent = {x: x for x in fps}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    near = {(a, b) for i, a in enumerate(fps) for b in fps[i + 1 :] if (a ^ b).bit_count() <= 2}
    for a, b in near:
        parent[max(root(a), root(b))] = min(root(a), root(b))
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    df = spark.createDataFrame([(signed(x),) for x in fps], "fp long")
    got = simhash.links(df, cell_limit=limit, n_blocks=n_blocks)
    pairs = {frozenset((r["a"] % (1 << 64), r["b"] % (1 << 64))) for r in got.collect()}
    assert pairs <= {frozenset(p) for p in near}
    if limit == 48 and len(near) < 1500:
        assert len(pairs) > 0
    found = {r["node"] % (1 << 64): r["root"] % (1 << 64) for r in simhash.components(got).collect()}
    groups = lambda f: sorted(sorted(x for x in fps if f(x) == g) for g in {f(x) for x in fps})
    assert groups(lambda x: found.get(x, x)) == groups(root)


def test_cells_get_finer_with_the_table():
    m = [simhash.blocks_for(n, 2) for n in (0, 10**6, 10**8, 10**9, 10**10, 10**11, 10**12)]
    assert m[:2] == [4, 4] and m == sorted(m) and m[-1] <= 10


def test_manhattan_is_a_lower_bound(spark):
    r = random.Random(9)
    rows = [(r.getrandbits(63) - (1 << 62), r.getrandbits(63) - (1 << 62)) for _ in range(500)]
    df = spark.createDataFrame(rows, "a long, b long").select("a", "b", simhash.manhattan(simhash.embedding(F.col("a")), simhash.embedding(F.col("b"))).alias("m"))
    for x in df.collect():
        a, b = x["a"] % (1 << 64), x["b"] % (1 << 64)
        seg = lambda v: [(v >> (2 * k) & 3).bit_count() for k in range(32)]
        assert x["m"] == sum(abs(p - q) for p, q in zip(seg(a), seg(b), strict=True)) <= (a ^ b).bit_count()


def test_long_chain_of_links(spark):
    e = spark.createDataFrame([(k, k + 1) for k in range(200)] + [(900, 901)], "a long, b long")
    roots = {r["node"]: r["root"] for r in simhash.components(e).collect()}
    assert all(roots[k] == 0 for k in range(201)) and roots[901] == 900


def test_hubs_are_split_in_joins(spark):
    star = spark.createDataFrame([(7, k) for k in range(100, 900)] + [(k, 5000) for k in range(100, 900, 3)] + [(8, 9)], "a long, b long")
    roots = {r["node"]: r["root"] for r in simhash.components(star).collect()}
    assert len(roots) == 804 and all(roots[k] == (8 if k in (8, 9) else 7) for k in roots)
    many = spark.createDataFrame([(1, k) for k in range(900)] + [(2, k) for k in range(5)] + [(None, 1)], "key int, v int")
    few = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "key int, w string")
    joined = even_join(many, few, ["key"], 905, F.col("v"))
    assert sorted((r["key"], r["v"], r["w"]) for r in joined.collect()) == [(1, k, "a") for k in range(900)] + [(2, k, "b") for k in range(5)]
    assert joined.columns == ["key", "v", "w"]


def similar_by_brute_force(docs):
    """Smallest id of each group of documents that links of 0.8 join (sets of five-word shingles)."""
    sets = [{tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for w in docs]
    group = list(range(len(docs)))

    def root(x):
        while group[x] != x:
            x = group[x]
        return x

    links = [(i, j) for i in range(len(docs)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    for i, j in links:
        a, b = root(i), root(j)
        group[max(a, b)] = min(a, b)
    return sorted({root(x) for x in range(len(docs))}), len(links)


def shapes():
    r = random.Random(12)
    stream = [f"c{k}" for k in range(3000)]
    chain = [stream[11 * k : 11 * k + 200] for k in range(60)]  # neighbours 0.885 alike, the rest below
    base = [f"s{k}" for k in range(300)]
    star = [base] + [base[: 10 * k] + [f"n{k}x{j}" for j in range(24)] + base[10 * k + 24 :] for k in range(1, 27)]  # all like the centre, few like each other
    clique = []
    for k in range(60):
        w = [f"q{j}" for j in range(200)]
        w[r.randrange(200)] = f"edit{k}"
        clique.append(w)
    lone = [[f"l{k}w{j}" for j in range(120)] for k in range(20)]
    short = [["a", "b"], ["a", "b"], ["a"], [], []]
    return {"chain": chain, "star": star, "clique": clique, "all": chain + star + clique + lone + short}


@pytest.mark.parametrize("shape", ["chain", "star", "clique", "all"])
def test_no_link_is_lost_in(spark, shape):
    docs = shapes()[shape]
    random.Random(13).shuffle(docs)
    want, n_links = similar_by_brute_force(docs)
    df = spark.createDataFrame([(i, " ".join(w), f"x{i}", 1) for i, w in enumerate(docs)], "doc_id long, text string, kept_id string, row int")
    kept = simhash.one_of_each(df).collect()
    assert sorted(x["doc_id"] for x in kept) == want and n_links > len(docs) // 3
    assert all(x["kept_id"] == f"x{x['doc_id']}" and x["row"] == 1 for x in kept)


def test_one_of_each_group(spark):
    r = random.Random(10)
    base = [[f"w{r.randrange(5000)}" for _ in range(120)] for _ in range(30)]
    rows = []
    for g, w in enumerate(base):
        rows.append((g * 100, " ".join(w)))
        if g % 2 == 0:
            rows += [(g * 100 + k, " ".join(w)) for k in (1, 2)]  # exact copies
            for k in (3, 4, 5):
                near = list(w)
                near[r.randrange(120)] = "edit"
                rows.append((g * 100 + k, " ".join(near)))
    rows.append(rows[0])  # a repeated row
    kept = [x["doc_id"] for x in simhash.one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()]
    assert sorted(kept) == [g * 100 for g in range(30)]


@pytest.mark.parametrize("limit", [48, 2, 1000])
def test_pairs_that_their_hub_does_not_link_are_found(spark, monkeypatch, limit):
    r = random.Random(11)
    fresh = (f"u{k}" for k in range(10**9))
    passage = [f"p{k}" for k in range(880)]
    docs = []
    for g in range(40):  # a family just below the similarity, and in it pairs above it
        own = [next(fresh) for _ in range(124)]
        docs += [passage + own, passage + own[:30] + [next(fresh) for _ in range(94)]]
    r.shuffle(docs)
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in docs]
    near = [(i, j) for i in range(80) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    assert len(near) == 40
    monkeypatch.setattr(simhash, "PLACE_LIMIT", limit)
    monkeypatch.setattr(simhash, "BLOCK_CLASSES", 16)
    kept = [x["doc_id"] for x in simhash.one_of_each(spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(docs)], "doc_id long, text string")).collect()]
    assert sorted(kept) == sorted(set(range(80)) - {i for i, _ in near})


def test_few_links_are_joined_in_two_writes(spark, monkeypatch):
    r = random.Random(3)
    pairs, kept, written = [(r.randrange(3000), r.randrange(3000)) for _ in range(1500)], [], simhash.written
    monkeypatch.setattr(simhash, "written", lambda df, name: kept.append(name) or written(df, name))
    e = spark.createDataFrame(pairs, "a long, b long").repartition(5).select(F.lpad("a", 5, "0").cast("binary").alias("a"), F.lpad("b", 5, "0").cast("binary").alias("b"))
    rows = lambda: {(bytes(x), bytes(y)) for x, y in simhash.components(e).collect()}
    few = rows()
    assert len(kept) == 2  # steps over all tasks write many tables, and each costs the driver a plan
    monkeypatch.setattr(simhash, "ONE_TASK", 10)
    monkeypatch.setattr(simhash, "HELD_NODES", 100)
    assert rows() == few and len(few) == len({x for p in pairs for x in p if p[0] != p[1]})


def test_keys_of_known_size_are_dealt_in_parts(spark):
    many = spark.createDataFrame([(1, k, 900) for k in range(900)] + [(2, k, 5) for k in range(5)] + [(None, 1, 1), (4, 0, None)], "key int, v int, met long")
    few = spark.createDataFrame([(1, "a", 900), (2, "b", 5), (3, "c", 7), (4, "d", None)], "key int, w string, met long")
    joined = parted_join(many, few, ["key"], "met", F.col("v"))
    assert sorted((r["key"], r["v"], r["w"]) for r in joined.collect()) == [(1, k, "a") for k in range(900)] + [(2, k, "b") for k in range(5)] + [(4, 0, "d")]
    assert joined.columns == ["key", "v", "met", "w"]


def test_near_duplicates_ask_for_few_tables_of_heavy_keys(spark, monkeypatch):
    from chainframe.llm import common

    kept, written = [], common.written
    for module in (common, simhash):
        monkeypatch.setattr(module, "written", lambda df, name: kept.append(name) or written(df, name))
    docs = shapes()["all"]
    got = simhash.one_of_each(spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(docs)], "doc_id long, text string"))
    assert sorted(x["doc_id"] for x in got.collect()) == similar_by_brute_force(docs)[0]
    assert kept.count("heavy_keys") == 2 and len(kept) <= 26  # each written table costs the driver a plan
