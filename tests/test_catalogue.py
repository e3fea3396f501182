"""Every query with SQL, against DuckDB, on the smallest tables."""

import duckdb
import pytest

from chainframe import catalogue

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Chains in all forms are compared with each other in test_models; here with SQL in these styles only, to keep the time of the tests down.
CHECKED = sorted(n for n in catalogue.oracle_sql() if "_fit_" not in n or n.endswith(("_dataflow", "_superblock", "_gram")))


@pytest.fixture(scope="module")
def db(sf):
    con = duckdb.connect()
    con.sql("set timezone = 'UTC'")
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, sf, db, name):
    df = catalogue.queries()[name](spark, sf)
    cols = sorted(df.columns)
    key = lambda r: tuple((x is None, str(x)) for x in r)
    rel = db.sql(catalogue.oracle_sql()[name])
    assert sorted(rel.columns) == cols
    got = sorted((tuple(r) for r in df.select(*cols).collect()), key=key)
    want = sorted((tuple(r) for r in rel.select(*[f'"{c}"' for c in cols]).fetchall()), key=key)
    assert got == want


def test_flagship(spark, sf):
    assert catalogue.flagship(spark, sf).count() == 10


@pytest.mark.parametrize("last", [[0.5] * 9, None, [0.5] * 9 + [float("nan")]])
def test_blowup_reads_the_vectors_it_counts(spark, tmp_path, last):
    def made(vectors, folder):
        spark.createDataFrame(list(enumerate(vectors)), "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/{folder}/embeddings.parquet")
        return {r["style"]: r["made"] for r in catalogue.queries()["measure_blowup"](spark, f"{tmp_path}/{folder}").collect()}

    assert made([[0.5] * 64] * 30, "sound")["pullgraph"] == 30 * 5 * 110
    with pytest.raises(Exception, match="embedding is null, too short or not finite"):  # a bare count reads no vector and sees nothing
        made([[0.5] * 64] * 30 + [last], "broken")


PAGES = [  # html, code lines of markup, style and script, counted by hand
    (None, (0, 0, 0)),
    (" \t\r\n\n", (0, 0, 0)),
    ("<p>a\r\n\r\nb\rc</p>", (3, 0, 0)),
    ("<p>\n<!-- a\nb\n-->\n<!--> c", (2, 0, 0)),
    ('<a title="<!--"\n>b</a>\n<!-- never closed\n</p>', (2, 0, 0)),
    ("<title><!-- text\n</title>\n-->", (3, 0, 0)),
    ("<STYLE>\np{margin:0} /* a\nb */\nq{}\n/* c */\n</style >\n<style>i{}</style><style>b{}</style>", (3, 3, 0)),
    ('<script>\n// a\nvar t = "</p> // b"; /* c\n\nd */\n\nf(`\n// text\n`);\n</script>', (2, 0, 4)),
    ("<script src='>'>'/*'\n/*'*/\n", (1, 0, 1)),
    ("<scripts>\n// text\n<script", (3, 0, 0)),
    ("<a " + 'b="c" ' * 100_000 + ">\n<script>'" + r"\'" * 100_000 + "';\n</script>", (3, 0, 1)),
]


def test_code_lines_are_those_of_the_pages(spark, tmp_path):
    spark.createDataFrame([(k, html) for k, (html, _) in enumerate(PAGES)], "page_id long, html string").coalesce(1).write.parquet(f"{tmp_path}/pages.parquet")
    want = [(k, *lines) for k, (_, lines) in enumerate(PAGES)]
    cols = ["page_id", "markup", "style", "script"]
    assert sorted(map(tuple, catalogue.queries()["measure_loc"](spark, str(tmp_path)).select(*cols).collect())) == want
    con = duckdb.connect()
    con.sql(f"create view pages as select * from '{tmp_path}/pages.parquet/*.parquet'")
    assert sorted(con.sql(catalogue.oracle_sql()["measure_loc"]).select(*cols).fetchall()) == want


SCRIPTS = [  # content of a script element, its code lines, counted by hand
    ("\nvar a = s.replace(/\\/*$/, '');\nf(a);\n", 2),  # "/*" inside a regular expression begins no comment
    ("\nreturn /[/*`]/g\n// text\n/* text */\n", 1),
    ("\nf([\n// it\n/`/,\n/* ` */\n/\\//\n]);\n", 4),
    ("/`/.test(b);\n// text\n", 1),
    ("\nx = i++ / 2 /* /\n*/ + returned / 3 // /`\n\ny = (a) / b['/'] / c\n", 3),
    ("\nx = y\n/ 2 + `\n//` / 3;\n", 3),  # a division goes on; the second line of the string is code
    ("\nf = a => /[\\]`]/.test(a); // `\n// text\n", 1),
    ("\n<!-- text\nwhile (n-->0) {\n}\n --> text\n", 2),
    ("\na = " + "=/[" * 100_000 + "\n" * 100_000, 1),
]


def test_code_lines_of_scripts_tell_regular_expressions_from_divisions(spark, tmp_path):
    spark.createDataFrame([(k, f"<script>{code}</script>") for k, (code, _) in enumerate(SCRIPTS)], "page_id long, html string").coalesce(1).write.parquet(f"{tmp_path}/pages.parquet")
    want = [(k, lines) for k, (_, lines) in enumerate(SCRIPTS)]
    assert sorted(map(tuple, catalogue.queries()["measure_loc"](spark, str(tmp_path)).select("page_id", "script").collect())) == want
    con = duckdb.connect()
    con.sql(f"create view pages as select * from '{tmp_path}/pages.parquet/*.parquet'")
    assert sorted(con.sql(catalogue.oracle_sql()["measure_loc"]).select("page_id", "script").fetchall()) == want
