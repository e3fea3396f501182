"""The given tables as the inputs that the samplers take."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chainframe.functions.vectors import fixed_vector

#: Bits of the fixed-point form of embedding components (values up to 1 in size).
EMBEDDING_BITS = 20
#: A row of lineitem is named by these five columns.
LINE_KEY = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate")


def load(spark: SparkSession, path: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{path}/{name}.parquet")


def read_lines(spark: SparkSession, path: str, parser) -> DataFrame:
    """Text lines through a parser: a function from the column ``value`` to named columns."""
    return spark.read.text(path).select(*parser(F.col("value")))


def number_line(value):
    """Parser of blank-separated numbers: (x,)."""
    return [F.transform(F.filter(F.split(value, r"\s+"), lambda t: t != ""), lambda t: t.cast("double")).alias("x")]


def points(spark: SparkSession, path: str, d: int = 10, bits: int = EMBEDDING_BITS) -> DataFrame:
    """(id, q): the first ``d`` components of the embeddings in fixed point; rows of another length or with null or NaN raise."""
    e = load(spark, path, "embeddings")
    sound = (F.size("embedding") >= d) & ~F.exists(F.slice("embedding", 1, d), lambda v: v.isNull() | F.isnan(v))
    x = F.when(F.coalesce(sound, F.lit(False)), F.slice("embedding", 1, d)).otherwise(F.raise_error(F.lit("contract: embedding is null, too short or not finite")).cast("array<float>"))
    return e.select(F.col("vec_id").alias("id"), fixed_vector(x, bits).alias("q"))


def balances(spark: SparkSession, path: str) -> DataFrame:
    """(id, q): customer balances in cents, one dimension."""
    return load(spark, path, "customer").select(F.col("c_custkey").alias("id"), F.array(F.floor(F.col("c_acctbal") * 100.0 + 0.5).cast("long")).alias("q"))


def line_vectors(spark: SparkSession, path: str) -> DataFrame:
    """(id, q): quantity, price in cents, discount and tax in percent: integers, exact."""
    cents = lambda c, s: F.floor(F.col(c) * float(s) + 0.5).cast("long")
    return load(spark, path, "lineitem").select(F.concat_ws("-", *[F.col(c).cast("string") for c in LINE_KEY]).alias("id"), F.array(cents("l_quantity", 1), cents("l_extendedprice", 100), cents("l_discount", 100), cents("l_tax", 100)).alias("q"))


def regression4(spark: SparkSession, path: str) -> DataFrame:
    """(id, q, r): regressors quantity, discount, tax (percent) and order total (whole units); response: price in whole units."""
    whole = lambda c, s=1: F.floor(F.col(c) * float(s) + 0.5).cast("long")
    lines, orders = load(spark, path, "lineitem"), load(spark, path, "orders").select("o_orderkey", "o_totalprice")
    both = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return both.select(F.concat_ws("-", *[F.col(c).cast("string") for c in LINE_KEY]).alias("id"), F.array(whole("l_quantity"), whole("l_discount", 100), whole("l_tax", 100), whole("o_totalprice", 0.001)).alias("q"), whole("l_extendedprice", 0.01).alias("r"))


def one_hot(c: str, values: list) -> list:
    return [F.when(F.col(c) == v, 1).otherwise(0).cast("long") for v in values]


def lasso_design(spark: SparkSession, path: str, p: int = 100) -> DataFrame:
    """(id, q, r): ``p`` integer regressors of a line: numbers, one-hot of part, supplier and order columns, then products; response: price."""
    lines = load(spark, path, "lineitem")
    part = load(spark, path, "part").select("p_partkey", "p_brand", "p_type", "p_size")
    supplier = load(spark, path, "supplier").select("s_suppkey", "s_nationkey")
    orders = load(spark, path, "orders").select("o_orderkey", "o_orderpriority", "o_orderstatus")
    both = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    levels = lambda df, c: [r[0] for r in df.select(c).distinct().orderBy(c).collect()]  # noqa: E731  a few dozen levels
    whole = lambda c, s=1: F.floor(F.col(c) * float(s) + 0.5).cast("long")
    numbers = [whole("l_quantity"), whole("l_discount", 100), whole("l_tax", 100)]
    ones = one_hot("p_brand", levels(part, "p_brand")) + one_hot("p_type", levels(part, "p_type")) + one_hot("p_size", list(range(1, 51))) + one_hot("s_nationkey", list(range(25))) + one_hot("o_orderpriority", levels(orders, "o_orderpriority")) + one_hot("o_orderstatus", levels(orders, "o_orderstatus"))
    base = both.select(F.concat_ws("-", *[F.col(c).cast("string") for c in LINE_KEY]).alias("id"), F.array(*(numbers + ones)).alias("b"), whole("l_extendedprice", 0.01).alias("r"))
    n = len(numbers) + len(ones)
    pairs = [(i, j) for i in range(n) for j in range(i + 1, n)][: max(0, p - n)]
    q = F.slice("b", 1, min(n, p)) if p <= n else F.concat("b", F.array(*[F.get("b", F.lit(i)) * F.get("b", F.lit(j)) for i, j in pairs]))
    return base.select("id", q.alias("q"), "r")


def user_sequences(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, words): event types of a user in time order, five symbols from 1."""
    kinds = F.array(*[F.lit(x) for x in ("click", "view", "purchase", "signup", "error")])
    e = load(spark, path, "events")
    symbol = F.coalesce(F.array_position(kinds, F.col("event_type")), F.lit(0)).cast("int")
    return e.groupBy(F.col("user_id").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", F.when(symbol > 0, symbol).otherwise(5).alias("w")))).alias("s")).select("doc_id", F.transform("s", lambda x: x["w"]).alias("words"))


def role_sequences(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, words): roles of a conversation by turn, three symbols from 1."""
    kinds = F.array(*[F.lit(x) for x in ("user", "assistant", "system")])
    c = load(spark, path, "conversations")
    return c.groupBy(F.col("conv_id").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct("turn", F.array_position(kinds, F.col("role")).cast("int").alias("w")))).alias("s")).select("doc_id", F.transform("s", lambda x: x["w"]).alias("words"))
