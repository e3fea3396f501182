"""Planted data: drawn from known parameters by counters on existing keys, so that recovery can be tested at any scale."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chainframe.functions import rng
from chainframe.functions.vectors import fixed
from chainframe.sources.tables import LINE_KEY, load

PLANT_BITS = 12


def line_ids(spark: SparkSession, path: str) -> DataFrame:
    return load(spark, path, "lineitem").select(F.concat_ws("-", *[F.col(c).cast("string") for c in LINE_KEY]).alias("id"))


def planted_mean(k, i, seed: int = 1):
    """Component i of the mean of cluster k: multiples of 6 from -12 to 12 by a hash of (k, i)."""
    return (F.floor(rng.uniform(seed, "mean", k, i) * 5.0) - 2.0) * 6.0


def planted_mixture(ids: DataFrame, k: int = 10, d: int = 10, seed: int = 1, bits: int = PLANT_BITS, rng_kind: str = "md5") -> DataFrame:
    """(id, q, true_k): unit normals about planted means, in fixed point."""
    with_k = ids.select("id", F.floor(rng.uniform(seed, "k", F.col("id"), rng=rng_kind) * float(k)).cast("int").alias("true_k"))
    means = with_k.sparkSession.range(k).select(F.col("id").cast("int").alias("mk"), F.array(*[planted_mean(F.col("id"), i, seed) for i in range(d)]).alias("mean"))
    both = with_k.join(F.broadcast(means), F.col("true_k") == F.col("mk"))  # k rows
    x = F.transform(F.col("mean"), lambda m, i: fixed(m + rng.normal(seed, "x", F.col("id"), i, rng=rng_kind), bits))
    return both.select("id", x.alias("q"), "true_k")


def planted_regression(design: DataFrame, beta: dict[int, int], noise: float = 1.0, seed: int = 2) -> DataFrame:
    """(id, q, r): the response is a sparse integer combination of the regressors plus rounded normal noise."""
    signal = sum((F.get("q", F.lit(j)) * b for j, b in beta.items()), F.lit(0).cast("long"))
    return design.select("id", "q", (signal + F.floor(rng.normal(seed, "e", F.col("id"), rng="xx") * noise + 0.5).cast("long")).alias("r"))


def censor(df: DataFrame, seed: int = 4, id_col: str = "id", x_col: str = "q") -> DataFrame:
    """``df`` with cells hidden: p ~ Beta(1, 1) for each row, each cell null with chance p; ``truth`` keeps the whole vector."""
    p = rng.beta(1, 1, seed, "p", F.col(id_col))
    hidden = F.transform(F.col(x_col), lambda v, i: F.when(rng.uniform(seed, "c", F.col(id_col), i) < F.col("p"), F.lit(None)).otherwise(v))
    return df.withColumn("p", p).withColumn("truth", F.col(x_col)).withColumn(x_col, hidden).drop("p")


def planted_chain(docs: DataFrame, k: int = 3, v: int = 12, stay: float = 0.8, seed: int = 5) -> DataFrame:
    """(doc_id, words, states): a planted hidden Markov chain over the given documents' lengths.

    State 0 starts; a state is kept with chance ``stay``, else the next one follows; state s emits words of its own third of the dictionary.
    """
    u = lambda site, i: rng.uniform(seed, site, F.col("doc_id"), i, rng="xx")
    moves = F.transform(F.col("words"), lambda _, i: F.when((i > 0) & (u("s", i) >= stay), 1).otherwise(0))
    # the state is the number of moves so far; the running sum is kept in the accumulated array's last element
    states = F.slice(F.aggregate(moves, F.array(F.lit(0)), lambda a, m: F.concat(a, F.array((F.element_at(a, -1) + m) % k))), 2, 1 << 30)
    per = v // k
    words = F.transform(F.col("states"), lambda s, i: (s * per + F.floor(u("w", i) * float(per)) + 1).cast("int"))
    return docs.select("doc_id", "words").withColumn("states", states).withColumn("words", words)
