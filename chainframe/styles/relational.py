"""Relational style (S2): long tables, joins and GROUP BY for each entry, one random table per variable and sweep.

Tables are temporary views named by sweep; random tables come from joins with table functions.  Points are not packed: a point is d tuples and a score is
K d^2 joined tuples, which is what makes the style slow and small in code.  Tokens meet the model's tuples nested by word, state or document.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from chainframe.functions import rng
from chainframe.functions.vectors import Ragged, exact_sum, explode_vector
from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.styles import kernels
from chainframe.styles.dataflow import hmm_counts_of, state_weights


class RelationalChain:
    """Named random tables; each may read versions of sweep i - 1 of any table, and of sweep i of those defined before it."""

    def __init__(self, spark: SparkSession):
        self.spark, self.order, self.queries, self.parents = spark, [], {}, {}

    def define(self, name: str, parents: dict[str, int], query: Callable[[dict[str, DataFrame], int], DataFrame]) -> None:
        """``parents``: table to lag (0 this sweep, 1 the last).  A table of this sweep must be defined already: no cycles within a sweep."""
        for p, lag in parents.items():
            if lag == 0 and p not in self.order:
                raise ValueError(f"{name} needs {p} of the same sweep, which is not defined before it")
        self.order.append(name)
        self.queries[name], self.parents[name] = query, parents

    def run(self, first: dict[str, DataFrame], n: int, keep: Callable[[str, DataFrame, int], DataFrame] = lambda _, df, __: df) -> dict[str, DataFrame]:
        last = dict(first)
        for i in range(1, n + 1):
            now: dict[str, DataFrame] = {}
            for name in self.order:
                parents = {p: (now if lag == 0 else last)[p] for p, lag in self.parents[name].items()}
                now[name] = keep(name, self.queries[name](parents, i), i)
                now[name].createOrReplaceTempView(f"{name}_{i}")
            last = last | now
        return last


def cdf_pick(candidates: DataFrame, ids: list[str], place: str, weight: str, u: DataFrame) -> DataFrame:
    """The place whose cumulative weight range holds u times the total: a range predicate over a running sum."""
    w = W.partitionBy(*ids).orderBy(place)
    walked = candidates.withColumn("cum", F.sum(weight).over(w.rowsBetween(W.unboundedPreceding, 0))).withColumn("total", F.last("cum").over(w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
    picked = walked.join(u, ids).where(F.col("cum") > F.col("u") * F.col("total")).groupBy(*ids).agg(F.min(place).alias(place))
    # rounding may leave no range above u: then the last place
    return candidates.groupBy(*ids).agg(F.max(place).alias("last_place")).join(picked, ids, "left").select(*ids, F.coalesce(place, "last_place").alias(place))


def gmm_weight_table(spark: SparkSession, model: gmm.Model) -> DataFrame:
    """(k, i, j, w): products i <= j, components (j = 0), constant (i = j = 0)."""
    w, d = model.weights(), model.mu.shape[1]
    names = [(i + 1, j + 1) for i, j in gmm.triangle(d)] + [(i + 1, 0) for i in range(d)] + [(0, 0)]
    return spark.createDataFrame([(k, i, j, float(v)) for k in range(len(w)) for (i, j), v in zip(names, w[k], strict=True)], "k int, i int, j int, w double")


def gmm_entries(points: DataFrame, bits: int, wide: bool = False) -> DataFrame:
    """(id, i, j, z, zz): each point's products i <= j, components (j = 0) and 1 (i = j = 0), real and in fixed point."""
    unit = float(1 << bits)
    whole = lambda c: F.col(c).cast("decimal(19,0)") if wide else F.col(c)
    data = explode_vector(points, "id", "q")
    other = data.select("id", F.col("d").alias("j"), F.col("v").alias("vj"))
    pairs = data.join(other, "id").where("d <= j").select("id", F.col("d").alias("i"), "j", (F.col("v") / unit * (F.col("vj") / unit)).alias("z"), (whole("v") * whole("vj")).alias("zz"))
    ones = points.select("id", F.lit(0).alias("i"), F.lit(0).alias("j"), F.lit(1.0).alias("z"), F.lit(1).cast("long").alias("zz"))
    return pairs.union(data.select("id", F.col("d").alias("i"), F.lit(0).alias("j"), F.col("v") / unit, "v")).union(ones)


def gmm_members(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """(id, k): the member drawn for each point."""
    scores = gmm_entries(points, spec.bits).join(gmm_weight_table(points.sparkSession, model), ["i", "j"]).groupBy("id", "k").agg(F.sum(F.col("z") * F.col("w")).alias("s"))
    candidates = scores.withColumn("p", F.exp(F.col("s") - F.max("s").over(W.partitionBy("id"))))
    u = points.select("id", rng.uniform(*spec.prefix(it, "c"), F.col("id"), rng=spec.rng).alias("u"))
    return cdf_pick(candidates, ["id"], "k", "p", u)


def gmm_sweep(points: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    sums = gmm_members(points, model, spec, it).join(gmm_entries(points, spec.bits, spec.wide), "id").groupBy("k", "i", "j").agg(exact_sum(F.col("zz"), spec.wide).alias("v"))
    cells = sums.groupBy("k").agg(F.sort_array(F.collect_list(F.struct("i", "j", "v"))).alias("c"))
    part = lambda keep: F.transform(F.filter("c", keep), lambda s: s["v"])
    return cells.select("k", F.get(part(lambda s: s["i"] == 0), F.lit(0)).alias("n"), part(lambda s: (s["i"] > 0) & (s["j"] == 0)).alias("s1"), part(lambda s: s["j"] > 0).alias("s2"))


def gmm_draw_params(stats: DataFrame, model: gmm.Model, h: gmm.Hyper, spec: gmm.Spec, it: int) -> DataFrame:
    """Parameters as a random table: a table function run for each cluster of the (left-joined) statistics."""
    d, at = spec.d, gmm.triangle(spec.d)
    unit = float(1 << spec.bits)
    grid = stats.sparkSession.createDataFrame([(k,) for k in range(spec.k)], "k int")
    filled = grid.join(stats, "k", "left")

    def draw(pdf):
        import pandas as pd

        r = pdf.iloc[0]
        k, full, s1, n = int(r["k"]), np.zeros((d, d)), np.zeros(d), 0.0
        if r["s1"] is not None:
            n, s1 = float(r["n"]), np.array([float(int(v)) / unit for v in r["s1"]])
            for (i, j), v in zip(at, r["s2"], strict=True):
                full[i, j] = full[j, i] = float(int(v)) / (unit * unit)
        mu, sigma = gmm.draw_cluster(n, s1, full, model.sigma[k], model.mu[k], h, spec, it, k)
        return pd.DataFrame([{"k": k, "mu": mu.tolist(), "sigma": [float(sigma[i, j]) for i, j in at]}])

    return filled.groupBy("k").applyInPandas(draw, "k int, mu array<double>, sigma array<double>")


def blasso_sse(design: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    b = design.sparkSession.createDataFrame([(j + 1, float(v)) for j, v in enumerate(beta)], "d int, b double")
    fitted = explode_vector(design, "id", "q").join(b, "d").groupBy("id").agg(F.sum(F.col("v") * F.col("b")).alias("fit"))
    e = design.select("id", "r").join(fitted, "id").select((F.col("r") - F.lit(data.mean) - F.col("fit")).alias("e"))
    return e.agg(F.sum(F.col("e") * F.col("e")).alias("sse"))


def hmm_neighbours(tokens: DataFrame, it: int, neighbour: str = "stored") -> DataFrame:
    """Tokens with the states before and after, of those to be drawn in sweep ``it`` at least.

    ``stored``: the positions of the neighbours are columns, so the joins are on equal columns; ``arith``: the predicate adds one (Spark plans
    that as an equi-join too); ``window``: no join at all.  Neighbours of a drawn token are never drawn themselves, so half of the tokens is
    joined with the other half.
    """
    t = tokens.withColumn("word", F.col("word").cast("int"))
    if neighbour == "window":
        w = W.partitionBy("doc_id").orderBy("pos")
        return t.withColumn("before", F.lag("state").over(w)).withColumn("after", F.lead("state").over(w))
    none = F.lit(None).cast("int")
    drawn, carried = t.where(hmm.is_updated(F.col("pos"), it)), t.where(~hmm.is_updated(F.col("pos"), it))
    other = carried.select(F.col("doc_id").alias("d2"), F.col("pos").alias("p2"), F.col("state").alias("s2"))
    if neighbour == "stored":
        drawn = drawn.withColumn("prev_pos", F.col("pos") - 1).withColumn("next_pos", F.col("pos") + 1)
        left = (F.col("doc_id") == F.col("d2")) & (F.col("prev_pos") == F.col("p2"))
        right = (F.col("doc_id") == F.col("d2")) & (F.col("next_pos") == F.col("p2"))
    else:
        left = (F.col("doc_id") == F.col("d2")) & (F.col("pos") == F.col("p2") + 1)
        right = (F.col("doc_id") == F.col("d2")) & (F.col("pos") + 1 == F.col("p2"))
    near = drawn.join(other, left, "left").withColumnRenamed("s2", "before").drop("d2", "p2").join(other, right, "left").withColumnRenamed("s2", "after").drop("d2", "p2")
    columns = ["doc_id", "pos", "word", "state", "before", "after"]
    return near.select(*columns).union(carried.select("doc_id", "pos", "word", "state", none.alias("before"), none.alias("after")))


def nested(table: DataFrame, key: str, place: str, name: str) -> DataFrame:
    """A table of entries (key, place, p) as one tuple for each key, its entries in the order of their place."""
    return table.groupBy(key).agg(F.sort_array(F.collect_list(F.struct(place, "p"))).alias("x")).select(key, F.transform("x", lambda v: v["p"]).alias(name))


def hmm_tables(spark: SparkSession, m: hmm.Model) -> tuple[DataFrame, DataFrame, DataFrame]:
    """emits (s, word, p), trans (s, s2, p), starts (s, p)."""
    emits = spark.createDataFrame([(s, w + 1, float(p)) for s, row in enumerate(m.emit) for w, p in enumerate(row)], "s int, word int, p double")
    trans = spark.createDataFrame([(s, t, float(p)) for s, row in enumerate(m.trans) for t, p in enumerate(row)], "s int, s2 int, p double")
    return emits, trans, spark.createDataFrame([(s, float(p)) for s, p in enumerate(m.start)], "s int, p double")


def hmm_step(tokens: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int, neighbour: str = "stored") -> DataFrame:
    """Element form after a sweep: tokens meet the tuples of starts, transitions (twice) and emissions, nested by word or state.

    A tuple for each token and state would be K times the tokens to sort, and more disk than the data.
    """
    emits, trans, starts = hmm_tables(tokens.sparkSession, m)
    e = nested(emits, "word", "s", "e")
    before = nested(trans.withColumnRenamed("s", "before"), "before", "s2", "l")
    after = nested(trans.withColumnRenamed("s2", "after"), "after", "s", "r")
    first = nested(starts.withColumn("all", F.lit(0)), "all", "s", "first").select("first")
    # V, K, K rows and one row of K numbers: the model
    rows = hmm_neighbours(tokens, it, neighbour).join(F.broadcast(e), "word").join(F.broadcast(before), "before", "left").join(F.broadcast(after), "after", "left").crossJoin(F.broadcast(first))
    weights = state_weights(F.coalesce("l", "first"), F.col("e"), F.coalesce("r", F.array_repeat(F.lit(1.0), spec.k)))
    pick = rng.categorical_cdf(weights, *spec.prefix(it, "y"), F.col("doc_id"), F.col("pos"), rng=spec.rng)
    return rows.select("doc_id", "pos", "word", F.when(hmm.is_updated(F.col("pos"), it), pick).otherwise(F.col("state")).alias("state"))


def lda_topics(tokens: DataFrame, theta: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """(doc_id, pos, word, z) from theta (doc_id, t, p) and phi (t, word, p), nested by document and by word."""
    entries = tokens.sparkSession.createDataFrame([(t, w + 1, float(p)) for t, row in enumerate(phi) for w, p in enumerate(row)], "t int, word int, p double")
    # V rows of T numbers: the model
    both = tokens.withColumn("word", F.col("word").cast("int")).join(F.broadcast(nested(entries, "word", "t", "ph")), "word").join(nested(theta, "doc_id", "t", "th"), "doc_id")
    z = rng.categorical_cdf(F.zip_with("th", "ph", lambda a, b: a * b), *spec.prefix(it, "z"), F.col("doc_id"), F.col("pos"), rng=spec.rng)
    return both.select("doc_id", "pos", "word", z.alias("z"))


def impute_sweep(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    """Filled values as joins of (id, i) with factors (c, mask, i, j, gain, noise), then the member draw of the mixture."""
    unit = float(1 << spec.bits)
    terms = impute.factor_table(state, model, spec).select("c", "mask", F.explode("terms").alias("t")).select("c", "mask", "t.i", "t.base", F.posexplode(F.arrays_zip("t.gain", "t.noise")).alias("j", "x"))
    terms = terms.select("c", "mask", "i", "base", "j", F.col("x.gain").alias("gain"), F.col("x.noise").alias("noise"))
    cells = state.select("id", "c", "mask", F.posexplode(F.arrays_zip("q", "f")).alias("j", "x")).select("id", "c", "mask", "j", F.col("x.q").alias("seen"), F.col("x.f").alias("v"))
    z = F.when(F.col("seen").isNull(), rng.normal(*spec.prefix(it, "x"), F.col("id"), F.col("j"), rng=spec.rng)).otherwise(0.0)
    parts = cells.withColumn("z", z).join(terms, ["c", "mask", "j"])
    new = parts.groupBy("id", "i").agg((F.first("base") + F.sum(F.col("gain") * (F.col("v") / unit)) + F.sum(F.col("noise") * F.col("z"))).alias("x"))
    filled = cells.join(new.withColumnRenamed("i", "j"), ["id", "j"], "left").withColumn("v", F.when(F.col("seen").isNull(), F.floor(F.col("x") * unit + 0.5).cast("long")).otherwise(F.col("v")))
    packed = filled.groupBy("id").agg(F.sort_array(F.collect_list(F.struct("j", "v"))).alias("s")).select("id", F.transform("s", lambda s: s["v"]).alias("q"))
    member = gmm_members(packed, model, spec, it)
    return state.select("id", F.col("q").alias("seen"), "mask").join(packed, "id").join(member, "id").select("id", F.col("seen").alias("q"), "mask", F.col("q").alias("f"), F.col("k").alias("c"))


# --- documents: one table function call for each document's tuples -----------------------------------------------------


#: Tuples of whole documents that the table function takes at once, about.
TUPLES = 200_000


def hmm_step_docs(tokens: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Element form after a sweep; a table function partitioned by document takes all tuples of some documents at once, so there is no self-join."""

    def documents(t: pa.Table) -> pa.RecordBatch:
        ids, starts = _documents(t)
        n = np.diff([*starts, t.num_rows])
        words, states = (Ragged(t.column(c).to_numpy().astype(np.int64), n) for c in ("word", "state"))
        new = hmm.step_block(ids[starts].tolist(), words, states, m, spec, it)
        return pa.RecordBatch.from_arrays([*(t.column(c).combine_chunks() for c in ("doc_id", "pos", "word")), pa.array(new, pa.int32())], names=["doc_id", "pos", "word", "state"])

    def run(batches):
        held, n = [], 0
        for b in batches:
            held, n = [*held, b], n + b.num_rows
            if n < TUPLES:
                continue
            t = pa.Table.from_batches(held)
            last = int(_documents(t)[1][-1])  # the last document may go on in the next batch
            if last:
                yield documents(t.slice(0, last))
            held, n = t.slice(last).to_batches(), t.num_rows - last
        if n:
            yield documents(pa.Table.from_batches(held))

    t = tokens.select("doc_id", F.col("pos").cast("int").alias("pos"), F.col("word").cast("int").alias("word"), "state")
    return t.repartition("doc_id").sortWithinPartitions("doc_id", "pos").mapInArrow(run, "doc_id long, pos int, word int, state int")


def _documents(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Documents of sorted tuples, and where each of them starts."""
    ids = t.column("doc_id").to_numpy()
    return ids, np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))


def hmm_counts(tokens: DataFrame) -> DataFrame:
    """(kind, a, b, n) by one GROUP BY over tagged tuples, each with the state after it: the tokens are made once."""
    after = F.lead("state").over(W.partitionBy("doc_id").orderBy("pos"))
    return hmm_counts_of(tokens.select((F.col("pos") - 1).alias("i"), F.col("word").alias("w"), F.col("state").alias("s"), after.alias("t")))


def lda_topics_docs(tokens: DataFrame, theta: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """(doc_id, pos, word, z); a table function takes the tuples of a document and of its topic weights (doc_id, t, p)."""

    def document(words, weights):
        import pandas as pd

        if not len(words):
            return pd.DataFrame({"doc_id": [], "pos": [], "word": [], "z": []})
        words, p = words.sort_values("pos"), weights.sort_values("t")["p"].to_numpy()
        z, _, _ = lda.topics_block([int(words["doc_id"].iloc[0])], [words["word"].tolist()], p[None, :], phi, spec, it)
        return words.assign(z=z)

    t = tokens.select("doc_id", F.col("pos").cast("int"), F.col("word").cast("int"))
    weights = theta.select(F.col("doc_id").alias("of_doc"), "t", "p")
    return t.groupBy("doc_id").cogroup(weights.groupBy("of_doc")).applyInPandas(document, "doc_id long, pos int, word int, z int")


def lda_counts_g(z: DataFrame) -> DataFrame:
    return z.groupBy(F.col("z").alias("t"), "word").agg(F.count(F.lit(1)).alias("n"))


def lda_theta(z: DataFrame, docs: DataFrame, spec: lda.Spec, it: int) -> DataFrame:
    """(doc_id, t, p): a gamma for each document and topic, divided by the document's sum."""
    grid = docs.select("doc_id", F.explode(F.sequence(F.lit(0), F.lit(spec.t - 1))).alias("t"))
    f = z.groupBy("doc_id", F.col("z").alias("t")).agg(F.count(F.lit(1)).alias("f"))
    drawn = grid.join(f, ["doc_id", "t"], "left").withColumn("g", rng.gamma(F.coalesce("f", F.lit(0)) + F.lit(spec.alpha), *spec.prefix(it, "theta"), F.col("doc_id"), F.col("t"), rng=spec.rng))
    by = W.partitionBy("doc_id")
    return drawn.withColumn("cum", F.sum("g").over(by.orderBy("t").rowsBetween(W.unboundedPreceding, 0))).select("doc_id", "t", (F.col("g") / F.last("cum").over(by.orderBy("t").rowsBetween(W.unboundedPreceding, W.unboundedFollowing))).alias("p"))


# --- blocks: a table function over each block's tuple and the tuples of the model ---------------------------------------


def over_blocks(blocks: DataFrame, params: DataFrame, call: Callable, ddl: str) -> DataFrame:
    """``call(block, model)`` for each block: two parameter tables of a table function, the model's tuples once for each block."""
    given = blocks.select(F.col("block_id").alias("of_block")).crossJoin(F.broadcast(params))  # K rows
    return blocks.groupBy("block_id").cogroup(given.groupBy("of_block")).applyInPandas(call, ddl)


def over_packed(blocks: DataFrame, params: DataFrame, kept: list[str], call: Callable, ddl: str) -> DataFrame:
    """The same in Arrow, for blocks of lists: ``call(block, model)`` gives a dictionary of new columns beside the ``kept`` ones."""
    schema = kernels.to_arrow_type(kernels._parse_datatype_string(ddl))
    kinds = {f.name: f.type for f in schema}

    def run(block: pa.Table, given: pa.Table) -> pa.Table:
        columns = {c: block.column(c).combine_chunks() for c in block.column_names}
        new = [call({c: kernels.opened(a[i].values) for c, a in columns.items() if c != "block_id"}, given) for i in range(block.num_rows)]
        made = {c: columns[c] if c in kept else kernels.packed([x[c] for x in new], kinds[c]) for c in kinds}
        return pa.Table.from_arrays([a.cast(kinds[c]) for c, a in made.items()], schema=pa.schema(list(schema)))

    given = blocks.select(F.col("block_id").alias("of_block")).crossJoin(F.broadcast(params))  # K rows
    return blocks.groupBy("block_id").cogroup(given.groupBy("of_block")).applyInArrow(run, ddl)


def _column(given: pa.Table, name: str):
    return kernels.opened(given.column(name).combine_chunks())


def _frame(rows: list, columns: list[str]):
    import pandas as pd

    return pd.DataFrame(rows, columns=columns)


def _cell_tuples(cells: list[dict], d: int) -> list[tuple]:
    """(k, i, j, v) of a block's statistics: count (0, 0), sums (i, 0), products (i, j)."""
    names = [(0, 0), *[(i + 1, 0) for i in range(d)], *[(i + 1, j + 1) for i, j in gmm.triangle(d)]]
    return [(c["k"], i, j, v) for c in cells for (i, j), v in zip(names, c["m"], strict=True)]


def _stats_of_tuples(tuples: DataFrame, wide: bool) -> DataFrame:
    sums = tuples.groupBy("k", "i", "j").agg(exact_sum(F.col("v"), wide).alias("v"))
    packed = sums.groupBy("k").agg(F.sort_array(F.collect_list(F.struct((F.col("j") > 0).alias("product"), "i", "j", "v"))).alias("c")).select("k", F.transform("c", lambda s: s["v"]).alias("m"))
    return packed


def gmm_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    params = blocks.sparkSession.createDataFrame([(k, [float(v) for v in w]) for k, w in enumerate(model.weights())], "k int, w array<double>")

    def call(block, given):
        w = kernels.nested(given.sort_values("k")["w"].tolist(), np.float64)
        return _frame([t for ids, xs in zip(block["ids"], block["xs"], strict=True) for t in _cell_tuples(kernels.gmm_cells(ids, xs, w, spec, it), spec.d)], ["k", "i", "j", "v"])

    return kernels.unpacked_sums(_stats_of_tuples(over_blocks(blocks, params, call, f"k int, i int, j int, v {kernels.whole(spec)}"), spec.wide), spec.d)


def blasso_sse_blocks(blocks: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    mean, params = data.mean, blocks.sparkSession.createDataFrame([(j, float(v)) for j, v in enumerate(beta)], "j int, b double")

    def call(block, given):
        b = given.sort_values("j")["b"].to_numpy()
        return _frame([(kernels.block_sse(xs, rs, b, mean),) for xs, rs in zip(block["xs"], block["rs"], strict=True)], ["e"])

    return over_blocks(blocks, params, call, "e double").agg(F.sum("e").alias("sse"))


def hmm_state_tuples(spark: SparkSession, m: hmm.Model) -> DataFrame:
    """(s, emit, trans, start): one tuple for each state."""
    arr = lambda x: [float(v) for v in x]
    return spark.createDataFrame([(s, arr(m.emit[s]), arr(m.trans[s]), float(m.start[s])) for s in range(len(m.start))], "s int, emit array<double>, trans array<double>, start double")


def hmm_step_blocks(blocks: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int) -> DataFrame:
    """Blocks with new states and their counts, both in the tuple that the table function gives (a tagged union kept as two columns)."""

    def call(block, given):
        given = given.sort_by("s")
        model = hmm.Model(_column(given, "emit"), _column(given, "trans"), _column(given, "start"))
        return kernels.hmm_moved(block["ids"], block["words"], block["states"], model, spec, it)

    return over_packed(blocks, hmm_state_tuples(blocks.sparkSession, m), ["block_id", "ids", "words"], call, f"block_id int, ids array<long>, words array<array<int>>, {kernels.HMM_MOVED}")


def hmm_counts_blocks(moved: DataFrame) -> DataFrame:
    moved.createOrReplaceTempView("relational_hmm_blocks")
    return moved.sparkSession.sql("select c.kind, c.a, c.b, sum(c.n) as n from relational_hmm_blocks lateral view explode(counts) x as c group by c.kind, c.a, c.b")


def lda_step_blocks(blocks: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    params = blocks.sparkSession.createDataFrame([(t, [float(v) for v in row]) for t, row in enumerate(phi)], "t int, phi array<double>")

    def call(block, given):
        return kernels.lda_moved(block["ids"], block["words"], block["theta"], _column(given.sort_by("t"), "phi"), spec, it)

    return over_packed(blocks, params, ["block_id", "ids", "words"], call, f"block_id int, ids array<long>, words array<array<int>>, {kernels.LDA_MOVED}")


def lda_counts_blocks(moved: DataFrame) -> DataFrame:
    moved.createOrReplaceTempView("relational_lda_blocks")
    return moved.sparkSession.sql("select c.t, c.word, sum(c.n) as n from relational_lda_blocks lateral view explode(counts) x as c group by c.t, c.word")


def impute_sweep_blocks(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    params = blocks.sparkSession.createDataFrame([(k, float(model.pi[k]), [float(v) for v in model.mu[k]], [float(v) for v in model.sigma[k].ravel()]) for k in range(spec.k)], "k int, pi double, mu array<double>, sigma array<double>")
    id_type = dict(blocks.dtypes)["ids"]

    def call(block, given):
        given = given.sort_values("k")
        own = gmm.Model(given["pi"].to_numpy(), kernels.nested(given["mu"].tolist(), np.float64), kernels.nested(given["sigma"].tolist(), np.float64).reshape(-1, spec.d, spec.d))
        rows = [(b, list(ids), list(masks), new["fs"], new["cs"], new["cells"]) for b, ids, masks, fs, cs in zip(block["block_id"], block["ids"], block["masks"], block["fs"], block["cs"], strict=True) for new in [kernels.impute_moved(ids, masks, fs, cs, own, spec, it)]]
        return _frame(rows, ["block_id", "ids", "masks", "fs", "cs", "cells"])

    return over_blocks(blocks, params, call, f"block_id int, ids {id_type}, masks array<long>, {kernels.impute_ddl(spec)}")


def cells_sums(moved: DataFrame, spec: gmm.Spec) -> DataFrame:
    """Statistics of moved blocks by GROUP BY of (k, place)."""
    tuples = moved.select(F.explode("cells").alias("c")).select("c.k", F.posexplode("c.m").alias("place", "v")).groupBy("k", "place").agg(exact_sum(F.col("v"), spec.wide).alias("v"))
    return kernels.unpacked_sums(tuples.groupBy("k").agg(F.sort_array(F.collect_list(F.struct("place", "v"))).alias("c")).select("k", F.transform("c", lambda s: s["v"]).alias("m")), spec.d)


def impute_stats(state: DataFrame, spec: gmm.Spec) -> DataFrame:
    """(k, n, s1, s2) by GROUP BY of each entry over the filled points' tuples."""
    entries = gmm_entries(state.select("id", F.col("f").alias("q")), spec.bits, spec.wide)
    tuples = state.select("id", F.col("c").alias("k")).join(entries, "id").select("k", "i", "j", F.col("zz").alias("v"))
    return kernels.unpacked_sums(_stats_of_tuples(tuples, spec.wide), spec.d)
