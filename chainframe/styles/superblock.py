"""Super-blocks (S5): rows packed in blocks, one model copy and one set of statistics per block or task.

``form="packed"`` keeps blocks as rows of arrays; ``form="arrow"`` takes the Arrow batches of a task as its block.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainframe.functions.vectors import blocks_of, field, pack_blocks, sum_arrays
from chainframe.models import blasso, gmm, hmm, impute, lda
from chainframe.styles import kernels


def pack(points: DataFrame, n_blocks: int | None = None) -> DataFrame:
    """(block_id, ids, xs); the number of blocks follows from the rows and their length unless it is given."""
    return pack_blocks(points, n_blocks, "id", "q")


def gmm_sweep(blocks: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int, form: str = "packed") -> DataFrame:
    columns = ("ids", "xs") if form == "packed" else ("id", "q")
    partial = blocks.select(*columns).mapInArrow(kernels.gmm_partial(model, spec, it, form == "packed"), kernels.gmm_stats_ddl(spec))
    counted = partial.select("k", F.concat(F.array(F.col("n").cast(kernels.whole(spec))), "s1", "s2").alias("m"))
    d = spec.d
    return sum_arrays(counted, ["k"], ["m"], spec.wide).select("k", F.get("m", F.lit(0)).cast("long").alias("n"), F.slice("m", 2, d).alias("s1"), F.slice("m", d + 2, d * (d + 1) // 2).alias("s2"))


def blasso_sse(design: DataFrame, data: blasso.Data, beta: np.ndarray) -> DataFrame:
    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = kernels.matrix(b.column("q"), len(beta)).astype(np.float64)
            e = b.column("r").to_numpy(zero_copy_only=False) - data.mean - x @ beta
            yield pa.RecordBatch.from_arrays([pa.array([float(e @ e)])], names=["sse"])

    return design.select("q", "r").mapInArrow(blocks, "sse double").agg(F.sum("sse").alias("sse"))


def hmm_step(docs: DataFrame, m: hmm.Model, spec: hmm.Spec, it: int, emit: str = "both") -> tuple[DataFrame, DataFrame]:
    """New documents, and counts (kind, a, b, n): together from one kernel (``both``), or the counts by a second pass over emitted states."""
    if emit == "both":
        tagged = docs.mapInArrow(kernels.hmm_both(m, spec, it), kernels.TAGGED)
        counts = tagged.where("kind <> 'y'").groupBy("kind", "a", "b").agg(F.sum("n").alias("n"))
        return tagged.where("kind = 'y'").select("doc_id", "words", "states"), counts
    from chainframe.styles.dataflow import hmm_counts

    new = docs.mapInArrow(kernels.hmm_docs(m, spec, it), "doc_id long, words array<int>, states array<int>")
    return new, hmm_counts(new)


def lda_step(docs: DataFrame, phi: np.ndarray, spec: lda.Spec, it: int) -> DataFrame:
    """Tagged rows (kind d: documents with new weights; kind g: counts of a task), to be kept and then split by ``kind``."""
    return docs.select("doc_id", "words", "theta").mapInArrow(kernels.lda_docs(phi, spec, it), kernels.LDA_TAGGED)


def lda_counts_g(tagged: DataFrame) -> DataFrame:
    return tagged.where("kind = 'g'").groupBy("t", "word").agg(F.sum("n").alias("n"))


def impute_sweep(state: DataFrame, model: gmm.Model, spec: gmm.Spec, it: int) -> DataFrame:
    return state.select("id", "q", "mask", "f", "c").mapInArrow(impute.kernel(model, spec, it), impute.state_ddl(state))


# --- packed inputs of the block forms of the other styles -------------------------------------------------------------


def pack_rows(df: DataFrame, id_col: str, columns: dict[str, str], n_blocks: int) -> DataFrame:
    """(block_id, ids, ...): rows dealt by the hash of their id and ordered by it; ``columns`` maps names of packed columns to those of ``df``."""
    b = F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(n_blocks)).cast("int")
    row = F.struct(F.col(id_col).alias("ids"), *[F.col(c).alias(n) for n, c in columns.items()])
    packed = df.groupBy(b.alias("block_id")).agg(F.array_sort(F.collect_list(row), lambda x, y: F.when(x["ids"] < y["ids"], -1).when(x["ids"] > y["ids"], 1).otherwise(0)).alias("p"))
    return packed.select("block_id", *[F.transform("p", field(n)).alias(n) for n in ("ids", *columns)])


def pack_design(design: DataFrame, n_blocks: int | None = None) -> DataFrame:
    """(block_id, ids, xs, rs) of a regression."""
    return pack_rows(design, "id", {"xs": "q", "rs": "r"}, n_blocks or blocks_of(design, "q"))


def pack_docs(docs: DataFrame, n_blocks: int | None = None) -> DataFrame:
    """(block_id, ids, words, ...) of documents with their states or topic weights; as many blocks as their words ask for."""
    return pack_rows(docs, "doc_id", {c: c for c in docs.columns if c != "doc_id"}, n_blocks or blocks_of(docs, "words", even=False))


def pack_state(state: DataFrame, n_blocks: int | None = None) -> DataFrame:
    """(block_id, ids, masks, fs, cs) of an imputation's state."""
    return pack_rows(state, "id", {"masks": "mask", "fs": "f", "cs": "c"}, n_blocks or blocks_of(state, "f"))


def unpack_state(blocks: DataFrame) -> DataFrame:
    return blocks.select(F.explode(F.arrays_zip("ids", "masks", "fs", "cs")).alias("s")).select(F.col("s.ids").alias("id"), F.col("s.masks").alias("mask"), F.col("s.fs").alias("f"), F.col("s.cs").alias("c"))
