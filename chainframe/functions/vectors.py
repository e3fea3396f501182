"""Vectors in array columns, fixed-point numbers, long form and packed blocks.

Sums of reals depend on the order of their terms; sums of integers do not.  Statistics are therefore taken over
fixed-point numbers, ``floor(x * 2^bits + 0.5)`` in a long, and products of two are summed as longs or, where that could
overflow, as decimals.  Any partitioning then gives the same bits.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fixed(x: Column, bits: int) -> Column:
    """Fixed-point value of a double."""
    return F.floor(x * float(1 << bits) + 0.5).cast("long")


def fixed_vector(x: Column, bits: int) -> Column:
    return F.transform(x, lambda v: fixed(v.cast("double"), bits))


def real(x: Column, bits: int) -> Column:
    return x.cast("double") / float(1 << bits)


def exact_sum(x: Column, wide: bool = False) -> Column:
    """Sum of longs; ``wide`` where 63 bits may not hold it."""
    return F.sum(x.cast("decimal(38,0)")) if wide else F.sum(x)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def axpy(a: Column, x: Column, y: Column) -> Column:
    return F.zip_with(x, y, lambda p, q: a * p + q)


def widened(x: Column, wide: bool = True) -> Column:
    """An array of longs whose products cannot overflow: as decimals if ``wide``."""
    return F.transform(x, lambda v: v.cast("decimal(19,0)")) if wide else x


def outer_packed(x: Column) -> Column:
    """Upper triangle of x x', row by row."""
    return F.flatten(F.transform(x, lambda a, i: F.transform(F.slice(x, i + 1, F.size(x) - i), lambda b: a * b)))


def argmax(x: Column) -> Column:
    """Place (from 0) of the largest element, the first of equals."""
    return F.array_position(x, F.array_max(x)).cast("int") - 1


def shift(x: Column, by: int) -> Column:
    """Array moved by ``by`` places (positive: towards the end), null where nothing comes from."""
    return F.transform(x, lambda _, i: F.get(x, i - by))


def explode_vector(df: DataFrame, id_col: str = "id", x_col: str = "x") -> DataFrame:
    """Long form (id, d, v), d from 1."""
    return df.select(F.col(id_col).alias("id"), F.posexplode(x_col).alias("d0", "v")).select("id", (F.col("d0") + 1).alias("d"), "v")


def implode_vector(long: DataFrame) -> DataFrame:
    """(id, x) from the long form."""
    return long.groupBy("id").agg(F.sort_array(F.collect_list(F.struct("d", "v"))).alias("p")).select("id", F.transform("p", lambda s: s["v"]).alias("x"))


def assemble(df: DataFrame, id_cols: list[str], x_cols: list[str]) -> DataFrame:
    """(id, x) from named columns; several id columns are joined to a string."""
    key = F.concat_ws("-", *[F.col(c).cast("string") for c in id_cols]) if len(id_cols) > 1 else F.col(id_cols[0])
    return df.select(key.alias("id"), F.array(*[F.col(c).cast("double") for c in x_cols]).alias("x"))


@dataclass
class Ragged:
    """Rows of whole numbers of any length, end to end, and their lengths."""

    flat: np.ndarray
    n: np.ndarray

    def __len__(self) -> int:
        return len(self.n)


def ragged(rows) -> Ragged:
    if isinstance(rows, Ragged):
        return rows
    n = np.array([len(x) for x in rows], np.int64)
    return Ragged(np.fromiter((v for x in rows for v in x), np.int64, int(n.sum())), n)


#: Rows and numbers in a block, about; as many blocks at least.
ROWS_PER_BLOCK, VALUES_PER_BLOCK, MIN_BLOCKS = 50_000, 1_000_000, 8


def blocks_for(n_rows: int, n_values: int = 0) -> int:
    return max(MIN_BLOCKS, -(-n_rows // ROWS_PER_BLOCK), -(-n_values // VALUES_PER_BLOCK))


def blocks_of(df: DataFrame, x_col: str, even: bool = True) -> int:
    """Blocks for ``df``, by its rows and the numbers in the arrays of ``x_col``; ``even`` arrays are as long as the first, so none is made to be measured."""
    if not even:
        n, values = df.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size(x_col)), F.lit(0))).first()
        return blocks_for(n, values)
    n, first = df.count(), df.select(F.size(x_col)).first()
    return blocks_for(n, n * first[0] if first else 0)


def pack_blocks(df: DataFrame, n_blocks: int | None, id_col: str = "id", x_col: str = "x") -> DataFrame:
    """Super-blocks: (block_id, ids, xs), rows dealt by the hash of their id and ordered by it.

    ``n_blocks`` follows from the rows and their length where it is not given (``blocks_for``), so that a block has a bounded size at any scale.
    """
    n_blocks = n_blocks or blocks_of(df, x_col)
    b = F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(n_blocks)).cast("int")
    packed = df.groupBy(b.alias("block_id")).agg(F.sort_array(F.collect_list(F.struct(F.col(id_col).alias("id"), F.col(x_col).alias("x")))).alias("p"))
    return packed.select("block_id", F.transform("p", lambda s: s["id"]).alias("ids"), F.transform("p", lambda s: s["x"]).alias("xs"))


def unpack_blocks(blocks: DataFrame) -> DataFrame:
    return blocks.select(F.explode(F.arrays_zip("ids", "xs")).alias("s")).select(F.col("s.ids").alias("id"), F.col("s.xs").alias("x"))


def field(name: str):
    return lambda s: s[name]


def sum_arrays(df: DataFrame, keys: list[str], arrays: list[str], wide: bool = False) -> DataFrame:
    """Element-wise sums of arrays by key: exploded, combined per task, then shuffled; arrays back in order."""
    places = df.select(*keys, F.posexplode(F.arrays_zip(*arrays)).alias("p", "s"))
    sums = places.groupBy(*keys, "p").agg(*[exact_sum(F.col(f"s.{a}"), wide).alias(a) for a in arrays])
    packed = sums.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("p", *arrays))).alias("q"))
    return packed.select(*keys, *[F.transform("q", field(a)).alias(a) for a in arrays])


def sparse_add(a: Column, b: Column) -> Column:
    """Sum of two sparse count maps."""
    return F.map_zip_with(a, b, lambda _, x, y: F.coalesce(x, F.lit(0).cast("long")) + F.coalesce(y, F.lit(0).cast("long")))
