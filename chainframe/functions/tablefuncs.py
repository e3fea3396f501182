"""Random table functions (the relational form of the variates): a parameter table in, drawn rows out.

Each is a table function with a table argument, partitioned by the key of the random vector, so that no call sees more than one vector.
They draw the same values as the column expressions and the numpy twins, as the addresses are the same.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from chainframe.functions.rng import Draws, pick_cdf


@udtf(returnType="id: bigint, v: double")
class NormalTable:
    """Rows (prefix, id, mean, sd): one normal each."""

    def eval(self, row):
        yield row["id"], float(row["mean"] + row["sd"] * Draws(row["prefix"]).normals([row["id"]])[0])


@udtf(returnType="id: bigint, v: double")
class GammaTable:
    """Rows (prefix, id, shape, scale): one gamma each."""

    def eval(self, row):
        yield row["id"], float(row["scale"] * Draws(row["prefix"]).gammas(np.array([row["shape"]]), [row["id"]])[0])


@udtf(returnType="id: bigint, v: double")
class InvGaussianTable:
    """Rows (prefix, id, mean, shape): one inverse Gaussian each."""

    def eval(self, row):
        yield row["id"], float(Draws(row["prefix"]).inv_gaussians(np.array([row["mean"]]), row["shape"], [row["id"]])[0])


@udtf(returnType="key: bigint, k: int, p: double")
class DirichletTable:
    """Rows (prefix, key, k, alpha) partitioned by key: one Dirichlet vector for each key."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["prefix"], row["key"], row["k"], row["alpha"]))

    def terminate(self):
        rows = sorted(self.rows, key=lambda r: r[2])
        if rows:
            g = Draws(rows[0][0]).gammas(np.array([r[3] for r in rows]), [key for _, key, _, _ in rows], [k for _, _, k, _ in rows])
            for (_, key, k, _), v in zip(rows, g / np.cumsum(g)[-1], strict=True):
                yield key, k, float(v)


@udtf(returnType="key: bigint, k: int")
class CategoricalTable:
    """Rows (prefix, key, k, weight) partitioned by key: one place drawn for each key."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["prefix"], row["key"], row["k"], row["weight"]))

    def terminate(self):
        rows = sorted(self.rows, key=lambda r: r[2])
        if rows:
            at = pick_cdf(np.array([[r[3] for r in rows]]), Draws(rows[0][0]).uniforms([rows[0][1]]))[0]
            yield rows[0][1], rows[int(at)][2]


TABLES = {"chainframe_normal": NormalTable, "chainframe_gamma": GammaTable, "chainframe_inv_gaussian": InvGaussianTable, "chainframe_dirichlet": DirichletTable, "chainframe_categorical": CategoricalTable}


def register(spark: SparkSession) -> None:
    """Makes the table functions known to SQL."""
    for name, f in TABLES.items():
        spark.udtf.register(name, f)


def draw(params: DataFrame, name: str, key: str) -> DataFrame:
    """Rows drawn by the table function ``name`` from ``params``, partitioned by ``key``."""
    spark = params.sparkSession
    register(spark)
    params.createOrReplaceTempView(f"{name}_params")
    return spark.sql(f"select * from {name}(table({name}_params) partition by {key})")
