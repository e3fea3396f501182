"""Registry of the engine's queries and of the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from chainframe.catalogue.registry import QUERIES, SQL
from chainframe.catalogue import accuracy, chains, corpora, helpers, lasso, mixture, sequences, variates  # noqa: F401  they register


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parameters (k, pi, mu, sigma) of a mixture of the embeddings after five sweeps."""
    return chains.flagship(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
