"""Weak scaling, speed-ups and run-to-run noise (C6-C8): data grow in the ratios 1 : 4 : 20, as the machines of the reference do."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def replicate(points: DataFrame, times: int) -> DataFrame:
    """``times`` copies of every row with ids of their own; draws differ between copies, as they are addressed by id."""
    copies = points.sparkSession.range(times).select(F.col("id").alias("copy"))
    return points.crossJoin(F.broadcast(copies)).withColumn("id", F.concat_ws("#", F.col("id").cast("string"), F.col("copy").cast("string"))).drop("copy")


def weak_scaling(points: DataFrame, fit: Callable[[DataFrame], object], ratios: tuple[int, ...] = (1, 4, 20)) -> DataFrame:
    """(ratio, rows, init_s, iter_s, iter_s_per_million) of a chain on 1, 4 and 20 times the data; flat last column: cost in proportion."""
    out = []
    for r in ratios:
        data = replicate(points, r).persist()
        n = data.count()
        init, sweep = fit(data).seconds()
        data.unpersist()
        out.append((r, n, float(init), float(sweep), float(sweep * 1e6 / n)))
    return points.sparkSession.createDataFrame(out, "ratio int, rows long, init_s double, iter_s double, iter_s_per_million double")


def speedups(times: dict[str, float], against: str) -> dict[str, float]:
    """Time of ``against`` over that of each other code."""
    return {k: times[against] / v for k, v in times.items() if k != against}
