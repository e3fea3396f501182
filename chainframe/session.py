"""A Spark session with the settings that the engine is tested with."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession


def build(app: str = "chainframe", master: str | None = None, shuffle_partitions: int | None = None, shared_dir: str | None = None) -> SparkSession:
    """Arrow transfer, adaptive execution, UTC, and one thread for each numeric kernel (tasks run side by side already).

    ``shared_dir`` names the folder for states and cut lineages; a cluster must have one.  An existing session is taken as it is.
    """
    os.environ.setdefault("OMP_NUM_THREADS", "1")
    conf = {"spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true", "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.executorEnv.OMP_NUM_THREADS": "1"}
    if master:
        conf["spark.master"] = master
    if shuffle_partitions:
        conf["spark.sql.shuffle.partitions"] = str(shuffle_partitions)
    if shared_dir:
        conf["spark.checkpoint.dir"] = shared_dir
    return SparkSession.builder.appName(app).config(map=conf).getOrCreate()
