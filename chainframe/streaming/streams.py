"""Structured Streaming over an events-like stream (event_id, ts, user_id, event_type, value).

``windowed_stats`` is the same plan over a stream and over a table, so the table gives its oracle.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chainframe.models import gmm


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of the Parquet files of a folder, with the schema of what lies there."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def clean(events: DataFrame, delay: str = "10 minutes", key: str = "event_id", ts: str = "ts") -> DataFrame:
    """Time without zone becomes a timestamp, as watermarks need one.  Late rows are dropped after ``delay``; a repeated key within it counts once (state is dropped with the watermark)."""
    events = events.withColumn(ts, F.col(ts).cast("timestamp"))
    if not events.isStreaming:
        return events.dropDuplicates([key])
    return events.withWatermark(ts, delay).dropDuplicatesWithinWatermark([key])


def windowed_stats(events: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "30 minutes", gap: str = "10 minutes", delay: str | None = "10 minutes", value: str = "value", ts: str = "ts") -> DataFrame:
    """(start, end, n, s, ss) per tumbling, sliding or session window; values in hundredths, so sums are exact.

    Session windows are kept per user.  ``delay`` is None where the stream has its watermark already (after ``clean``).
    """
    if dict(events.dtypes)[ts] != "timestamp":
        events = events.withColumn(ts, F.col(ts).cast("timestamp"))
    base = events.withWatermark(ts, delay) if events.isStreaming and delay else events
    v = F.floor(F.col(value) * 100.0 + 0.5).cast("long")
    keys = [F.window(ts, size)] if kind == "tumbling" else [F.window(ts, size, slide)] if kind == "sliding" else [F.session_window(ts, gap).alias("window"), F.col("user_id")]
    sums = base.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum(v).alias("s"), F.sum(v * v).alias("ss"))
    extra = ["user_id"] if kind == "session" else []
    return sums.select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), *extra, "n", "s", "ss")


def hmm_filter(symbols: DataFrame, emit: np.ndarray, trans: np.ndarray, start: np.ndarray, idle_ms: int | None = None) -> DataFrame:
    """Stateful forward filter per user with a fixed model: (user_id, n, probs) after each batch.

    ``symbols`` (user_id, ts, event_id, w); the state is the filtered distribution, K numbers per user; with ``idle_ms`` it is dropped
    after that time without events (for continuous triggers: a run over what is available would wait for the time-outs).
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, p = state.get if state.exists else (0, None)
        p = None if p is None else np.array(p)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for w in rows["w"]:
            p = (start if p is None else p @ trans) * emit[:, int(w) - 1]
            p, n = p / p.sum(), n + 1
        state.update((n, p.tolist()))
        if idle_ms:
            state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame([{"user_id": key[0], "n": n, "probs": p.tolist()}])

    out = "user_id long, n long, probs array<double>"
    return symbols.groupBy("user_id").applyInPandasWithState(run, out, "n long, p array<double>", "update", GroupStateTimeout.ProcessingTimeTimeout if idle_ms else GroupStateTimeout.NoTimeout)


def online_chain(points: DataFrame, spec: gmm.Spec, h: gmm.Hyper, model: gmm.Model, on_model: Callable[[gmm.Model, int], None], checkpoint: str):
    """One sweep per micro-batch on running statistics: a bounded state (K rows of sums) on the driver.

    Not exact as a chain: earlier points keep the members they were drawn.  Returns the started query.
    """
    from chainframe.styles import dataflow

    held = {"model": model, "stats": gmm.Stats(np.zeros(spec.k, object), np.zeros((spec.k, spec.d), object), np.zeros((spec.k, len(gmm.triangle(spec.d))), object)), "done": -1}

    def batch(df: DataFrame, i: int) -> None:
        if i <= held["done"]:  # a batch that is given again after a failure
            return
        new = gmm.collect_stats(dataflow.gmm_sweep(df, held["model"], spec, i + 1), spec)
        old = held["stats"]
        held["stats"] = gmm.Stats(old.n + new.n, old.s1 + new.s1, old.s2 + new.s2)
        held["model"] = gmm.draw_params(held["stats"], held["model"], h, spec, i + 1)
        held["done"] = i
        on_model(held["model"], i)

    return points.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
