"""Driver loop of a chain: clocks, trace, burn-in, thinning, resume, stop rule, and planning of state and runtime."""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from chainframe.sources.versioned import VersionedTable, read_text, write_text

TRACE = "chain int, iter int, param string, idx array<int>, value double"


@dataclass
class ChainResult:
    state: object
    rows: list[tuple]
    timings: list[tuple[str, int, float]]
    status: str = "ok"
    cause: str = ""

    def trace(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, TRACE)

    def seconds(self, first: int = 5) -> tuple[float, float]:
        """Start time, and mean time of the first sweeps."""
        sweeps = [s for phase, i, s in self.timings if phase == "iter" and i <= first]
        return sum(s for phase, _, s in self.timings if phase == "init"), sum(sweeps) / max(1, len(sweeps))


@dataclass
class ChainRunner:
    """``init() -> state``; ``sweep(state, i) -> state``; ``rows(state, i)`` gives trace rows.

    A sweep is one or two jobs over a plan whose shape does not depend on i.  ``stop(rows, i)`` may end the chain early.  ``save`` and
    ``load`` (state to and from values that JSON holds) allow a stop and a resume with the same chain, as draws are addressed by sweep;
    ``checkpoint`` is a path that Spark can write.
    """

    init: Callable[[], object]
    sweep: Callable[[object, int], object]
    rows: Callable[[object, int], list[tuple]]
    n_iter: int = 5
    burn: int = 0
    thin: int = 1
    stop: Callable[[list[tuple], int], bool] | None = None
    checkpoint: str | None = None
    checkpoint_every: int = 5
    save: Callable[[object], object] | None = None
    load: Callable[[object], object] | None = None
    timings: list[tuple[str, int, float]] = field(default_factory=list)

    def run(self) -> ChainResult:
        began = time.perf_counter()
        first, state, kept = 1, None, []
        if self.checkpoint and not (self.save and self.load):
            raise ValueError("this chain cannot be resumed: it has no form to save its state in")
        saved = read_text(SparkSession.active(), self.checkpoint) if self.checkpoint else None
        if saved:
            saved = json.loads(saved)
            first, state, kept = saved["iter"] + 1, self.load(saved["state"]), [tuple(r) for r in saved["rows"]]
        else:
            state = self.init()
        self.timings.append(("init", 0, time.perf_counter() - began))
        for i in range(first, self.n_iter + 1):
            began = time.perf_counter()
            state = self.sweep(state, i)
            self.timings.append(("iter", i, time.perf_counter() - began))
            if i > self.burn and (i - self.burn - 1) % self.thin == 0:
                kept += self.rows(state, i)
            if self.checkpoint and self.save and i % self.checkpoint_every == 0:
                write_text(SparkSession.active(), self.checkpoint, json.dumps({"iter": i, "state": self.save(state), "rows": kept}))
            if self.stop and self.stop(kept, i):
                break
        return ChainResult(state, kept, self.timings)


def several(make: Callable[[int], ChainRunner], chains: int) -> list[ChainResult]:
    """Independent chains, addressed by their number."""
    return [make(c).run() for c in range(chains)]


class Materializer:
    """Keeps a state table between sweeps: cached, or as a versioned Parquet table on shared storage that cuts the plan."""

    def __init__(self, spark: SparkSession, name: str, mode: str = "parquet", every: int = 1):
        self.mode, self.every, self.table, self.held = mode, every, VersionedTable(spark, name), []

    def keep(self, df: DataFrame, i: int) -> DataFrame:
        if self.mode == "parquet" and i % self.every == 0:
            out = self.table.write(df, i)
        elif self.mode == "none":
            return df
        else:
            out = df.persist()
            self.held.append(out)
        while len(self.held) > 2:
            self.held.pop(0).unpersist()
        return out


def size_in_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of a plan's output."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def decide_materialization(df: DataFrame, reuse: int, memory_bytes: int = 4 << 30, cheap_bytes: int = 64 << 20) -> str:
    """``none`` where a table is read once or is cheap, ``memory`` where it fits, else ``parquet``."""
    n = size_in_bytes(df)
    if reuse <= 1 or n <= cheap_bytes and reuse <= 2:
        return "none"
    return "memory" if n <= memory_bytes else "parquet"


def runtime_for(d: int, k: int, native_terms: int = 400) -> str:
    """Expressions for small densities, matrix products over Arrow batches beyond."""
    return "native" if k * d * (d + 1) // 2 <= native_terms else "arrow"


def broadcast_or_partition(model_bytes: int, limit: int = 1 << 30) -> str:
    """A model beyond ``limit`` is range-partitioned by word and joined instead of sent to every executor."""
    return "broadcast" if model_bytes <= limit else "partition"
