"""The reference's experiment grid on the given tables: every model in every style and granularity, start and sweep times, failures.

``python experiments.py [sf_dir] [seconds per cell]`` prints a table for each figure.  A cell that does not finish in its time is reported as
``fail`` with its cause, as the reference does.  Sizes are chosen so that the naive forms (element tuples, one model copy per
edge) still run; the ratios between cells are what is compared, not the absolute times.
"""

from __future__ import annotations

import os
import sys
from collections.abc import Callable
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ.setdefault("OMP_NUM_THREADS", "1")

#: Sweeps that a mean is taken of, as in the reference.
SWEEPS = 5


def grid(spark, sf: str, limit: float) -> list[tuple[str, str, str, float | None, float | None]]:
    """(figure, code, status, init seconds, seconds per sweep) of every cell."""
    from pyspark.sql import functions as F

    from chainframe.catalogue import accuracy
    from chainframe.catalogue.corpora import V
    from chainframe.models import blasso, gmm, hmm, lda
    from chainframe.plans import fits, metrics
    from chainframe.sources import synth, tables

    out = []

    def cell(figure: str, code: str, run: Callable) -> None:
        g = metrics.guard(spark, run, limit)
        init, sweep = g.value.seconds(SWEEPS) if g.status == "ok" else (None, None)
        out.append((figure, code, g.status if g.status == "ok" else f"fail ({g.cause})", init, sweep))
        print(figure, code, out[-1][2:], flush=True)

    points = accuracy.planted_points(spark, sf, 10, 10).select("id", "q").repartition(16).persist()
    points.count()
    s10 = gmm.Spec(10, 10, bits=synth.PLANT_BITS, rng="counter")
    for style, forms in fits.FORMS["gmm"].items():
        for form in forms:
            cell("1 mixture 10-d", f"{style} {form}", lambda s=style, g=form: fits.fit_gmm(points, s10, s, None if s != "dataflow" else "native", n_iter=SWEEPS, granularity=g))
    for runtime in ("arrow", "python"):
        cell("1 mixture 10-d", f"dataflow {runtime}", lambda r=runtime: fits.fit_gmm(points, s10, "dataflow", r, n_iter=SWEEPS))
    points.unpersist()
    ids = tables.load(spark, sf, "customer").select(F.col("c_custkey").alias("id"))
    p100 = synth.planted_mixture(ids, 10, 100, rng_kind="counter").select("id", "q").persist()
    s100 = gmm.Spec(10, 100, bits=synth.PLANT_BITS, rng="counter")
    for style, forms in fits.FORMS["gmm"].items():
        for form in forms:
            cell("1 mixture 100-d", f"{style} {form}", lambda s=style, g=form: fits.fit_gmm(p100, s100, s, None if s != "dataflow" else "native", n_iter=SWEEPS, granularity=g))
    cell("1 mixture 100-d", "dataflow arrow", lambda: fits.fit_gmm(p100, s100, "dataflow", "arrow", n_iter=SWEEPS))

    for p in (60, 1000):
        design = tables.lasso_design(spark, sf, p).persist()
        design.count()
        for style, forms in fits.FORMS["blasso"].items():
            for form in forms:
                cell(f"2 Lasso p={p}", f"{style} {form}", lambda s=style, g=form, p=p, x=design: fits.fit_blasso(x, blasso.Spec(p, rng="counter"), s, granularity=g, n_iter=SWEEPS))
        cell(f"2 Lasso p={p}", "dataflow python", lambda p=p, x=design: fits.fit_blasso(x, blasso.Spec(p, rng="counter"), "dataflow", gram="blocked", runtime="python", n_iter=SWEEPS))
        cell(f"2 Lasso p={p}", "superblock, Gram residuals", lambda p=p, x=design: fits.fit_blasso(x, blasso.Spec(p, rng="counter"), "superblock", "gram", n_iter=SWEEPS))
        design.unpersist()

    words = accuracy.pairs(spark, sf, 2000).persist()  # spliced pairs, as the reference makes its corpus
    words.count()
    h, t = hmm.Spec(20, V, rng="counter"), lda.Spec(100, V, rng="counter")
    for style, forms in fits.FORMS["hmm"].items():
        for form in forms:
            cell("3 HMM K=20 V=10000", f"{style} {form}", lambda s=style, g=form: fits.fit_hmm(words, h, s, g, n_iter=SWEEPS))
    for runtime in ("arrow", "python"):
        cell("3 HMM K=20 V=10000", f"dataflow document {runtime}", lambda r=runtime: fits.fit_hmm(words, h, "dataflow", "document", r, n_iter=SWEEPS))
    for style, forms in fits.FORMS["lda"].items():
        for form in forms:
            cell("4 topics T=100 V=10000", f"{style} {form}", lambda s=style, g=form: fits.fit_lda(words, t, s, g, n_iter=SWEEPS))
    cell("4 topics T=100 V=10000", "dataflow document python", lambda: fits.fit_lda(words, t, "dataflow", "document", SWEEPS, "python"))
    words.unpersist()

    censored = synth.censor(tables.points(spark, sf, 10)).select("id", "q").persist()
    s = gmm.Spec(10, 10, rng="counter")
    for style, forms in fits.FORMS["impute"].items():
        for form in forms:
            cell("5 imputation 10-d", f"{style} {form}", lambda st=style, g=form: fits.fit_impute(censored, s, st, n_iter=SWEEPS, granularity=g))
    for runtime in ("arrow", "python"):
        cell("5 imputation 10-d", f"dataflow {runtime}", lambda r=runtime: fits.fit_impute(censored, s, "dataflow", r, n_iter=SWEEPS))
    return out


def main() -> None:
    from pyspark.sql import SparkSession

    sf = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    limit = float(sys.argv[2]) if len(sys.argv) > 2 else 60.0
    conf = {"spark.master": f"local[{os.environ.get('BENCH_CPUS', '8')}]", "spark.sql.shuffle.partitions": "8", "spark.driver.memory": "16g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC"}
    spark = SparkSession.builder.config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    rows = grid(spark, sf, limit)
    print("\n| workload | code | status | start s | sweep s |\n| --- | --- | --- | --- | --- |")
    for figure, code, status, init, sweep in rows:
        print(f"| {figure} | {code} | {status} | {'-' if init is None else f'{init:.2f}'} | {'-' if sweep is None else f'{sweep:.2f}'} |")


if __name__ == "__main__":
    main()
