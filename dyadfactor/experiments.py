"""The published cost and scaling experiments as measured runs over random matrices and the given tables.

Each function returns a small table of measured rows; ``metrics`` turns them into slopes, growth
and speedup.  Matrices are written before the clock starts, and a first run warms the session up.
"""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from dyadfactor.operators import factor as fc
from dyadfactor.operators import fit as ft
from dyadfactor.operators import metrics as mt
from dyadfactor.plans import layout
from dyadfactor.sources import dyads as dy

#: The published default is 2^17 x 2^16; each side is a sixteenth of it here.
ROWS, COLUMNS = 1 << 13, 1 << 12
DENSE, SPARSE = 2.0**-7, 2.0**-10


def matrix(spark: SparkSession, density: float, m: int = ROWS, n: int = COLUMNS) -> DataFrame:
    return layout.written(dy.random_dyads(spark, m, n, density))


def started(a: DataFrame, k: int):
    return [layout.written(x) for x in fc.start(a, k)]


def seconds(job) -> float:
    began = time.perf_counter()
    job()
    return time.perf_counter() - began


def one_iteration(a, k, plan="shuffle"):
    """Both half-updates, each written."""
    w, h = started(a, k)

    def job():
        layout.discard(*ft.iterate(a, k, fc.Gaussian(), 1, w, h, plan))

    return job


def component_cost(spark, ranks=(8, 32, 128), densities=(DENSE, SPARSE), m=ROWS, n=COLUMNS) -> DataFrame:
    """(density, k, component, metric, value) of the three parts of a Gaussian H half-update."""
    rows = []
    for density in densities:
        a = matrix(spark, density, m, n)
        for k in ranks:
            w, h = started(a, k)
            if not rows:
                mt.breakdown(a, w, h, k)  # warm-up
            rows += [(float(density), k, r.component, r.metric, r.value) for r in mt.breakdown(a, w, h, k).collect()]
            layout.discard(w, h)
        layout.discard(a)
    return spark.createDataFrame(rows, "density double, k int, component string, metric string, value double")


def time_by_nonzeros(spark, k=8, powers=(-8, -7, -6, -5, -4), m=ROWS, n=COLUMNS) -> DataFrame:
    """(x, y): cells of the matrix and seconds of one iteration."""
    rows = []
    for p in powers:
        a = matrix(spark, 2.0**p, m, n)
        if not rows:
            one_iteration(a, k)()
        rows.append((float(a.count()), seconds(one_iteration(a, k))))
        layout.discard(a)
    return spark.createDataFrame(rows, "x double, y double")


def time_by_rank(spark, ranks=(8, 32, 128, 512), densities=(DENSE, SPARSE), m=ROWS, n=COLUMNS) -> DataFrame:
    """(density, x, y): rank and seconds of one iteration."""
    rows = []
    for density in densities:
        a = matrix(spark, density, m, n)
        for k in ranks:
            if not rows:
                one_iteration(a, k)()
            rows.append((float(density), float(k), seconds(one_iteration(a, k))))
        layout.discard(a)
    return spark.createDataFrame(rows, "density double, x double, y double")


@contextmanager
def at_most(spark, tasks: int):
    """Exchanges of at most so many partitions; the session's own number comes back afterwards."""
    old = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(tasks))
    try:
        yield
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)


def time_by_tasks(spark, workers=(1, 2, 4, 8), k=32, densities=(DENSE, SPARSE), m=ROWS, n=COLUMNS) -> DataFrame:
    """(density, x, y): tasks that may run at once and seconds of one iteration.

    One session stands for clusters of 1 to 8 workers by the number of partitions of every table
    and exchange; ``experiments.py`` at the top measures sessions of their own.
    """
    rows = []
    for density in densities:
        a = matrix(spark, density, m, n)
        for v in workers:
            with at_most(spark, v):
                few = layout.written(a.repartition(v))
                if not rows:
                    one_iteration(few, k)()
                rows.append((float(density), float(v), seconds(one_iteration(few, k))))
                layout.discard(few)
        layout.discard(a)
    return spark.createDataFrame(rows, "density double, x double, y double")


def time_by_iterations(spark, a, k=10, counts=(1, 2, 3, 6)) -> DataFrame:
    """(method, x, y): iterations and seconds, in one fit and with a restart for every iteration."""
    ft.fit(a, k, fc.Gaussian(), 1)
    rows = []
    for t in counts:
        rows.append(("one_fit", float(t), seconds(lambda t=t: layout.discard(*ft.fit(a, k, fc.Gaussian(), t)[:2]))))
        rows.append(("restarting", float(t), seconds(lambda t=t: layout.discard(*ft.fit_restarting(a, k, fc.Gaussian(), t)))))
    return spark.createDataFrame(rows, "method string, x double, y double")


def job_figures(spark, a, k, model=None) -> DataFrame:
    """(component, metric, value): elapsed, summed time and bytes of one iteration."""
    meter = mt.Meter(spark)
    job = one_iteration(a, k)
    with meter.measure("iteration"):
        job()
    return meter.frame()


def time_by_real_rank(spark, a, ranks=(10, 40, 70, 100)) -> DataFrame:
    """(k, metric, value) of one iteration over a real matrix."""
    one_iteration(a, ranks[0])()
    rows = [(k, r.metric, r.value) for k in ranks for r in job_figures(spark, a, k).collect()]
    return spark.createDataFrame(rows, "k int, metric string, value double")


def time_by_period(spark, cells: DataFrame, periods, k=10) -> DataFrame:
    """(period, m, n, nonzeros, bytes, metric, value) of one iteration over growing periods; ``cells`` has a period column."""
    rows = []
    for period in periods:
        a = layout.written(cells.where(cells["period"] == period).select("i", "j", "a"))
        size, shape = mt.size_on_disk(spark, a.scratch_path), layout.stats(a)
        if not rows:
            one_iteration(a, k)()
        rows += [(period, shape["m"], shape["n"], shape["nnz"], size, r.metric, r.value) for r in job_figures(spark, a, k).collect()]
        layout.discard(a)
    return spark.createDataFrame(rows, "period string, m long, n long, nonzeros long, bytes long, metric string, value double")


def library_growth(spark, sides=(8, 9, 10, 11), density=DENSE, k=8, most_pairs=4096) -> DataFrame:
    """(m, n, pairs, outcome, seconds): one product by the generic block library against the own plan on growing matrices.

    The library refuses a size whose block pairs exceed its bound, where the published one failed.
    """
    rows = []
    for p in sides:
        m, n = 2 << p, 1 << p
        a = matrix(spark, density, m, n)
        _, h = started(a, k)
        pairs = -(-m // 64) * -(-n // 64)

        def library(a=a, h=h):
            left = layout.to_blocks(a, "i", "j", "a", 64, "bi", "bk")
            thin = h.selectExpr("j", "posexplode(h) as (f, v)")
            mt.force(layout.block_multiply(left, layout.to_blocks(thin, "j", "f", "v", 64, "bk", "bj"), 64, most_pairs))

        try:
            rows.append((m, n, pairs, "library", seconds(library)))
        except ValueError:
            rows.append((m, n, pairs, "library refused", None))
        rows.append((m, n, pairs, "own plan", seconds(lambda a=a, h=h: mt.force(layout.product(a, h, "i", "j", "h", k)))))
        layout.discard(a)
    return spark.createDataFrame(rows, "m long, n long, pairs long, outcome string, seconds double")


def extrapolated(spark, k=10, p=1000) -> DataFrame:
    """(plan, component, records, bytes, flops): what one half-update of the largest published matrix would move, by the cost model only."""
    m, n, nnz = 43_900_000, 769_000_000, 4_380_000_000  # fixed values: the largest published shape
    rows = [(plan, *r) for plan in ("shuffle", "colocated", "grid", "long", "factor_major") for r in layout.cost_rows(m, n, nnz, k, p, plan)]
    return spark.createDataFrame(rows, "plan string, component string, records long, bytes long, flops long")


def summary(spark) -> DataFrame:
    """(measure, value): the shapes of the published curves, from measured runs at the reduced size."""
    rows = []
    fit = mt.linear_fit(time_by_nonzeros(spark)).first()
    rows.append(("r2 of seconds on nonzeros", fit.r2))
    ranks = time_by_rank(spark).collect()
    for density in (DENSE, SPARSE):
        points = spark.createDataFrame([(r.x, r.y) for r in ranks if r.density == density], "x double, y double")
        grown = max(mt.growth(points).collect(), key=lambda r: r.x)
        rows.append((f"growth of seconds for 64 times the rank at density {density:g}", grown.ratio))
    tasks = time_by_tasks(spark).collect()
    for density in (DENSE, SPARSE):
        points = spark.createDataFrame([(r.x, r.y) for r in tasks if r.density == density], "x double, y double")
        best = max(mt.speedup(points).collect(), key=lambda r: r.x)
        rows.append((f"speedup of 8 tasks at density {density:g}", best.speedup))
    return spark.createDataFrame([(m, float(v)) for m, v in rows], "measure string, value double")
