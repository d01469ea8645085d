"""Job figures from Spark's own counters, scaling measures, and the cost breakdown."""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from dyadfactor.operators import factor as fc


class Meter:
    """Elapsed and summed time, bytes read, written and shuffled of the jobs run inside ``measure``."""

    def __init__(self, spark: SparkSession):
        self.spark, self.rows = spark, []

    @contextmanager
    def measure(self, component: str):
        sc = self.spark.sparkContext
        group = uuid.uuid4().hex
        sc.setJobGroup(group, component)
        began = time.perf_counter()
        yield
        elapsed = time.perf_counter() - began
        sc._jsc.sc().listenerBus().waitUntilEmpty(10_000)
        stages = {s for j in sc.statusTracker().getJobIdsForGroup(group) for s in sc.statusTracker().getJobInfo(j).stageIds}
        got = {"elapsed_s": elapsed, "task_time_s": 0.0, "read_bytes": 0.0, "written_bytes": 0.0, "shuffle_bytes": 0.0, "shuffle_records": 0.0}
        store = sc._jsc.sc().statusStore()
        for s in stages:
            try:
                d = store.lastStageAttempt(s)
            except Exception:  # a stage that was skipped has no attempt
                continue
            for name, value in (("task_time_s", d.executorRunTime() / 1000), ("read_bytes", d.inputBytes()), ("written_bytes", d.outputBytes()), ("shuffle_bytes", d.shuffleWriteBytes()), ("shuffle_records", d.shuffleWriteRecords())):
                got[name] += value
        self.rows += [(component, k, float(v)) for k, v in got.items()]

    def frame(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, "component string, metric string, value double")


def force(frame: DataFrame) -> None:
    frame.write.format("noop").mode("overwrite").save()


def breakdown(a, w, h, k) -> DataFrame:
    """(component, metric, value) of the three parts of a Gaussian H half-update."""
    meter = Meter(a.sparkSession)
    with meter.measure("numerator"):
        x = fc.numerator(a, w, h, "H", fc.Gaussian(), k)
        force(x)
    with meter.measure("denominator"):  # a large k x k matrix is worked out while the plan is built
        y = fc.apply_small(fc.gram(w, "w", k), h, "h", k)
        force(y)
    x, y = x.persist(), y.select("j", "h", "y").persist()
    force(x), force(y)
    with meter.measure("ratio"):
        force(fc.multiply_ratio(y.join(x, "j", "left"), "h", "j", None, k))
    x.unpersist(), y.unpersist()
    return meter.frame()


def size_on_disk(spark: SparkSession, path: str) -> int:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def linear_fit(points: DataFrame) -> DataFrame:
    """(slope, intercept, r2) of y on x."""
    return points.agg(F.regr_slope("y", "x").alias("slope"), F.regr_intercept("y", "x").alias("intercept"), F.regr_r2("y", "x").alias("r2"))


def _relative(points: DataFrame) -> DataFrame:
    """y over the y at the smallest x; a sweep has few points."""
    first = points.agg(F.min_by("y", "x").alias("y0"))
    return points.crossJoin(F.broadcast(first)).select("x", (F.col("y") / F.col("y0")).alias("y"))


def normalised_slope(points: DataFrame) -> DataFrame:
    return _relative(points).agg(F.regr_slope("y", "x").alias("slope"))


def growth(points: DataFrame) -> DataFrame:
    return _relative(points).withColumnRenamed("y", "ratio")


def speedup(points: DataFrame) -> DataFrame:
    return _relative(points).select("x", (1 / F.col("y")).alias("speedup"))


def loss_change(history: DataFrame) -> DataFrame:
    """(iteration, loss, change, smooth): step changes and a mean over three iterations."""
    w = Window.orderBy("iteration")  # one row per iteration
    return history.withColumn("change", F.col("loss") - F.lag("loss").over(w)).withColumn("smooth", F.avg("loss").over(w.rowsBetween(-2, 0)))
