"""Reading tables, shared scratch tables and connected components."""

from __future__ import annotations

import gc
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadfactor.plans.layout import folder


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stored(frame: DataFrame) -> DataFrame:
    """Write ``frame`` as Parquet in the shared folder and read it back.

    Cuts the lineage at a copy that outlives any executor.  The shuffles behind it are no longer
    needed, but Spark deletes their files only when the driver's JVM collects its references;
    asking for that here keeps local disks from filling up over many steps.
    """
    spark = frame.sparkSession
    path = f"{folder(spark)}/scratch-{uuid.uuid4().hex}"
    schema = frame.schema
    frame.write.option("compression", "zstd").parquet(path)
    del frame
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    return spark.read.schema(schema).parquet(path)


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Smallest node reachable from each node of ``edges(a, b)``: rows (node, component).

    Alternates two star contractions until nothing moves.  A hub's minimum is a partial aggregate.
    Minima are written before they are joined, so both sides of that join are plain exchanges: it
    is a broadcast while the minima are few, and else a join whose hub rows adaptive execution
    deals to several tasks.  Loops and repeated edges are allowed; an empty input gives no rows.
    """
    links = stored(
        edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    )

    def mark_of(x):
        return tuple(x.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    last = mark_of(links)
    for _ in range(rounds if last[0] else 0):
        both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = stored(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = stored(large.where("u <> v").distinct())
        least = stored(large.groupBy("u").agg(F.min("v").alias("m")))
        small = large.join(least, "u")
        links = stored(
            small.select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
            .select("e.u", "e.v")
            .where("u <> v")
            .distinct()
        )
        mark = mark_of(links)
        if mark == last:
            break
        last = mark
    else:
        if last[0]:
            raise RuntimeError(f"components still moving after {rounds} rounds")
    roots = links.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return links.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)


def settle(n: int, left: np.ndarray, right: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Smallest index reachable over the edges, by hooking and pointer jumping; ``label`` is the state so far."""
    while True:
        a, b = label[left], label[right]
        open_ = a != b
        if not open_.any():
            return label
        left, right, a, b = left[open_], right[open_], a[open_], b[open_]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while True:
            up = label[label]
            if (up == label).all():
                break
            label = up
