"""Growing logs: counts, windows, sessions and dwell times over Structured Streaming."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadfactor.plans.layout import folder
from dyadfactor.sources.dyads import event_item

LATE = "40 days"


def source(spark: SparkSession, path: str, late: str = LATE) -> DataFrame:
    """A Parquet log as a stream with a watermark on ``ts``."""
    schema = spark.read.parquet(path).schema
    parent, name = path.rstrip("/").rsplit("/", 1)
    return spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(parent).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def counts(log: DataFrame) -> DataFrame:
    return log.groupBy("user_id", event_item().alias("item")).agg(F.count("*").alias("n"))


def windows(log: DataFrame, width: str = "7 days") -> DataFrame:
    x = log.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return x.select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(log: DataFrame, gap: str = "2 hours") -> DataFrame:
    x = log.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return x.select("user_id", F.col("w.start").alias("start"), "n")


def dwell_sums(log: DataFrame) -> DataFrame:
    """(user_id, events, first, last): the state from which dwell totals follow (last minus first)."""
    return log.groupBy("user_id").agg(F.count("*").alias("events"), F.min("ts").alias("first"), F.max("ts").alias("last"))


def replay(frame: DataFrame, mode: str = "complete") -> DataFrame:
    """Run a stream over what there is and return its result; the sink is a table in the shared folder."""
    spark = frame.sparkSession
    base = f"{folder(spark)}/stream-{uuid.uuid4().hex}"
    schema = frame.schema

    def put(batch, number):
        batch.write.mode("overwrite").parquet(f"{base}/out")

    spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{base}/out")
    query = frame.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/state").foreachBatch(put).start()
    query.awaitTermination()
    return spark.read.schema(schema).parquet(f"{base}/out")


def replay_updates(frame: DataFrame, keys: list[str]) -> DataFrame:
    """Run a stream in update mode and return the last row of every key."""
    spark = frame.sparkSession
    base = f"{folder(spark)}/stream-{uuid.uuid4().hex}"
    schema = frame.schema

    def put(batch, number):
        batch.withColumn("_batch", F.lit(number)).write.mode("append").parquet(f"{base}/out")

    spark.createDataFrame([], schema).withColumn("_batch", F.lit(0)).write.parquet(f"{base}/out")
    query = frame.writeStream.outputMode("update").trigger(availableNow=True).option("checkpointLocation", f"{base}/state").foreachBatch(put).start()
    query.awaitTermination()
    rows = spark.read.parquet(f"{base}/out")
    rest = [c for c in frame.columns if c not in keys]
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "_batch").alias("r"))
    return last.select(*keys, "r.*").select(*frame.columns)


def replay_appended(frame: DataFrame) -> DataFrame:
    """Run a stream that only adds rows and return them all."""
    spark = frame.sparkSession
    base = f"{folder(spark)}/stream-{uuid.uuid4().hex}"
    spark.createDataFrame([], frame.schema).write.parquet(f"{base}/out")

    def put(batch, number):
        batch.write.mode("append").parquet(f"{base}/out")

    frame.writeStream.outputMode("append").trigger(availableNow=True).option("checkpointLocation", f"{base}/state").foreachBatch(put).start().awaitTermination()
    return spark.read.schema(frame.schema).parquet(f"{base}/out")


def in_batches(spark: SparkSession, parts: list[DataFrame], late: str) -> DataFrame:
    """Frames as one stream, a batch each in the order given, with a watermark on ``ts``."""
    path = f"{folder(spark)}/feed-{uuid.uuid4().hex}"
    for part in parts:  # a file's time orders the batches
        part.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", late)


def once(log: DataFrame, keys: list[str]) -> DataFrame:
    """Rows without repeats of a key within the watermark."""
    return log.dropDuplicatesWithinWatermark(keys)


def dwell_state(log: DataFrame) -> DataFrame:
    """(user_id, events, seconds): time between a user's first and last event, kept as state by user.

    Events may come in any order and in any number of batches.
    """
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        import pandas as pd

        frames = [f for f in frames if len(f)]
        n, lo, hi = state.get if state.exists else (0, None, None)
        for frame in frames:
            at = frame["at"]
            n += len(at)
            lo = int(at.min()) if lo is None else min(lo, int(at.min()))
            hi = int(at.max()) if hi is None else max(hi, int(at.max()))
        state.update((n, lo, hi))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "seconds": [(hi - lo) / 1e6]})

    at = log.select("user_id", F.unix_micros("ts").alias("at"))
    out = "user_id long, events long, seconds double"
    return at.groupBy("user_id").applyInPandasWithState(step, out, "n long, lo long, hi long", "update", GroupStateTimeout.NoTimeout)


def merge_counts(old: DataFrame, delta: DataFrame) -> DataFrame:
    """Counts after a batch: old and new rows added by key."""
    return old.unionByName(delta).groupBy("user_id", "item").agg(F.sum("n").alias("n"))
