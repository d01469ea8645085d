"""Dyadic measurements: reading, checking, indexing and building them from tables and logs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from dyadfactor.functions.vectors import portable_unit
from dyadfactor.plans.layout import copied, discard, written

WORD = "[a-z]+"


def read_dyads(spark: SparkSession, path: str, format: str = "parquet", row="i", col="j", value="a") -> DataFrame:
    reader = spark.read.option("header", True).option("inferSchema", True) if format == "csv" else spark.read
    return reader.format(format).load(path).select(F.col(row).alias("i"), F.col(col).alias("j"), F.col(value).cast("double").alias("a"))


def validate_dyads(dyads: DataFrame, mode: str = "fail") -> DataFrame:
    """Positive finite values on distinct pairs.  Zeros are not stored; repeated pairs are summed.

    ``mode="fail"`` raises on null, NaN, infinite or negative values when rows are read;
    ``mode="drop"`` leaves such rows out.
    """
    bad = F.col("i").isNull() | F.col("j").isNull() | F.col("a").isNull() | F.isnan("a") | (F.abs("a") == float("inf")) | (F.col("a") < 0)
    if mode == "drop":
        good = dyads.where(~F.coalesce(bad, F.lit(True)))
    elif mode == "fail":
        checked = F.when(F.coalesce(bad, F.lit(True)), F.raise_error(F.lit("dyads must be nonnegative, finite and not null")).cast("double")).otherwise(F.col("a"))
        good = dyads.withColumn("a", checked)
    else:
        raise ValueError("mode is 'fail' or 'drop'")
    return good.groupBy("i", "j").agg(F.sum("a").alias("a")).where("a > 0")


def dense_ids(keys: DataFrame, key: str, name: str) -> DataFrame:
    """(key, name): ids 0, 1, ... in key order, without bringing the keys to one task.

    Keys are range-partitioned and sorted; a key's id is its place in its partition plus the
    sizes of the partitions before, of which there is one small row each.
    """
    placed = keys.select(key).distinct().repartitionByRange(key).sortWithinPartitions(key)
    placed = placed.select(key, F.spark_partition_id().alias("_p"), F.monotonically_increasing_id().alias("_n"))
    placed = placed.withColumn("_n", F.col("_n").bitwiseAND(F.lit((1 << 33) - 1)))
    placed = written(placed)  # read twice below, and places must not change if a task runs again
    sizes = placed.groupBy("_p").agg(F.count("*").alias("_c"))
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)  # one row per partition
    start = sizes.select("_p", F.coalesce(F.sum("_c").over(before), F.lit(0)).alias("_s"))
    return placed.join(F.broadcast(start), "_p").select(key, (F.col("_s") + F.col("_n")).alias(name))


def index_dyads(dyads: DataFrame, row: str, col: str, value: str = "a") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(A(i, j, a), rows(key, i), columns(key, j)) with dense ids in key order.

    The dyads are worked out once and written, as is A: both are read several times from here on.
    Lists of ids go to every task while they are within the bound, so that the dyads stay where they are.
    """
    dyads = written(dyads)
    rows, cols = dense_ids(dyads, row, "i"), dense_ids(dyads, col, "j")
    a = written(dyads.join(copied(rows), row).join(copied(cols), col).select("i", "j", F.col(value).cast("double").alias("a")))
    discard(dyads)
    return a, rows, cols


def count_dyads(frame: DataFrame, row: str, col: str) -> DataFrame:
    return frame.groupBy(row, col).agg(F.count("*").cast("double").alias("a"))


def transpose(dyads: DataFrame) -> DataFrame:
    return dyads.select(F.col("j").alias("i"), F.col("i").alias("j"), "a")


def row_sums(dyads: DataFrame) -> DataFrame:
    return dyads.groupBy("i").agg(F.sum("a").alias("total"))


def col_sums(dyads: DataFrame) -> DataFrame:
    return dyads.groupBy("j").agg(F.sum("a").alias("total"))


def density(dyads: DataFrame) -> DataFrame:
    """(m, n, nonzeros, density) of an indexed matrix."""
    size = dyads.agg((F.max("i") + 1).alias("m"), (F.max("j") + 1).alias("n"), F.count("*").alias("nonzeros"))
    return size.withColumn("density", F.try_divide(F.col("nonzeros").cast("double"), F.col("m") * F.col("n")))


def tfidf(dyads: DataFrame, tf: str = "raw", smooth: bool = False, norm: str | None = None) -> DataFrame:
    """Term weights: tf times ln(rows / rows with the column); ``i`` are documents, ``j`` terms."""
    df = dyads.groupBy("j").agg(F.count("*").alias("df"))
    total = dyads.agg(F.countDistinct("i").alias("m"))
    idf = F.log((1.0 + F.col("m")) / (1.0 + F.col("df"))) + 1 if smooth else F.log(F.col("m").cast("double") / F.col("df"))
    own = F.col("a") if tf == "raw" else 1 + F.log("a")
    out = dyads.join(df.crossJoin(F.broadcast(total)), "j").select("i", "j", (own * idf).alias("a"))
    if norm == "l2":
        size = out.groupBy("i").agg(F.sqrt(F.sum(F.col("a") * F.col("a"))).alias("s"))
        out = out.join(size, "i").select("i", "j", F.try_divide("a", "s").alias("a"))
    return out.where("a > 0")


def site_of(url, level: str = "host") -> Column:
    """Website of a URL: its host without a leading www, or the last two labels of that."""
    host = F.regexp_replace(F.lower(F.try_parse_url(url, F.lit("HOST"))), r"^www\.", "")
    return F.substring_index(host, ".", -2) if level == "domain" else host


def doc_terms(docs: DataFrame, least_df: int = 5) -> DataFrame:
    """(doc_id, term, a) counts of plain lower-case words in at least ``least_df`` texts."""
    words = docs.select("doc_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(WORD), F.lit(0))).alias("term"))
    counts = count_dyads(words, "doc_id", "term")
    often = counts.groupBy("term").agg(F.count("*").alias("df")).where(F.col("df") >= least_df).select("term")
    return counts.join(often, "term").select("doc_id", "term", "a")


def purchases(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    """(o_custkey, l_partkey, a): how often a customer bought a part."""
    both = orders.select("o_orderkey", "o_custkey").join(lineitem.select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    return count_dyads(both, "o_custkey", "l_partkey")


def event_item() -> Column:
    return F.get_json_object("props", "$.k").cast("long")


def lifetimes(events: DataFrame) -> DataFrame:
    """(i, j, a): mean positive value of a user's events with an item."""
    x = events.where("value > 0").select(F.col("user_id").alias("i"), event_item().alias("j"), "value")
    return x.groupBy("i", "j").agg(F.avg("value").alias("a"))


def dwell(events: DataFrame, cap_seconds: float | None = None) -> DataFrame:
    """(user_id, item, event_id, seconds) until the user's next event; a user's last event has none and is left out."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = (F.lead(at).over(w) - at) / 1e6
    out = events.select("user_id", event_item().alias("item"), "event_id", gap.alias("seconds")).where("seconds is not null")
    return out if cap_seconds is None else out.withColumn("seconds", F.least("seconds", F.lit(float(cap_seconds))))


def click_rates(events: DataFrame) -> DataFrame:
    """(i, j, impressions, clicks, ctr) of users and items."""
    x = events.select(F.col("user_id").alias("i"), event_item().alias("j"), "event_type").where("event_type in ('view', 'click')")
    x = x.groupBy("i", "j").agg(F.count_if(F.col("event_type") == "view").alias("impressions"), F.count_if(F.col("event_type") == "click").alias("clicks"))
    return x.withColumn("ctr", F.try_divide(F.col("clicks").cast("double"), "impressions"))


def browse_log(events: DataFrame, pages: DataFrame) -> DataFrame:
    """(user_id, event_id, ts, url, host): events joined with the page their item number stands for."""
    n = pages.agg(F.count("*").alias("n"))
    x = events.crossJoin(F.broadcast(n)).withColumn("page_id", F.pmod(event_item(), F.col("n")))
    return x.join(pages.select("page_id", "url"), "page_id").select("user_id", "event_id", "ts", "url", site_of("url").alias("host"))


def signed_parts(embeddings: DataFrame) -> DataFrame:
    """(i, j, a): a signed vector as twice as many nonnegative columns, positive parts first."""
    x = embeddings.select(F.col("vec_id").alias("i"), F.size("embedding").alias("d"), F.posexplode("embedding").alias("p", "x"))
    x = x.withColumn("x", F.col("x").cast("double")).where("x <> 0")
    return x.select("i", F.when(F.col("x") > 0, F.col("p")).otherwise(F.col("p") + F.col("d")).cast("long").alias("j"), F.abs("x").alias("a"))


def period_dyads(frame: DataFrame, day: str, row: str, col: str, bounds: DataFrame) -> DataFrame:
    """Counts in growing periods: ``bounds(period, until)``; an event counts in every period it precedes the end of."""
    x = frame.join(F.broadcast(bounds), F.col(day) < F.col("until"))  # a handful of periods
    return x.groupBy("period", row, col).agg(F.count("*").cast("double").alias("a"))


#: Primes above 2^31; a walk by one of them visits every column of a row once before it repeats.
STEPS = (2147483659, 2147483693, 2147483713, 2147483743, 2147483777, 2147483783, 2147483813, 2147483857)


def walk(key: str, seed: int, columns: int) -> tuple[Column, Column]:
    """Hashed start and prime step of a row's walk over ``columns`` columns."""
    first = F.floor(portable_unit(key, F.lit(0), seed) * columns).cast("long")
    step = F.get(F.array(*[F.lit(s) for s in STEPS]), F.floor(portable_unit(key, F.lit(1), seed) * len(STEPS)).cast("int"))
    return first, step


def random_dyads(spark: SparkSession, m: int, n: int, density: float, seed: int = 7, values: str = "uniform", rank: int = 3) -> DataFrame:
    """A random sparse matrix (i, j, a) of the given density, by one rule at every size.

    Each row has n times the density cells (the fraction left over is drawn by hash); their columns
    are a hashed walk without repeats.  Work follows the nonzeros, and nothing is shuffled.
    """
    each = min(float(n), n * density)
    most = int(each)
    size = most + (portable_unit("i", F.lit(2), seed) < each - most).cast("long")
    first, step = walk("i", seed, n)
    rows = spark.range(m).withColumnRenamed("id", "i").select("i", first.alias("s"), step.alias("t"), size.alias("c")).where("c > 0")
    cells = rows.select("i", "s", "t", F.explode(F.sequence(F.lit(0).cast("long"), F.col("c") - 1)).alias("d"))
    cells = cells.select("i", F.pmod(F.col("s") + F.col("d") * F.col("t"), F.lit(n)).alias("j"))
    u = portable_unit("i", "j", seed + 1)
    if values == "uniform":
        a = 0.1 + u
    elif values == "poisson":
        a = 1 + F.floor(u * 5)
    elif values == "exponential":
        a = -F.log(1 - u) + 1e-6
    elif values == "planted":
        a = sum((0.1 + portable_unit("i", F.lit(f), seed + 2)) * (0.1 + portable_unit("j", F.lit(f), seed + 3)) for f in range(rank))
    else:
        raise ValueError("values: uniform, poisson, exponential or planted")
    return cells.select("i", "j", a.cast("double").alias("a"))


def period_cells(frame: DataFrame, day: str, row: str, col: str, bounds: DataFrame) -> DataFrame:
    """Counts in separate periods: ``bounds(period, since, until)``, joined by range."""
    x = frame.join(F.broadcast(bounds), (F.col(day) >= F.col("since")) & (F.col(day) < F.col("until")))  # a handful of periods
    return x.groupBy("period", row, col).agg(F.count("*").cast("double").alias("a"))


def read_rates(spark: SparkSession, rows: int, per_second: int = 1000) -> DataFrame:
    """A stream of random dyads for load tests: (timestamp, i, j, a) from the rate source."""
    x = spark.readStream.format("rate").option("rowsPerSecond", per_second).load()
    return x.select("timestamp", (F.col("value") % rows).alias("i"), F.pmod(F.xxhash64("value"), F.lit(rows)).alias("j"), F.lit(1.0).alias("a"))


def write_bucketed(frame: DataFrame, name: str, key: str, buckets: int, path: str) -> DataFrame:
    """A table bucketed and sorted by ``key`` at ``path``; joins and sums on the key then need no exchange."""
    frame.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).option("path", path).saveAsTable(name)
    return frame.sparkSession.table(name)
