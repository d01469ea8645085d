"""Physical plans of the sparse-times-thin product, tables that cut lineage, and the choice among plans."""

from __future__ import annotations

import math
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadfactor.plans import kernels as kn

#: A factor of at most so many bytes may be copied to every task.
BROADCAST_BYTES = 64 << 20
#: Cells that an average block of the grid plan holds.
BLOCK_CELLS = 500_000
#: Rows of blocks that a right block meets at once in the block product.
SLAB_BLOCKS = 128


def folder(spark: SparkSession) -> str:
    """The folder the cluster shares for checkpoints.

    Only a session on one machine that names none gets a temporary one; a cluster without a
    shared folder is an error, since executors would not see each other's files.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    have = spark.sparkContext._jsc.sc().getCheckpointDir()
    if have.isDefined():
        return have.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    made = tempfile.mkdtemp(prefix="dyadfactor-")
    spark.sparkContext.setCheckpointDir(made)
    return made


def written(frame: DataFrame) -> DataFrame:
    """The frame as a Parquet table in the shared folder: no lineage, safe against lost executors."""
    spark = frame.sparkSession
    path = f"{folder(spark)}/factor-{uuid.uuid4().hex}"
    schema = frame.schema
    frame.write.parquet(path)
    out = spark.read.schema(schema).parquet(path)
    out.scratch_path = path
    return out


def discard(*frames: DataFrame) -> None:
    """Delete the tables behind frames that ``written`` gave; others are left alone."""
    for frame in frames:
        path = getattr(frame, "scratch_path", None)
        if path:
            hadoop = frame.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            hadoop.getFileSystem(frame.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


def copied(frame: DataFrame, row_bytes: int = 48) -> DataFrame:
    """The frame marked to go to every task if its rows are within the bound."""
    return F.broadcast(frame) if frame.count() * row_bytes <= BROADCAST_BYTES else frame


def hot_keys(a: DataFrame, key: str, partitions: int) -> list[int]:
    """Ids that hold more cells than an even partition would: fewer than ``partitions`` of them."""
    sizes = a.groupBy(key).agg(F.count("*").alias("n"))
    most = a.count() / partitions
    return sorted(r[0] for r in sizes.where(F.col("n") > most).select(key).collect())


def _salt(key: str, hot: list[int], value):
    return F.when(F.col(key).isin(hot), value).otherwise(F.lit(0))


class Placed:
    """A by row and by column, cached; hot rows and columns are spread over salts."""

    def __init__(self, a: DataFrame, partitions: int):
        self.partitions = partitions
        self.hot = {key: hot_keys(a, key, partitions) for key in ("i", "j")}
        self.by = {}
        for key, far in (("i", "j"), ("j", "i")):
            dealt = [key]
            cells = a
            if self.hot[key]:
                cells = a.withColumn("salt", _salt(key, self.hot[key], F.pmod(F.xxhash64(far), F.lit(partitions)).cast("int")))
                dealt = [key, "salt"]
            self.by[key] = cells.repartition(partitions, *dealt).persist()

    def factor(self, factor: DataFrame, key: str) -> DataFrame:
        """A factor dealt like A, hot vectors once for every salt."""
        if not self.hot[key]:
            return place(factor, key, self.partitions)
        salts = F.sequence(F.lit(0), _salt(key, self.hot[key], F.lit(self.partitions - 1)))
        return factor.withColumn("salt", F.explode(salts)).repartition(self.partitions, key, "salt").persist()

    def free(self):
        for x in self.by.values():
            x.unpersist()


def colocate(a: DataFrame, partitions: int) -> tuple[DataFrame, DataFrame]:
    """Two cached copies of A, dealt by row and by column."""
    placed = Placed(a, partitions)
    return placed.by["i"], placed.by["j"]


def place(factor: DataFrame, key: str, partitions: int) -> DataFrame:
    """A factor dealt for ``colocate`` copies without hot keys."""
    return factor.repartition(partitions, key).persist()


def _long(frame, own, other, vec, k):
    cells = frame.select(own, "a", F.posexplode(vec).alias("f", "v")).groupBy(own, "f").agg(F.sum(F.col("a") * F.col("v")).alias("v"))
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("f", "v"))), lambda x: x["v"])
    return cells.groupBy(own).agg(ordered.alias("x"))


def _factor_major(a, factor, own, other, vec, k):
    """The long-axis layout: one partition per component, so at most k tasks work."""
    columns = factor.select(other, F.posexplode(vec).alias("f", "v"))
    copies = a.select(own, other, "a", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("f"))
    cells = copies.repartition(k, "f").join(columns.repartition(k, "f"), ["f", other])
    sums = cells.groupBy("f", own).agg(F.sum(F.col("a") * F.col("v")).alias("v"))
    return sums.groupBy(own).agg(F.transform(F.array_sort(F.collect_list(F.struct("f", "v"))), lambda x: x["v"]).alias("x"))


def grid_shape(cells: int) -> int:
    """Blocks along each side."""
    return max(4, math.ceil(math.sqrt(cells / BLOCK_CELLS)))


def grid_sums(a, factor, mine, own, other, vec, my_vec, kind, k, side=None) -> DataFrame:
    """(own, x[, y]): blocks of cells and the vectors each block needs meet once; partial sums come out.

    Cells are dealt by hashes of both ids, so a hot row or column is spread over a side's worth of blocks.
    """
    side = side or grid_shape(a.count())
    cells = a.select(F.pmod(F.xxhash64(other), F.lit(side)).alias("bi"), F.pmod(F.xxhash64(own), F.lit(side)).alias("bj"), F.col(other).cast("long").alias("other"), F.col(own).cast("long").alias("own"), "a")

    def needed(ids, frame, key, vector, number):
        want = cells.select("bi", "bj", F.col(ids).alias("id")).distinct()
        have = frame.select(F.col(key).cast("long").alias("id"), F.col(vector).alias("vec"))
        return want.join(have, "id").select(F.col("bi").alias("ci"), F.col("bj").alias("cj"), F.lit(number).alias("side"), "id", "vec")

    vectors = needed("other", factor, other, vec, 0)
    if kind != "gaussian":
        vectors = vectors.unionByName(needed("own", mine, own, my_vec, 1))
    names = kn.parts_of(kind)
    schema = "key long, " + ", ".join(f"{n} array<double>" for n in names)
    part = cells.groupBy("bi", "bj").cogroup(vectors.groupBy("ci", "cj")).applyInArrow(kn.block_sums(kind, k, kind != "gaussian"), schema)
    if len(names) == 1:
        return kn.vector_sums(part, "key", "x", k, "x").withColumnRenamed("key", own)
    both = part.select("key", F.concat("x", "y").alias("z"))
    whole = kn.vector_sums(both, "key", "z", 2 * k, "z")
    return whole.select(F.col("key").alias(own), F.slice("z", 1, k).alias("x"), F.slice("z", k + 1, k).alias("y"))


def to_blocks(cells: DataFrame, row: str, col: str, value: str, size: int, row_block: str, col_block: str) -> DataFrame:
    """Generic block matrix: (row block, column block, rows, cols, vals) with ids inside the block."""
    x = cells.select(F.floor(F.col(row) / size).cast("int").alias(row_block), F.floor(F.col(col) / size).cast("int").alias(col_block), F.pmod(row, F.lit(size)).cast("int").alias("r"), F.pmod(col, F.lit(size)).cast("int").alias("c"), F.col(value).alias("v"))
    packed = F.collect_list(F.struct("r", "c", "v"))
    return x.groupBy(row_block, col_block).agg(packed.alias("_b")).select(row_block, col_block, F.col("_b.r").alias("rows"), F.col("_b.c").alias("cols"), F.col("_b.v").alias("vals"))


def block_multiply(left: DataFrame, right: DataFrame, size: int, most_pairs: int | None = None) -> DataFrame:
    """(bi, bj, r, c, v) of left(bi, bk) times right(bk, bj); refuses more block pairs than ``most_pairs`` if a bound is given.

    A right block meets all left blocks of ``SLAB_BLOCKS`` rows of blocks at once, so it is not sent
    along with every one of them.  A task holds those left blocks, at most as many cells as they have
    places, and ``HELD_VALUES`` products.
    """
    if most_pairs is not None:
        pairs = left.select("bi", "bk").join(right.select("bk", "bj"), "bk").count()
        if pairs > most_pairs:
            raise ValueError(f"{pairs} block pairs exceed {most_pairs}; a generic block product does not fit this shape")
    slab = F.floor(F.col("bi") / SLAB_BLOCKS).cast("int").alias("slab")
    mine = left.select("bk", slab, "bi", "rows", "cols", "vals")
    theirs = right.join(left.select("bk", slab).distinct(), "bk").select("bk", "slab", "bj", "rows", "cols", "vals")

    def times(mine, theirs):
        import numpy as np
        import pyarrow as pa

        def blocks(table):
            table = table.combine_chunks()
            lists = [table.column(name).combine_chunks() for name in ("rows", "cols", "vals")]
            return table.column(2).to_numpy(), lists[0].value_lengths().to_numpy(), *(x.flatten().to_numpy() for x in lists)

        found = [[np.zeros(0, np.int32)] * 4 + [np.zeros(0)]]
        if mine.num_rows and theirs.num_rows:
            bi, sizes, r, c, v = blocks(mine)
            own = np.repeat(bi.astype(np.int64) * size, sizes) + r
            bj, lengths, rows, cols, vals = blocks(theirs)
            ends = np.cumsum(lengths)
            for block, first, last in zip(bj, ends - lengths, ends, strict=True):
                filled, place = np.unique(cols[first:last], return_inverse=True)
                y = np.zeros((size, len(filled)))
                np.add.at(y, (rows[first:last], place), vals[first:last])
                step = max(1, kn.HELD_VALUES // max(1, len(filled)))
                for at in range(0, len(own), step):
                    cut = slice(at, at + step)
                    keys, z = kn.add_up(own[cut], y[c[cut]] * v[cut][:, None])
                    p, q = np.nonzero(z)
                    found.append([keys[p] // size, np.full(len(p), block), keys[p] % size, filled[q], z[p, q]])
        columns = [np.concatenate(x) for x in zip(*found, strict=True)]
        return pa.table([*[pa.array(x.astype(np.int32)) for x in columns[:4]], pa.array(columns[4])], names=["bi", "bj", "r", "c", "v"])

    parts = mine.groupBy("bk", "slab").cogroup(theirs.groupBy("bk", "slab")).applyInArrow(times, "bi int, bj int, r int, c int, v double")
    return parts.groupBy("bi", "bj", "r", "c").agg(F.sum("v").alias("v"))


def _block(a, factor, own, other, vec, k, size=256):
    left = to_blocks(a, own, other, "a", size, "bi", "bk")
    thin = factor.select(other, F.posexplode(vec).alias("f", "v"))
    right = to_blocks(thin, other, "f", "v", size, "bk", "bj")
    z = block_multiply(left, right, size).select((F.col("bi").cast("long") * size + F.col("r")).alias(own), (F.col("bj") * size + F.col("c")).alias("f"), "v")
    return z.groupBy(own).agg(F.transform(F.array_sort(F.collect_list(F.struct("f", "v"))), lambda x: x["v"]).alias("x"))


PLANS = ("shuffle", "broadcast", "colocated", "grid", "long", "factor_major", "block")


def check_plan(plan: str) -> None:
    if plan not in PLANS:
        raise ValueError(f"plan is one of {PLANS}")


def fits(factor: DataFrame, k: int) -> bool:
    """Whether a factor is within the bound of what may be copied to every task."""
    rows = getattr(factor, "known_rows", None)
    return (factor.count() if rows is None else rows) * (8 + 8 * k) <= BROADCAST_BYTES


def attached(a, factor, key, k, plan) -> DataFrame:
    """Cells with one side's vectors."""
    if plan == "broadcast" and fits(factor, k):
        return a.join(F.broadcast(factor), key)
    if plan == "colocated":  # the caller has placed both sides, so the join needs no exchange
        keys = [key, "salt"] if "salt" in a.columns and "salt" in factor.columns else key
        return a.join(factor, keys)
    return a.join(factor.hint("merge"), key)


def product(a, factor, own, other, vec, k, plan="shuffle") -> DataFrame:
    """(own, x): for each own key the sum of a times the other side's vector, by the named plan.

    ``broadcast`` copies the factor only within its bound and is the shuffled join beyond it.
    """
    check_plan(plan)
    if plan == "long":
        return _long(a.join(factor, other), own, other, vec, k)
    if plan == "grid":
        return grid_sums(a, factor, None, own, other, vec, None, "gaussian", k)
    if plan == "factor_major":
        return _factor_major(a, factor, own, other, vec, k)
    if plan == "block":
        return _block(a, factor, own, other, vec, k)
    return kn.cell_sums(attached(a, factor, other, k, plan), own, vec, None, "gaussian", k)


def stats(a: DataFrame) -> dict:
    return a.agg((F.max("i") + 1).alias("m"), (F.max("j") + 1).alias("n"), F.count("*").alias("nnz")).first().asDict()


def cost_rows(m: int, n: int, nnz: int, k: int, p: int, plan: str) -> list[tuple[str, int, int, int]]:
    """(component, records, bytes, flops) that a Gaussian H half-update moves and computes."""
    vector = 8 + 8 * k
    if plan == "shuffle":
        x = (nnz + m + nnz, 24 * nnz + m * vector + nnz * vector)
    elif plan == "broadcast":
        sent = min(nnz, p * n)
        x = (m * p + sent, m * vector * p + sent * vector)
    elif plan == "colocated":
        sent = min(nnz, p * n)
        x = (sent, sent * vector)
    elif plan == "grid":
        side = max(1, round(p**0.5))
        sent = min(nnz, m * side) + min(nnz, n * side)
        x = (sent, sent * vector)
    elif plan == "long":
        x = (nnz * k, nnz * k * 24)
    else:  # factor_major: A once per component
        x = (nnz * k + m * k, (nnz * 28 + m * 20) * k)
    last = 0 if plan == "colocated" else 2 * n
    return [
        ("numerator", x[0], x[1], 2 * nnz * k),
        ("denominator", p * k * k, 8 * p * k * k, (m + n) * k * k),
        ("ratio", last, last * vector, 2 * n * k),
    ]


def max_parallelism(plan: str, m: int, n: int, k: int) -> int:
    """Tasks that can work at once on the update of H."""
    return k if plan == "factor_major" else n


def choose(m: int, n: int, nnz: int, k: int, p: int, model: str = "gaussian") -> str:
    """The plan that moves fewest bytes, among those that hold at any size; broadcast only within its bound.

    ``m`` rows belong to the factor that is read, ``n`` to the one that is updated.  Models whose
    cells need both factors go by blocks when the factors are too large to copy.
    """
    if model != "gaussian":
        return "broadcast" if max(m, n) * (8 + 8 * k) <= BROADCAST_BYTES else "grid"
    if m * (8 + 8 * k) <= BROADCAST_BYTES:
        return "broadcast"
    moved = {q: sum(b for _, _, b, _ in cost_rows(m, n, nnz, k, p, q)) for q in ("colocated", "grid")}
    return min(sorted(moved), key=moved.get)
