"""Numpy kernels over Arrow batches: sums of vectors by key, small products, cells with both vectors.

Up to ``FEW`` sums are plain Catalyst aggregates inside generated code.  Beyond that the plan would
grow with the rank, so partial sums are built in numpy before the one exchange and added after it;
the plan then has the same few nodes at any rank.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType

TINY = 1e-12
#: Sums up to which an aggregate is written out column by column.
FEW = 32
#: Values that partial sums hold before they are sent on.
HELD_VALUES = 4 << 20
#: Vectors of one block of a factor, and how many of them meet another block at once, in dense sums.
BLOCK_ROWS, SLICE_ROWS = 4096, 256


def matrix(column: pa.Array, k: int) -> np.ndarray:
    """Rows of an array<double> column without nulls."""
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), k)


def vectors(rows: np.ndarray) -> pa.Array:
    n, k = rows.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(0, n * k + 1, k, dtype=np.int32)), pa.array(rows.ravel()))


def add_up(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order and the sums of their rows."""
    if len(keys) == 0:
        return keys, values
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    head = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[head], np.add.reduceat(values[order], head, axis=0)


class Partial:
    """Sums by key of what has come so far; handed out when they hold too many values."""

    def __init__(self, width: int):
        self.width, self.keys, self.rows, self.held = width, [], [], 0

    def put(self, keys, values):
        keys, values = add_up(keys, values)
        self.keys.append(keys)
        self.rows.append(values)
        self.held += values.size
        if self.held > HELD_VALUES:
            keys, values = add_up(np.concatenate(self.keys), np.concatenate(self.rows))
            if values.size * 2 > HELD_VALUES:
                self.keys, self.rows, self.held = [], [], 0
                return keys, values
            self.keys, self.rows, self.held = [keys], [values], values.size
        return None

    def rest(self):
        if not self.keys:
            return np.zeros(0, np.int64), np.zeros((0, self.width))
        return add_up(np.concatenate(self.keys), np.concatenate(self.rows))


def _partial(k: int, names: int, cells):
    """Batches -> partial sums (key, one vector per name); ``cells`` turns a batch into keys and rows."""

    def batch_of(keys, rows):
        parts = [vectors(rows[:, i * k : (i + 1) * k]) for i in range(names)]
        return pa.RecordBatch.from_arrays([pa.array(keys), *parts], names=["key", *[f"v{i}" for i in range(names)]])

    def run(batches):
        sums = Partial(k * names)
        for batch in batches:
            if batch.num_rows and (full := sums.put(*cells(batch))):
                yield batch_of(*full)
        keys, rows = sums.rest()
        step = max(1, HELD_VALUES // (k * names))
        for at in range(0, len(keys), step):
            yield batch_of(keys[at : at + step], rows[at : at + step])

    return run


def _whole(k: int, names: int):
    """Partial sums sorted by key -> whole sums; the last key of a batch waits for the next batch."""

    def run(batches):
        last_key, last_row = None, None

        def out(keys, rows):
            parts = [vectors(rows[:, i * k : (i + 1) * k]) for i in range(names)]
            return pa.RecordBatch.from_arrays([pa.array(keys), *parts], names=["key", *[f"v{i}" for i in range(names)]])

        for batch in batches:
            if not batch.num_rows:
                continue
            keys = batch.column(0).to_numpy()
            rows = np.hstack([matrix(batch.column(i + 1), k) for i in range(names)])
            if last_key is not None:
                keys, rows = np.append(last_key, keys), np.vstack([last_row, rows])
            keys, rows = add_up(keys, rows)
            if len(keys) > 1:
                yield out(keys[:-1], rows[:-1])
            last_key, last_row = keys[-1:], rows[-1:]
        if last_key is not None:
            yield out(last_key, last_row)

    return run


def summed(frame: DataFrame, key: str, k: int, names: list[str], cells) -> DataFrame:
    """(key, one vector per name): ``cells`` gives each batch's keys and the rows to add, side by side."""
    schema = "key long, " + ", ".join(f"v{i} array<double>" for i in range(len(names)))
    part = frame.mapInArrow(_partial(k, len(names), cells), schema)
    whole = part.repartition("key").sortWithinPartitions("key").mapInArrow(_whole(k, len(names)), schema)
    return whole.withColumnsRenamed({"key": key} | {f"v{i}": n for i, n in enumerate(names)})


def vector_sums(frame: DataFrame, key: str, vector: str, k: int, name: str) -> DataFrame:
    """(key, name): sum of vectors by key."""
    if k <= FEW:
        sums = [F.sum(F.col(vector)[f]).alias(f"_{f}") for f in range(k)]
        return frame.groupBy(key).agg(*sums).select(key, F.array(*[f"_{f}" for f in range(k)]).alias(name))

    def cells(batch):
        return batch.column(0).to_numpy(), matrix(batch.column(1), k)

    return summed(frame.select(F.col(key).cast("long"), vector), key, k, [name], cells)


def cell_values(kind: str, a: np.ndarray, v: np.ndarray, u: np.ndarray | None) -> np.ndarray:
    """What each cell adds: ``v`` the vectors that are summed, ``u`` those of the key's own side."""
    if kind == "gaussian":
        return v * a[:, None]
    r = np.maximum(np.einsum("ij,ij->i", v, u), TINY)
    if kind == "poisson":
        return v * (a / r)[:, None]
    return np.hstack([v * (a / (r * r))[:, None], v / r[:, None]])


def parts_of(kind: str) -> list[str]:
    return ["x", "y"] if kind == "exponential" else ["x"]


def cell_sums(cells: DataFrame, own: str, vec: str, mine: str | None, kind: str, k: int) -> DataFrame:
    """(own, x[, y]) of cells that carry ``a`` and the vectors they need."""
    names = parts_of(kind)
    if k * len(names) <= FEW:
        v = F.col(vec)
        if kind == "gaussian":
            terms = {"x": lambda f: F.col("a") * v[f]}
        else:
            dot = F.aggregate(F.zip_with(vec, mine, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)
            cells = cells.withColumn("r", F.greatest(dot, F.lit(TINY)))
            if kind == "poisson":
                terms = {"x": lambda f: v[f] * (F.col("a") / F.col("r"))}
            else:
                terms = {"x": lambda f: v[f] * (F.col("a") / (F.col("r") * F.col("r"))), "y": lambda f: v[f] / F.col("r")}
        sums = [F.sum(term(f)).alias(f"{n}{f}") for n, term in terms.items() for f in range(k)]
        return cells.groupBy(own).agg(*sums).select(own, *[F.array(*[f"{n}{f}" for f in range(k)]).alias(n) for n in names])
    wanted = [F.col(own).cast("long"), F.col("a"), F.col(vec)] + ([F.col(mine)] if kind != "gaussian" else [])

    def values(batch):
        v = matrix(batch.column(2), k)
        u = matrix(batch.column(3), k) if kind != "gaussian" else None
        return batch.column(0).to_numpy(), cell_values(kind, batch.column(1).to_numpy(), v, u)

    return summed(cells.select(*wanted), own, k, names, values)


def gram(factor: DataFrame, name: str, k: int) -> DataFrame:
    """One row (c): the k x k matrix of inner products, row by row."""
    if k * (k + 1) // 2 <= 4 * FEW:  # half of it is summed, the rest mirrored
        v = F.col(name)
        sums = [F.sum(v[p] * v[q]).alias(f"_{p}_{q}") for p in range(k) for q in range(p, k)]
        cells = [F.col(f"_{min(p, q)}_{max(p, q)}") for p in range(k) for q in range(k)]
        return factor.agg(*sums).select(F.array(*[F.coalesce(c, F.lit(0.0)) for c in cells]).alias("c"))

    def products(batches):
        total = np.zeros((k, k))
        for batch in batches:
            rows = matrix(batch.column(0), k)
            total += rows.T @ rows
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(k)), vectors(total)], names=["p", "x"])

    rows = vector_sums(factor.select(name).mapInArrow(products, "p long, x array<double>"), "p", "x", k, "x")
    return rows.agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("p", "x"))), lambda r: r["x"])).alias("c"))  # k rows


def column_sum(factor: DataFrame, name: str, k: int) -> DataFrame:
    """One row (s): component sums."""
    if k <= FEW:
        return factor.agg(*[F.sum(F.col(name)[f]).alias(f"_{f}") for f in range(k)]).select(F.array(*[F.coalesce(F.col(f"_{f}"), F.lit(0.0)) for f in range(k)]).alias("s"))

    def add(batches):
        total = np.zeros((1, k))
        for batch in batches:
            total += matrix(batch.column(0), k).sum(axis=0)
        yield pa.RecordBatch.from_arrays([pa.array([0]), vectors(total)], names=["p", "x"])

    return vector_sums(factor.select(name).mapInArrow(add, "p long, x array<double>"), "p", "x", k, "s").select("s")


def packed(factor: DataFrame, key: str, name: str, k: int, prefix: str) -> DataFrame:
    """Blocks of up to ``BLOCK_ROWS`` vectors: (<prefix>_ids, <prefix>_vectors) as bytes."""

    def run(batches):
        for batch in batches:
            ids, rows = batch.column(0).to_numpy(), matrix(batch.column(1), k)
            for at in range(0, len(ids), BLOCK_ROWS):
                cut = slice(at, at + BLOCK_ROWS)
                yield pa.RecordBatch.from_arrays([pa.array([ids[cut].tobytes()], pa.binary()), pa.array([rows[cut].tobytes()], pa.binary())], names=[f"{prefix}_ids", f"{prefix}_vectors"])

    return factor.select(F.col(key).cast("long"), name).mapInArrow(run, f"{prefix}_ids binary, {prefix}_vectors binary")


def dense_sums(own_factor: DataFrame, own: str, mine: str, factor: DataFrame, other: str, vec: str, k: int, what: str, copied: str | None = None) -> DataFrame:
    """(own, y): over all other ids, the sum of their vectors by the reconstruction ("plain") or by its inverse ("inverse"), or of its logarithm ("log", one value).

    Every pair of blocks is worked out in slices, so no cell becomes a row and memory does not
    grow; the work is that of all cells.  Blocks are dealt anew, since few bytes can be much work;
    ``copied`` names the side ("near", the own one, or "far") that goes to every task, if one does.
    """
    width = 1 if what == "log" else k
    p = int(factor.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    near, far = packed(own_factor, own, mine, k, "near"), packed(factor, other, vec, k, "far")
    near, far = (F.broadcast(x) if copied == name else x.repartition(p) for x, name in ((near, "near"), (far, "far")))

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                ids, u, v = (np.frombuffer(batch.column(c)[r].as_py(), t) for c, t in ((0, np.int64), (1, np.float64), (3, np.float64)))
                u, v = u.reshape(-1, k), v.reshape(-1, k)
                y = np.empty((len(ids), width))
                for at in range(0, len(ids), SLICE_ROWS):
                    cut = slice(at, at + SLICE_ROWS)
                    cells = u[cut] @ v.T
                    if what == "plain":
                        y[cut] = cells @ v
                        continue
                    np.maximum(cells, TINY, out=cells)
                    y[cut] = np.log(cells).sum(axis=1)[:, None] if what == "log" else (1.0 / cells) @ v
                yield pa.RecordBatch.from_arrays([pa.array(ids), vectors(y)], names=["key", "y"])

    sums = near.crossJoin(far).mapInArrow(run, "key long, y array<double>")
    return vector_sums(sums, "key", "y", width, "y").withColumnRenamed("key", own)


def times_matrix(frame: DataFrame, name: str, small: np.ndarray, out: str) -> DataFrame:
    """``frame`` with ``out``: each row vector ``name`` times a k x l matrix that every task holds."""
    rest = [c for c in frame.columns if c != out]
    ready = frame.select(*rest, F.col(name).alias("_v"))
    schema = frame.select(*rest).schema.add(out, ArrayType(DoubleType()))
    k = small.shape[0]

    def run(batches):
        for batch in batches:
            product = vectors(matrix(batch.column(len(rest)), k) @ small)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], product], names=[*rest, out])

    return ready.mapInArrow(run, schema)


def times_small(c: str, v: str, k: int):
    """Product of the small matrix in column ``c`` with a vector, written out."""
    c, v = F.col(c), F.col(v)
    return F.array(*[sum((c[p * k + q] * v[q] for q in range(k)), F.lit(0.0)) for p in range(k)])


def apply_small(c: DataFrame, factor: DataFrame, name: str, k: int, out: str = "y") -> DataFrame:
    """The factor with the product of the k x k row ``c`` and its vector added; the matrix goes to every task."""
    if k * k <= 8 * FEW:
        return factor.crossJoin(F.broadcast(c)).withColumn(out, times_small("c", name, k)).drop("c")
    small = np.array(c.first()[0], np.float64).reshape(k, k)  # k x k numbers
    return times_matrix(factor, name, small.T, out)


def block_sums(kind: str, k: int, own_vectors: bool):
    """One block's cells and the vectors it needs -> partial sums, for a cogroup."""
    names = parts_of(kind)

    def find(ids, at):
        order = np.argsort(ids, kind="stable")
        return order[np.searchsorted(ids[order], at)]

    def block(cells: pa.Table, needed: pa.Table) -> pa.Table:
        key = cells["own"].to_numpy()
        if len(key) == 0 or len(needed) == 0:
            empty = [pa.array([], pa.list_(pa.float64()))] * len(names)
            return pa.table([pa.array([], pa.int64()), *empty], names=["key", *names])
        side, ids = needed["side"].to_numpy(), needed["id"].to_numpy()
        vec = matrix(needed["vec"].combine_chunks(), k)
        far, near = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        a, other = cells["a"].to_numpy(), cells["other"].to_numpy()
        sums = Partial(k * len(names))
        found = []
        for s in range(0, len(key), 1 << 15):
            at = slice(s, s + (1 << 15))
            v = vec[far[find(ids[far], other[at])]]
            u = vec[near[find(ids[near], key[at])]] if own_vectors else None
            if full := sums.put(key[at], cell_values(kind, a[at], v, u)):
                found.append(full)
        found.append(sums.rest())
        keys, rows = np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])
        return pa.table([pa.array(keys), *[vectors(np.ascontiguousarray(rows[:, i * k : (i + 1) * k])) for i in range(len(names))]], names=["key", *names])

    return block
