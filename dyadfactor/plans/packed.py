"""A sparse matrix as byte blocks by row and by column, and products with thin factors that every task holds.

Iterative methods read a matrix many times.  Here a pass reads blocks without a row per cell, adds
up whole sums of whole rows, and shuffles nothing; the factor goes to every task and the product
comes back, so both must be within ``FACTOR_BYTES``.  Larger factors take the plans of ``layout``.
"""

from __future__ import annotations

import copy
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.plans import layout
from dyadfactor.plans.kernels import vectors

#: A factor of at most so many bytes is held by the driver and by every task.
FACTOR_BYTES = 128 << 20
#: Cells that are dealt out at once, of a range of rows (on average), and of a block (whole rows, so the last may exceed it).
DEALT, RANGE_CELLS, BLOCK_CELLS = 1 << 20, 500_000, 1 << 16
#: Numbers that a row of a block adds up, on average, from which rows are multiplied one by one, and cells that are multiplied at once then.
LONG, AT_ONCE = 1400, 8192
PIECES = "range int, own binary, other binary, a binary"
SCHEMA = "own binary, sizes binary, other binary, a binary"


def _batch(columns: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([x if isinstance(x, int) else x.tobytes()], pa.int32() if isinstance(x, int) else pa.binary()) for x in columns.values()], names=list(columns))


def _short(a: np.ndarray) -> np.ndarray:
    """Values in four bytes where all are exact in them."""
    half = a.astype(np.float32)
    return half if np.array_equal(half, a) else a


def _values(data: bytes, cells: int) -> np.ndarray:
    return np.frombuffer(data, np.float32 if len(data) == 4 * cells else np.float64).astype(np.float64)


def _pieces(held, ranges: int):
    """Cells (places on both sides, a) -> a row (range, own, other, a) for each range."""
    own, other, a = (np.concatenate(x) for x in zip(*held, strict=True))
    part = own % ranges
    order = np.lexsort((own, part)) if ranges > 1 else np.argsort(own, kind="stable")
    edges = np.searchsorted(part[order], np.arange(ranges + 1))
    for r in range(ranges):
        at = order[edges[r] : edges[r + 1]]
        if len(at):
            yield _batch({"range": r, "own": own[at], "other": other[at], "a": _short(a[at])})


def _dealt(arrays, ranges: int):
    """``arrays`` turns a batch into (own, other, a); what comes is dealt out every ``DEALT`` cells."""

    def run(batches):
        held, n = [], 0
        for batch in batches:
            for found in arrays(batch):
                held.append(found)
                n += len(found[0])
                if n >= DEALT:
                    yield from _pieces(held, ranges)
                    held, n = [], 0
        if n:
            yield from _pieces(held, ranges)

    return run


def _blocks(batches):
    """Pieces in the order of their ranges -> blocks of whole rows."""

    def whole(pieces):
        own, other, a = (np.concatenate(x) for x in zip(*pieces, strict=True))
        order = np.lexsort((other, own))
        own, other, a = own[order], other[order], a[order]
        new = np.append(True, (own[1:] != own[:-1]) | (other[1:] != other[:-1]))
        if not new.all():  # a pair that came in several parts
            a, own, other = np.add.reduceat(a, np.flatnonzero(new)), own[new], other[new]
        head = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
        ends = np.append(head[1:], len(own))
        first = 0
        while first < len(head):
            last = max(first + 1, int(np.searchsorted(ends, head[first] + BLOCK_CELLS, "right")))
            cut = slice(head[first], ends[last - 1])
            yield _batch({"own": own[head[first:last]], "sizes": (ends - head)[first:last].astype(np.int32), "other": other[cut], "a": _short(a[cut])})
            first = last

    now, pieces = None, []
    for batch in batches:
        for n in range(batch.num_rows):
            r, *data = (c[n].as_py() for c in batch.columns)
            if r != now and pieces:
                yield from whole(pieces)
                pieces = []
            now = r
            own = np.frombuffer(data[0], np.int32)
            pieces.append((own, np.frombuffer(data[1], np.int32), _values(data[2], len(own))))
    if pieces:
        yield from whole(pieces)


class Packed:
    """A matrix by row and by column, repeated pairs added up; ``scale`` multiplies rows and columns, and is 0 for an id without cells."""

    def __init__(self, spark, ids: dict, source: DataFrame, arrays, ranges: int):
        """``arrays`` turns batches of ``source`` into (row places, column places, a)."""
        self.spark, self.ids, self.by = spark, ids, {}

        def turned(batch):
            for rows, sizes, other, a in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                other = np.frombuffer(other, np.int32)
                yield other, np.repeat(np.frombuffer(rows, np.int32), np.frombuffer(sizes, np.int32)), _values(a, len(other))

        for key in ("i", "j"):
            dealt = (source if key == "i" else self.by["i"]).mapInArrow(_dealt(arrays if key == "i" else turned, ranges), PIECES)
            self.by[key] = layout.written(dealt.repartition(ranges, "range").sortWithinPartitions("range").mapInArrow(_blocks, SCHEMA))
        self._count()

    def _count(self) -> None:
        """``sizes``: cells of each id; ``scale`` from them."""
        self.scale = {key: np.ones(len(x)) for key, x in self.ids.items()}
        self.sizes = {own: self.product(own, np.ones((len(self.ids[other]), 1)), 0)[:, 0] for own, other in (("i", "j"), ("j", "i"))}
        self.scale = {key: (x > 0).astype(float) for key, x in self.sizes.items()}

    @classmethod
    def of_cells(cls, a: DataFrame) -> Packed:
        """From a table (i, j, a)."""
        spark = a.sparkSession
        ids = {key: np.sort(a.select(F.col(key).cast("long").alias(key)).distinct().toArrow().column(0).to_numpy()) for key in ("i", "j")}
        ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-a.count() // RANGE_CELLS))
        shared = spark.sparkContext.broadcast(ids)

        def arrays(batch):
            x, y, v = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            yield np.searchsorted(shared.value["i"], x).astype(np.int32), np.searchsorted(shared.value["j"], y).astype(np.int32), v

        cells = a.select(F.col("i").cast("long"), F.col("j").cast("long"), F.col("a").cast("double"))
        out = cls(spark, ids, cells, arrays, ranges)
        shared.destroy()
        return out

    @classmethod
    def of_documents(cls, docs: DataFrame, least_df: int = 5, k: int = 1) -> Packed | None:
        """Texts by words with the ids that ``index_dyads`` gives to ``doc_terms``; None if factors of rank ``k`` are out of bounds.

        Words are counted text by text, so a row per word is neither made nor moved.  The words of
        texts that share a doc_id are kept apart by id where documents with a word are counted.
        """
        spark = docs.sparkSession
        docs = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.lower("text").alias("text")).where("text is not null")
        repeated = layout.written(docs.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id", F.lit(True).alias("again")))
        flagged = docs.join(layout.copied(repeated), "doc_id", "left") if repeated.count() else docs.withColumn("again", F.lit(None).cast("boolean"))

        def seen(batches):
            total = Counter()
            for batch in batches:
                for n, text, again in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    words = set(re.findall("[a-z]+", text))
                    if again:
                        yield pa.RecordBatch.from_arrays([pa.array(list(words), pa.string()), pa.array([n] * len(words), pa.int64()), pa.array([1] * len(words), pa.int64())], names=["term", "doc_id", "n"])
                    else:
                        total.update(words)
                if len(total) > 1 << 20:
                    yield part(total)
                    total = Counter()
            yield part(total)

        def part(total):
            return pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.nulls(len(total), pa.int64()), pa.array(list(total.values()), pa.int64())], names=["term", "doc_id", "n"])

        some = flagged.select("doc_id", "text", "again").mapInArrow(seen, "term string, doc_id long, n long")
        often = some.groupBy("term").agg((F.coalesce(F.sum(F.when(F.col("doc_id").isNull(), F.col("n"))), F.lit(0)) + F.countDistinct("doc_id")).alias("df")) if repeated.count() else some.groupBy("term").agg(F.sum("n").alias("df"))
        often = layout.written(often.where(F.col("df") >= least_df))
        cells, n, m = (often.agg(F.coalesce(F.sum("df"), F.lit(0)), F.count("*")).first()) + (docs.select("doc_id").distinct().count(),)
        if not 0 < max(m, n) * 8 * k <= FACTOR_BYTES:
            layout.discard(often, repeated)
            return None
        names, df = (c.to_pylist() for c in often.select("term", "df").toArrow().columns)
        ranks = {term: at for at, term in enumerate(sorted(names))}
        names = [names[at] for at in np.argsort(-np.array(df), kind="stable")]  # common words side by side, which caches like
        docs_at = np.sort(docs.select("doc_id").distinct().toArrow().column(0).to_numpy())
        ids = {"i": np.arange(m), "j": np.array([ranks[term] for term in names])}
        ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-cells // RANGE_CELLS))
        shared = spark.sparkContext.broadcast((names, docs_at))
        places = {}

        def arrays(batch):
            names, docs_at = shared.value
            if not places:
                places.update(zip(names, range(len(names)), strict=True))
            found, counts, sizes = [], [], []
            for text in batch.column(1).to_pylist():
                words = Counter(re.findall("[a-z]+", text))
                found += [places.get(w, -1) for w in words]
                counts += words.values()
                sizes.append(len(words))
            j, c = np.array(found, np.int32), np.array(counts, np.float64)
            i = np.repeat(np.searchsorted(docs_at, batch.column(0).to_numpy()).astype(np.int32), sizes)
            yield i[j >= 0], j[j >= 0], c[j >= 0]

        out = cls(spark, ids, docs, arrays, ranges)
        shared.destroy()
        layout.discard(often, repeated)
        some = out.scale["i"] > 0
        out.ids["i"] = np.where(some, np.cumsum(some) - 1, -1)
        out.doc_ids = docs_at
        return out

    def documents(self) -> DataFrame:
        """(doc_id, i) of the documents that have cells."""
        return self.frame("i", "doc_id", self.doc_ids.astype(np.int64)[:, None], "long").select(F.col("doc_id")[0].alias("doc_id"), "i")

    def free(self) -> None:
        layout.discard(*self.by.values())

    def product(self, own: str, factor: np.ndarray, power: int = 1) -> np.ndarray:
        """For each ``own`` id the sum of a (to the given power) times the other side's vector, scales counted in."""
        other, wide = "j" if own == "i" else "i", factor.shape[1]
        shared = self.spark.sparkContext.broadcast(np.ascontiguousarray(factor * self.scale[other][:, None] ** power))

        def sums(ids, a, ends, head):
            vectors = shared.value
            if len(ids) * vectors.shape[1] < LONG * len(head):
                cells = np.take(vectors, ids, axis=0)
                cells *= a[:, None]
                return np.add.reduceat(cells, head, axis=0)
            x = np.zeros((len(head), vectors.shape[1]))
            for r, (first, last) in enumerate(zip(head.tolist(), ends.tolist(), strict=True)):
                for at in range(first, last, AT_ONCE):
                    cut = slice(at, min(at + AT_ONCE, last))
                    x[r] += a[cut] @ vectors.take(ids[cut], axis=0)
            return x

        def run(batches):
            for batch in batches:
                for n in range(batch.num_rows):
                    rows, sizes, ids, a = (c[n].as_py() for c in batch.columns)
                    ids = np.frombuffer(ids, np.int32)
                    a = _values(a, len(ids))
                    ends = np.cumsum(np.frombuffer(sizes, np.int32))
                    yield _batch({"own": np.frombuffer(rows, np.int32), "x": sums(ids, a if power == 1 else a**power, ends, ends - np.frombuffer(sizes, np.int32))})

        del factor
        found = self.by[own].mapInArrow(run, "own binary, x binary").toArrow()  # as many numbers as a factor has
        shared.destroy()
        out = np.zeros((len(self.ids[own]), wide))
        for rows, x in zip(*found.columns, strict=True):
            out[np.frombuffer(rows.as_buffer(), np.int32)] = np.frombuffer(x.as_buffer()).reshape(-1, wide)
        out *= self.scale[own][:, None] ** power
        return out

    def places(self, key: str, ids: np.ndarray) -> np.ndarray:
        """Where ids that are there stand in factors."""
        order = np.argsort(self.ids[key], kind="stable")
        return order[np.searchsorted(self.ids[key], ids, sorter=order)]

    def pairs(self, rows: np.ndarray) -> DataFrame:
        """(i, j) of the cells in the rows at the given places."""
        shared = self.spark.sparkContext.broadcast((np.sort(rows), self.ids["i"], self.ids["j"]))

        def run(batches):
            for batch in batches:
                for n in range(batch.num_rows):
                    wanted, ids_i, ids_j = shared.value
                    own, sizes, other = (np.frombuffer(batch.column(c)[n].as_py(), np.int32) for c in range(3))
                    found = np.isin(own, wanted)
                    if found.any():
                        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids_i[own[found]], sizes[found])), pa.array(ids_j[other[np.repeat(found, sizes)]])], names=["i", "j"])

        out = layout.written(self.by["i"].mapInArrow(run, "i long, j long"))
        shared.destroy()
        return out

    def without(self, i: np.ndarray, j: np.ndarray) -> Packed:
        """The matrix without the cells at the given places; ids stay."""
        out, at = copy.copy(self), {"i": i.astype(np.int64), "j": j.astype(np.int64)}
        out.by = {}
        for own, other in (("i", "j"), ("j", "i")):
            wide = len(self.ids[other])
            shared = self.spark.sparkContext.broadcast((np.unique(at[own]), at[own] * wide + at[other]))

            def run(batches, shared=shared, wide=wide):
                for batch in batches:
                    touched, gone = shared.value
                    for n in range(batch.num_rows):
                        rows, sizes, ids = (np.frombuffer(batch.column(c)[n].as_py(), np.int32) for c in range(3))
                        if not np.isin(rows, touched).any():
                            yield batch.slice(n, 1)
                            continue
                        kept = ~np.isin(np.repeat(rows.astype(np.int64), sizes) * wide + ids, gone)
                        left = np.add.reduceat(kept.astype(np.int32), np.cumsum(sizes) - sizes)
                        if kept.any():
                            a = _values(batch.column(3)[n].as_py(), len(ids))[kept]
                            yield _batch({"own": rows[left > 0], "sizes": left[left > 0].astype(np.int32), "other": ids[kept], "a": _short(a)})

            out.by[own] = layout.written(self.by[own].mapInArrow(run, SCHEMA))
            shared.destroy()
        out._count()
        return out

    def weighted(self) -> Packed:
        """The same blocks scaled to raw counts times ln(rows / rows with the column), rows brought to length 1."""
        out = copy.copy(self)
        m, n = len(self.ids["i"]), len(self.ids["j"])
        some, df = self.scale["i"] > 0, self.sizes["j"]
        out.scale = {"i": np.ones(m), "j": np.where(df > 0, np.log(some.sum() / np.maximum(df, 1)), 0.0)}
        size = np.sqrt(out.product("i", np.ones((n, 1)), 2)[:, 0])
        out.scale["i"] = np.divide(1.0, size, out=np.zeros(m), where=size > 0)
        return out

    def frame(self, key: str, name: str, factor: np.ndarray, kind: str = "double") -> DataFrame:
        """A factor as a written table (key, name); ids whose scale is 0 have no cells and are left out."""
        some = self.scale[key] > 0
        shared = self.spark.sparkContext.broadcast((self.ids[key][some], factor[some]))
        step = 8192

        def run(batches):
            for batch in batches:
                for at in batch.column(0).to_pylist():
                    ids, rows = (x[at : at + step] for x in shared.value)
                    yield pa.RecordBatch.from_arrays([pa.array(ids), vectors(np.ascontiguousarray(rows))], names=[key, name])

        out = layout.written(self.spark.range(0, int(some.sum()), step).mapInArrow(run, f"{key} long, {name} array<{kind}>"))
        out.known_rows = int(some.sum())
        shared.destroy()
        return out


def gaussian(packed: Packed, k: int, iterations: int, callback=None, at=None) -> tuple[np.ndarray, np.ndarray]:
    """W and H after so many iterations, H first, as ``fit`` without penalties makes them.

    ``callback(t, W, H)`` gets written tables after the iterations in ``at`` (each one without it).
    """

    def look(t, w, h):
        if callback and (at is None or t in at):
            frames = packed.frame("i", "w", w), packed.frame("j", "h", h)
            callback(t, *frames)
            layout.discard(*frames)

    return together(packed, [gaussian_job(packed, k, iterations, look)])[0]


def gaussian_job(packed: Packed, k: int, iterations: int, look=None):
    """The fit as a job for ``together``; ``look(t, W, H)`` sees the arrays after every iteration."""
    from dyadfactor.functions.vectors import TINY

    now = {key: start(packed.ids[key], k, seed) * (packed.scale[key] > 0)[:, None] for key, seed in (("i", 1), ("j", 2))}
    for t in range(1, iterations + 1):
        for own, other in (("j", "i"), ("i", "j")):
            x = yield own, now[other]
            now[own] *= x / np.maximum(now[own] @ (now[other].T @ now[other]), TINY)
        if look:
            look(t, now["i"], now["j"])
    return now["i"], now["j"]


def together(packed: Packed, jobs: list) -> list:
    """Results of jobs, whose products are taken side by side: a pass serves all that wait for the same side, within ``FACTOR_BYTES``.

    A job is a generator.  It yields (own, factor), gets the product, and returns its result.
    """
    most = FACTOR_BYTES // (8 * max(1, *(len(x) for x in packed.ids.values())))
    results, waiting = [None] * len(jobs), {}

    def go(n, x=None):
        try:
            waiting[n] = jobs[n].send(x)
        except StopIteration as end:
            results[n] = end.value

    for n in range(len(jobs)):
        go(n)
    while waiting:
        own = max("ji", key=lambda key: sum(x[0] == key for x in waiting.values()))
        served, width = {}, 0
        for n, (key, factor) in waiting.items():
            if key == own and (not served or width + factor.shape[1] <= most):
                served[n], width = factor, width + factor.shape[1]
        x = packed.product(own, np.hstack(list(served.values())))
        edges = np.cumsum([f.shape[1] for f in served.values()])[:-1]
        for n, part in zip(served, np.split(x, edges, axis=1), strict=True):
            del waiting[n]
            go(n, part)
    return results


def start(ids: np.ndarray, k: int, seed: int) -> np.ndarray:
    """The portable start values of ``factor.init_factor``."""
    from dyadfactor.functions import vectors as vc

    f = np.arange(k, dtype=np.int64)
    x = (np.mod(ids, vc.P)[:, None] * vc.MUL_A + f[None, :] * vc.MUL_B + seed * vc.MUL_SEED + vc.ADD_0) % vc.P
    x = (x * x + vc.ADD_1) % vc.P
    return 0.1 + ((x * x + vc.ADD_2) % vc.P).astype(np.float64) / vc.P


def svd(packed: Packed, k: int, power_iters: int = 4, seed: int = 5) -> tuple[np.ndarray, list[float], np.ndarray]:
    """U, S and V of the truncated SVD by subspace iteration, as ``recommend.svd_fit`` makes them."""
    return together(packed, [svd_job(packed, k, power_iters, seed)])[0]


def svd_job(packed: Packed, k: int, power_iters: int = 4, seed: int = 5):
    """The SVD as a job for ``together``."""

    def turned(x):
        values, turn = np.linalg.eigh(x.T @ x)
        return x @ (turn / np.sqrt(np.maximum(values, 1e-300)))

    v = turned((start(packed.ids["j"], k, seed) - 0.6) * (packed.scale["j"] > 0)[:, None])
    for _ in range(power_iters):
        u = turned((yield "i", v))
        v = turned((yield "j", u))
    av = yield "i", v
    values, turn = np.linalg.eigh(av.T @ av)
    order = np.argsort(-values)
    s = np.sqrt(np.maximum(values[order], 0.0))
    return av @ (turn[:, order] / np.maximum(s, 1e-300)), s.tolist(), v @ turn[:, order]


def recommend(packed: Packed, w: np.ndarray, h: np.ndarray, every: int, s: int = 5) -> DataFrame:
    """(i, j, score, rank): the best columns that rows divisible by ``every`` lack.

    Columns go by in the order of their lengths.  A row is done when the product of its length and
    the next column's is below its worst kept score, so no column that could be kept is passed over.
    """
    size = np.sqrt((h * h).sum(axis=1))
    order = np.argsort(-size, kind="stable")
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    shared = packed.spark.sparkContext.broadcast((packed.ids["i"], packed.ids["j"][order], h[order], size[order], place, w))
    step = 4096

    def run(batches):
        for batch in batches:
            out = []
            for n in range(batch.num_rows):
                rows, sizes = (np.frombuffer(batch.column(c)[n].as_py(), np.int32) for c in (0, 1))
                ids_i, ids_j, columns, length, place, w = shared.value
                wanted = np.flatnonzero(ids_i[rows] % every == 0)
                if not len(wanted):
                    continue
                cells = np.frombuffer(batch.column(2)[n].as_py(), np.int32)
                ends = np.cumsum(sizes)
                for r in wanted:
                    own = w[rows[r]]
                    seen = np.sort(place[cells[ends[r] - sizes[r] : ends[r]]])
                    reach = np.sqrt(own @ own) * (1 + 1e-9)
                    ids, best = np.zeros(0, np.int64), np.zeros(0)
                    for at in range(0, len(columns), step):
                        if len(best) == s and reach * length[at] < best[-1]:
                            break
                        scores = columns[at : at + step] @ own
                        free = np.ones(len(scores), bool)
                        lo, hi = np.searchsorted(seen, (at, at + step))
                        free[seen[lo:hi] - at] = False
                        ids, best = np.append(ids, ids_j[at : at + step][free]), np.append(best, scores[free])
                        kept = np.lexsort((ids, -best))[:s]
                        ids, best = ids[kept], best[kept]
                    out += [(int(ids_i[rows[r]]), int(j), float(v), p) for p, (j, v) in enumerate(zip(ids, best, strict=True), 1)]
            if out:
                i, j, v, p = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(i, pa.int64()), pa.array(j, pa.int64()), pa.array(v), pa.array(p, pa.int32())], names=["i", "j", "score", "rank"])

    return packed.by["i"].mapInArrow(run, "i long, j long, score double, rank int")
