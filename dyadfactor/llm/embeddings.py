"""Operator 8: near-duplicate vectors through spherical-cap filters.

Equal vectors are one vector with a multiplicity from the start.  After a random rotation a vector
is cut into two halves; a filter is a pair of random codewords, one per half, and holds every
vector whose summed inner products exceed a bound (a cap around the pair's direction).  As filters
are products, all filters that a vector exceeds follow from two short score lists.

A vector travels once for each first codeword among its filters, as 8-bit components with the norm
of what rounding lost.  Inside such a group the vectors of each filter are compared; a product that
is clear of the threshold by both lost norms is decided there, and only pairs closer to it are
verified from the vectors themselves, in double precision.  A pair that shares several filters
counts in the first of them only.  Groups that hold many vectors are split into parts, and every
two parts meet in a task of their own, so no task grows with a group.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm.common import components, settle, stored

#: Vectors an average filter should hold; filters a vector should be in; fewest it is put in.
FILTER_ROWS, MEMBERSHIPS, LEAST_MEMBERSHIPS = 150, 18, 10
PART_ROWS = 20_000
#: Vectors, about, from which the bound of the caps is taken.
SAMPLE, SAMPLE_SCORES = 4_096, 1 << 26


def shape(n: int) -> tuple[int, float]:
    """(codewords per half, share of all vectors that a filter should hold) for ``n`` vectors."""
    p = min(0.05, FILTER_ROWS / max(n, 1))
    return max(6, math.ceil(math.sqrt(MEMBERSHIPS / p))), p


def codebook(dim: int, words: int, seed: int = 17):
    rng = np.random.default_rng([seed, dim, words])
    turn, _ = np.linalg.qr(rng.standard_normal((dim, dim)))
    half = max(1, dim // 2)
    books = []
    for d in (half, dim - half):
        b = rng.standard_normal((words, d)) if d else np.zeros((words, 0))
        books.append(b / np.maximum(np.linalg.norm(b, axis=1, keepdims=True), 1e-12) if d else b)
    return turn, half, books


def scores(v: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Inner products of unit rows with the codewords of both halves."""
    turn, half, books = codebook(v.shape[1], words)
    r = v @ turn
    return r[:, :half] @ books[0].T, r[:, half:] @ books[1].T


def bound_of(v: np.ndarray, words: int, share: float) -> float:
    """The score that a filter exceeds with probability ``share``, from a sample's rows and of the filters as many as are quick."""
    left, right = (x[:, :1024] for x in scores(v, words))
    pairs = left.shape[1] * right.shape[1]
    rows = min(len(v), max(1, SAMPLE_SCORES // pairs))
    wanted = max(1, round(share * pairs * rows))
    kept, few = np.zeros(0), max(1, (1 << 22) // pairs)
    for a in range(0, rows, few):
        some = (left[a : min(rows, a + few), :, None] + right[a : min(rows, a + few), None, :]).ravel()
        kept = np.concatenate([kept, some])
        if len(kept) > wanted:
            kept = np.partition(kept, len(kept) - wanted)[-wanted:]
    return float(kept.min())


def filters_of(v: np.ndarray, words: int, bound: float) -> tuple[np.ndarray, np.ndarray]:
    """(row, filter) of each unit row's filters above the bound, in order; a row with too few of them gets its best."""
    left, right = scores(v, words)
    row, a = np.nonzero(left >= bound - right.max(axis=1)[:, None])
    pair, b = np.nonzero(right[row] >= (bound - left[row, a])[:, None])
    who, number = row[pair], a[pair].astype(np.int64) * words + b
    poor = np.flatnonzero(np.bincount(who, minlength=len(v)) < LEAST_MEMBERSHIPS)
    if len(poor):
        m = min(LEAST_MEMBERSHIPS, words)
        ia, ib = np.argsort(-left[poor], axis=1)[:, :m], np.argsort(-right[poor], axis=1)[:, :m]
        top = np.take_along_axis(left[poor], ia, 1)[:, :, None] + np.take_along_axis(right[poor], ib, 1)[:, None, :]
        best = np.argsort(-top.reshape(len(poor), -1), axis=1, kind="stable")[:, :LEAST_MEMBERSHIPS]
        few = np.take_along_axis(ia, best // m, 1).astype(np.int64) * words + np.take_along_axis(ib, best % m, 1)
        rest = ~np.isin(who, poor)
        who = np.concatenate([who[rest], np.repeat(poor, best.shape[1])])
        number = np.concatenate([number[rest], few.ravel()])
    order = np.lexsort((number, who))
    return who[order], number[order]


def unit_rows(column: pa.Array):
    """Indices and unit rows of a list column's vectors, dimension by dimension."""
    size = np.diff(np.asarray(column.offsets))
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    first = np.cumsum(size) - size
    for dim in np.unique(size).tolist():
        at = np.flatnonzero(size == dim)
        v = flat[first[at][:, None] + np.arange(dim)]
        v = v / np.abs(v).max(axis=1, keepdims=True)  # so squares neither vanish nor overflow
        yield dim, at, v / np.linalg.norm(v, axis=1, keepdims=True)


def _groups(words: int, bounds: dict, least: float, payload: bool):
    """(uid, mult, vec) -> (group[, uid, body]): one row for each first codeword among a vector's filters."""

    def run(batches):
        for batch in batches:
            for s in range(0, batch.num_rows, 1000):
                part = batch.slice(s, 1000)
                uid, mult = part.column(0).to_numpy(), part.column(1).to_numpy()
                for dim, at, v in unit_rows(part.column(2)):
                    who, number = filters_of(v, words, bounds.get(dim, least * math.sqrt(2.0 / dim)))
                    head = number // words
                    new = np.flatnonzero(np.append(True, (who[1:] != who[:-1]) | (head[1:] != head[:-1])))
                    group = (np.int64(dim) << 32) + head[new]
                    if not payload:
                        yield pa.RecordBatch.from_arrays([pa.array(group)], names=["grp"])
                        continue
                    scale = np.abs(v).max(axis=1) / 127
                    q = np.rint(v / scale[:, None]).astype(np.int8)
                    lost = np.linalg.norm(v - q * scale[:, None], axis=1)
                    start = np.searchsorted(who, np.arange(len(v)))
                    end = np.append(new[1:], len(who))
                    small = number.astype("<u4")
                    fixed = np.stack([scale, lost], axis=1).astype("<f4")
                    count = mult[at].astype("<i8")
                    body = [count[w].tobytes() + fixed[w].tobytes() + q[w].tobytes() + small[start[w] : e].tobytes() for w, e in zip(who[new].tolist(), end.tolist(), strict=True)]
                    yield pa.RecordBatch.from_arrays([pa.array(group), pa.array(uid[at][who[new]]), pa.array(body, pa.binary())], names=["grp", "uid", "body"])

    return run


def shared_filters(at: np.ndarray, first: np.ndarray, number: np.ndarray, key: int, wide: int = 512) -> list[np.ndarray]:
    """Which of the vectors ``at`` are in which filters before ``key`` that two or more of them are in, in strips of columns."""
    size = first[at + 1] - first[at]
    place = np.repeat(first[at] - np.cumsum(size) + size, size) + np.arange(size.sum())
    who, held = np.repeat(np.arange(len(at)), size), number[place]
    before = held < key
    who, held = who[before], held[before]
    kinds, column, times = np.unique(held, return_inverse=True, return_counts=True)
    rank = np.cumsum(times > 1) - 1
    some = times[column] > 1
    who, column = who[some], rank[column[some]]
    out = []
    for c in range(0, int((times > 1).sum()), wide):
        inside = (column >= c) & (column < c + wide)
        strip = np.zeros((len(at), min(wide, int((times > 1).sum()) - c)), np.float32)
        strip[who[inside], column[inside] - c] = 1
        out.append(strip)
    return out


def _compare(words: int, threshold: float):
    """Rows of (grp, a, b, part, uid, body) in group order -> (x, y, n, check).

    ``check`` false: vector x has n links found here and is connected with y; true: x and y need verifying.
    """

    def group(dim, head, one_part, part, uid, body):
        n = len(uid)
        if n < 2:
            return
        raw = [np.frombuffer(x, np.uint8) for x in body]
        fixed = np.stack([x[: 16 + dim] for x in raw])
        mult = np.ascontiguousarray(fixed[:, :8]).view("<i8").ravel()
        scale, lost = np.ascontiguousarray(fixed[:, 8:16]).view("<f4").T
        v = fixed[:, 16:].view(np.int8).astype(np.float32) * scale[:, None]
        lists = [np.ascontiguousarray(x[16 + dim :]).view("<u4") for x in raw]
        number = np.concatenate(lists).astype(np.int64)
        row = np.repeat(np.arange(n), [len(x) for x in lists])
        mine = np.flatnonzero(number // words == head)
        mine = mine[np.argsort(number[mine], kind="stable")]
        cut = np.flatnonzero(np.append(True, np.diff(number[mine]) != 0))
        first = np.searchsorted(row, np.arange(n + 1))
        count, label, sure = np.zeros(n, np.int64), np.arange(n), np.float32(1e-5)
        for a, b in zip(cut, np.append(cut[1:], len(mine)), strict=True):
            at, key = row[mine[a:b]], int(number[mine[a]])
            if len(at) < 2:
                continue
            earlier = None
            for s in range(0, len(at), 512):
                x = at[s : s + 512]
                product = v[x] @ v[at].T
                slack = lost[x][:, None] + lost[at][None, :] + lost[x][:, None] * lost[at][None, :] + sure
                near = product >= threshold - slack
                near[np.arange(len(x)), np.arange(s, s + len(x))] = False
                if not one_part:
                    near &= part[x][:, None] != part[at][None, :]
                hit = np.flatnonzero(near.any(axis=1))
                if not len(hit):
                    continue
                near, x = near[hit], x[hit]
                clear = near & (product[hit] >= threshold + slack[hit])
                apart = clear & (label[x][:, None] != label[at][None, :])
                if apart.any():
                    i, j = np.nonzero(apart)
                    label = settle(n, x[i], at[j], label)
                if earlier is None:
                    earlier = shared_filters(at, first, number, key)
                for column in earlier:  # pairs that share an earlier filter were counted there
                    near &= ~((column[s + hit] @ column.T) > 0)
                count[x] += (near & clear) @ mult[at]
                i, j = np.nonzero(near & ~clear)
                i, j = x[i], at[j]
                once = i < j
                if once.any():
                    yield uid[i[once]], uid[j[once]], np.zeros(once.sum(), np.int64), np.ones(once.sum(), bool)
        on = np.flatnonzero((count > 0) | (label != np.arange(n)))
        yield uid[on], uid[label[on]], count[on], np.zeros(len(on), bool)

    def run(batches):
        kept, last = [], None

        def done():
            t = pa.Table.from_batches(kept)
            grp, a, b = last
            order = np.argsort(t["uid"].to_numpy(), kind="stable")
            body = t["body"].to_pylist()
            found = group(grp >> 32, grp & 0xFFFFFFFF, a == b, t["part"].to_numpy()[order], t["uid"].to_numpy()[order], [body[i] for i in order])
            for x in found:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in x], names=["x", "y", "n", "check"])

        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(i).to_numpy().astype(np.int64) for i in range(3)], axis=1)
            cut = np.flatnonzero(np.append(True, (keys[1:] != keys[:-1]).any(axis=1)))
            for s, e in zip(cut, np.append(cut[1:], len(keys)), strict=True):
                who = tuple(keys[s].tolist())
                if last is not None and who != last:
                    yield from done()
                    kept = []
                last = who
                kept.append(batch.slice(s, e - s))
        if last is not None:
            yield from done()

    return run


def usable(vector):
    """Neither null nor empty nor zero, all components finite."""
    big = F.lit(float("inf"))
    bad = F.exists(vector, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == big))
    return vector.isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.coalesce(F.exists(vector, lambda c: c != 0), F.lit(False))


def links(vectors: DataFrame, threshold: float = 0.9) -> DataFrame:
    """(x, y, n): each row adds n links to vector x, which is connected with y; ``vectors(uid, mult, vec)`` differ in vec."""
    n = vectors.count()
    words, share = shape(n)
    chosen = vectors.where(F.pmod(F.xxhash64("uid"), F.lit(max(1, n))) < SAMPLE).select("vec").limit(4 * SAMPLE).toArrow()["vec"].combine_chunks()  # a bounded sample sets the bound only
    chosen = chosen.chunk(0) if isinstance(chosen, pa.ChunkedArray) else chosen
    bounds = {dim: bound_of(v, words, share) for dim, _, v in unit_rows(chosen)} if len(chosen) else {}
    least = math.sqrt(2 * math.log(max(2.0, 0.5 / share)))  # for a dimension that the sample lacks
    sizes = vectors.mapInArrow(_groups(words, bounds, least, False), "grp long").groupBy("grp").count()
    split = stored(sizes.where(F.col("count") > PART_ROWS).select("grp", F.ceil(F.col("count") / PART_ROWS).cast("int").alias("parts")))
    rows = vectors.mapInArrow(_groups(words, bounds, least, True), "grp long, uid long, body binary")
    if not split.isEmpty():
        rows = rows.join(split, "grp", "left")
        parts = F.coalesce("parts", F.lit(1))
    else:
        parts = F.lit(1)
    rows = rows.withColumn("parts", parts).withColumn("part", F.pmod(F.xxhash64("uid"), F.col("parts")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    rows = rows.select("grp", F.least("part", "other").alias("a"), F.greatest("part", "other").alias("b"), "part", "uid", "body")
    dealt = rows.repartition("grp", "a", "b").sortWithinPartitions("grp", "a", "b")
    found = stored(dealt.mapInArrow(_compare(words, threshold), "x long, y long, n long, check boolean"))
    open_ = found.where("check").select("x", "y").distinct()
    one = vectors.select(F.col("uid").alias("x"), F.col("mult").alias("mx"), F.col("vec").cast("array<double>").alias("vx"))
    two = one.toDF("y", "my", "vy")
    both = open_.join(one, "x").join(two, "y")
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda s, t: s * t), F.lit(0.0), lambda s, t: s + t)
    near = both.where(dot("vx", "vy") / F.sqrt(dot("vx", "vx")) / F.sqrt(dot("vy", "vy")) >= threshold)
    exact = stored(near.select(F.explode(F.array(F.struct("x", "y", F.col("my").alias("n")), F.struct(F.col("y").alias("x"), F.col("x").alias("y"), F.col("mx").alias("n")))).alias("l")).select("l.*"))
    return found.where("not check").select("x", "y", "n").unionByName(exact)


def near_duplicates(frame: DataFrame, id_col="vec_id", vec_col="embedding", threshold=0.9) -> DataFrame:
    """One row per row: (id, n_links, component, kept).

    Vectors link when their cosine is at least ``threshold`` and their dimensions agree; equal ones
    always do.  Null, zero, empty or non-finite vectors link with nothing.  ``n_links`` counts
    rows.  Rows that repeat an id are vectors of their own; the component of linked ones is their
    smallest id.  A row with a null id links with nothing and has a null component.  Extra columns
    are ignored; an empty input gives no rows.  128 bits of hashes stand for a vector's equality.
    """
    kind = frame.schema[vec_col].dataType.simpleString()
    vec = F.col(vec_col) if kind in ("array<float>", "array<double>") else F.col(vec_col).cast("array<double>")
    x = frame.select(F.col(id_col).cast("long").alias("id"), vec.alias("vec"))
    good = F.col("id").isNotNull() & usable(F.col("vec"))
    marks = [F.when(good, F.xxhash64("vec")).alias("h"), F.when(good, F.xxhash64(F.lit(1), "vec")).alias("g")]
    x = x.select("id", "vec", *marks)
    named = x.where("id is not null").select("id", "h", "g").distinct()
    rows = stored(named.unionByName(x.where("id is null").select("id", "h", "g")))
    sizes = rows.where("h is not null").groupBy("h", "g").agg(F.min("id").alias("low"), F.count("*").alias("mult"))
    vectors = x.where("h is not null").groupBy("h", "g").agg(F.any_value("vec").alias("vec")).join(sizes, ["h", "g"])
    vectors = stored(vectors.withColumn("uid", F.monotonically_increasing_id()))
    found = links(vectors.select("uid", "mult", "vec"), threshold)
    n = found.groupBy(F.col("x").alias("uid")).agg(F.sum("n").alias("n"))
    part = components(found.where("x <> y").select(F.col("x").alias("a"), F.col("y").alias("b")))
    state = stored(vectors.select("uid", "h", "g", "low", "mult").join(n, "uid", "left").join(part, F.col("uid") == F.col("node"), "left").select("h", "g", "low", (F.coalesce("n", F.lit(0)) + F.col("mult") - 1).alias("n"), F.coalesce("component", "uid").alias("part")))
    least = state.groupBy("part").agg(F.min("low").alias("component"))
    state = state.join(least, "part").select("h", "g", "n", "component")
    both = rows.join(state, ["h", "g"], "left")
    component = F.coalesce("component", "id")
    return both.select("id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))
