"""Multiplicative factor updates for three likelihoods, as joins, vector sums and small broadcasts.

A(i, j, a) holds positive cells; W(i, w) and H(j, h) hold factor vectors.  Every function works
for either side: ``side="H"`` updates H from W, ``side="W"`` the reverse.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyadfactor.functions.vectors import TINY, log_gamma, portable_unit, vec_dot
from dyadfactor.plans import kernels as kn
from dyadfactor.plans import layout
from dyadfactor.plans.kernels import apply_small, column_sum, gram, times_matrix, vector_sums  # noqa: F401


@dataclass(frozen=True)
class Gaussian:
    l1: float = 0.0
    orthogonal: float = 0.0
    name = "gaussian"


@dataclass(frozen=True)
class Poisson:
    name = "poisson"


@dataclass(frozen=True)
class Exponential:
    support: str = "observed"
    damping: float = 1.0
    name = "exponential"


MODELS = {"gaussian": Gaussian(), "poisson": Poisson(), "exponential": Exponential()}


def sides(side: str) -> tuple[str, str, str, str]:
    """(own key, own vector, other key, other vector)."""
    if side not in ("H", "W"):
        raise ValueError("side is 'H' or 'W'")
    return ("j", "h", "i", "w") if side == "H" else ("i", "w", "j", "h")


def init_factor(ids: DataFrame, key: str, k: int, seed: int, name: str, method: str = "portable") -> DataFrame:
    """(key, vector): positive start values that depend on id, position and seed only.

    ``method="portable"`` is a hash that any engine computes alike, ``"xxhash"`` Spark's own.
    """
    if k < 1:
        raise ValueError("rank must be at least 1")
    unit = {"portable": lambda f: portable_unit(key, f, seed), "xxhash": lambda f: F.shiftrightunsigned(F.xxhash64(key, f, F.lit(seed)), 11).cast("double") / float(1 << 53)}.get(method)
    if unit is None:
        raise ValueError("method is 'portable' or 'xxhash'")
    positions = F.sequence(F.lit(0), F.lit(k - 1))
    return ids.select(F.col(key).cast("long").alias(key)).distinct().select(key, F.transform(positions, lambda f: 0.1 + unit(f)).alias(name))


def start(a: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
    return init_factor(a, "i", k, 1, "w"), init_factor(a, "j", k, 2, "h")


def rank_of(factor: DataFrame, name: str) -> int:
    row = factor.select(F.size(name)).first()
    if row is None:
        raise ValueError("empty factor")
    return row[0]


def reconstruct() -> Column:
    return F.greatest(vec_dot("w", "h"), F.lit(TINY))


def ratio_cells(a: DataFrame, w: DataFrame, h: DataFrame, power: int = 1) -> DataFrame:
    """Observed cells with both vectors, the reconstruction r, and a / r**power."""
    both = a.drop("salt").join(plain(w), "i").join(plain(h), "j").withColumn("r", reconstruct())
    return both.withColumn("q", F.col("a") / F.pow("r", F.lit(float(power))))


def half_sums(a, w, h, side, model, k, plan="shuffle", fuse=True) -> DataFrame:
    """(key, x), for the Exponential model (key, x, y), of one half-update by the named plan.

    Cells of the Poisson and Exponential models need both factors.  ``broadcast``, ``grid`` and the
    joins attach both and add up at once; the other plans, and ``fuse=False``, first make the
    ratios and then run the product over them.
    """
    layout.check_plan(plan)
    own, mine, other, vec = sides(side)
    factor, own_factor = (w, h) if side == "H" else (h, w)
    if model.name == "gaussian":
        return layout.product(a, factor, own, other, vec, k, plan)
    if plan in ("long", "factor_major", "block") or not fuse:
        cells = ratio_cells(a, w, h, 1 if model.name == "poisson" else 2)
        plan = plan if plan in ("long", "factor_major", "block") else "shuffle"
        x = layout.product(cells.select("i", "j", F.col("q").alias("a")), factor, own, other, vec, k, plan)
        if model.name == "poisson":
            return x
        y = layout.product(cells.select("i", "j", (1 / F.col("r")).alias("a")), factor, own, other, vec, k, plan)
        return x.join(y.withColumnRenamed("x", "y"), own)
    if plan == "grid":
        return layout.grid_sums(a, factor, own_factor, own, other, vec, mine, model.name, k)
    cells = layout.attached(layout.attached(a, factor, other, k, plan).drop("salt"), plain(own_factor), own, k, "broadcast" if plan == "broadcast" else "shuffle")
    return kn.cell_sums(cells, own, vec, mine, model.name, k)


def numerator(a, w, h, side, model, k, plan="shuffle", fuse=True) -> DataFrame:
    """(key, x): the numerator of one half-update."""
    return half_sums(a, w, h, side, model, k, plan, fuse).select(sides(side)[0], "x")


def exponential_parts(a, w, h, side, k, plan="shuffle", fuse=True) -> DataFrame:
    """(key, x, y): numerator and observed denominator from one aggregation."""
    return half_sums(a, w, h, side, MODELS["exponential"], k, plan, fuse)


def _bounded(w, h, max_cells: int | None) -> None:
    if max_cells is not None and w.count() * h.count() > max_cells:
        raise ValueError(f"more than {max_cells} cells; use the observed support")


def _dense(w, h, side, k, what) -> DataFrame:
    """(key, y): ``what`` of every cell of the reconstruction, summed block by block."""
    own, mine, other, vec = sides(side)
    own_factor, factor = (h, w) if side == "H" else (w, h)
    smaller = min((own_factor.count(), "near"), (factor.count(), "far"))
    copied = smaller[1] if smaller[0] * (8 + 8 * k) <= layout.BROADCAST_BYTES else None
    return kn.dense_sums(own_factor, own, mine, factor, other, vec, k, what, copied)


def dense_denominator(w, h, side, k, max_cells: int | None = None) -> DataFrame:
    """(key, y): the Exponential denominator over all cells; refuses more than ``max_cells`` if a bound is given."""
    _bounded(w, h, max_cells)
    return _dense(w, h, side, k, "inverse")


def y_via_reconstruction(w, h, side, k, max_cells: int | None = None) -> DataFrame:
    """(key, y): the Gaussian denominator through the dense reconstruction, the order of products to avoid."""
    _bounded(w, h, max_cells)
    return _dense(w, h, side, k, "plain")


def multiply_ratio(factor, name, own, parts, k, eps=TINY, damping=1.0) -> DataFrame:
    """(key, vector): each component times x / y; a key without cells gets numerator 0."""
    both = factor.join(parts, own, "left") if parts is not None else factor
    zero = F.array_repeat(F.lit(0.0), k)
    ratio = F.zip_with(F.coalesce("x", zero), F.coalesce("y", zero), lambda a, b: a / F.greatest(b, F.lit(eps)))
    if damping != 1.0:
        ratio = F.transform(ratio, lambda r: F.pow(r, F.lit(damping)))
    return both.select(own, F.zip_with(name, ratio, lambda a, r: a * r).alias(name))


def plain(factor: DataFrame) -> DataFrame:
    """A factor without the copies that a placement makes of hot vectors."""
    return factor.where("salt = 0").drop("salt") if "salt" in factor.columns else factor


def auto_plan(a, w, h, side, model, k) -> str:
    m, n = (w.count(), h.count()) if side == "H" else (h.count(), w.count())
    plan = layout.choose(m, n, a.count(), k, int(a.sparkSession.conf.get("spark.sql.shuffle.partitions")), model.name)
    return "shuffle" if plan == "colocated" else plan  # nothing is placed yet


def update(a, w, h, side, model, k, plan="shuffle", fuse=True) -> DataFrame:
    """The updated factor of one side.

    ``plan="auto"`` counts A and both factors and takes the plan that ``layout.choose`` names.
    """
    own, name, _, vec = sides(side)
    if plan == "auto":
        plan = auto_plan(a, w, h, side, model, k)
    factor, other = [plain(x) for x in ((h, w) if side == "H" else (w, h))]
    if model.name == "exponential":
        if model.support == "all":
            parts = numerator(a, w, h, side, model, k, plan, fuse).join(dense_denominator(w, h, side, k), own, "full")
        else:
            parts = exponential_parts(a, w, h, side, k, plan, fuse)
        return multiply_ratio(factor, name, own, parts, k, damping=model.damping)
    x = numerator(a, w, h, side, model, k, plan, fuse)
    if model.name == "poisson":
        joined = factor.join(x, own, "left").crossJoin(F.broadcast(column_sum(other, vec, k))).withColumnRenamed("s", "y")
        return multiply_ratio(joined, name, own, None, k)
    joined = apply_small(gram(other, vec, k), factor.join(x, own, "left"), name, k)
    if model.l1:
        joined = joined.withColumn("y", F.transform("y", lambda y: y + model.l1))
    if model.orthogonal:
        joined = apply_small(gram(factor, name, k), joined, name, k, "z")
        mu = model.orthogonal
        joined = joined.withColumn("x", F.zip_with(F.coalesce("x", F.array_repeat(F.lit(0.0), k)), F.col(name), lambda x, v: x + mu * v))
        joined = joined.withColumn("y", F.zip_with("y", "z", lambda y, z: y + mu * z)).drop("z")
    return multiply_ratio(joined, name, own, None, k)


def gradient(a, w, h, side, k) -> DataFrame:
    """(key, g): gradient of the Exponential loss over observed cells."""
    own, *_ = sides(side)
    return exponential_parts(a, w, h, side, k).select(own, F.zip_with("y", "x", lambda y, x: y - x).alias("g"))


def additive_step(a, w, h, side, k, step: float | str = 0.01, floor=TINY) -> DataFrame:
    """A gradient step kept above ``floor``; ``step="multiplicative"`` takes own / denominator per component."""
    own, name, *_ = sides(side)
    factor = h if side == "H" else w
    both = factor.join(exponential_parts(a, w, h, side, k), own, "left")
    zero = F.array_repeat(F.lit(0.0), k)
    x, y = F.coalesce("x", zero), F.coalesce("y", zero)
    if step == "multiplicative":
        size = F.zip_with(name, y, lambda v, d: v / F.greatest(d, F.lit(TINY)))
    else:
        size = F.transform(name, lambda v: F.lit(float(step)))
    move = F.zip_with(size, F.zip_with(x, y, lambda p, q: p - q), lambda s, d: s * d)
    return both.select(own, F.zip_with(name, move, lambda v, d: F.greatest(v + d, F.lit(floor))).alias(name))


def loss(a, w, h, model, k, max_cells: int | None = None) -> DataFrame:
    """One row (loss); but for the Exponential model on all cells, dense sums come from small matrices.

    The Exponential loss is that of the model's support: observed cells, or all cells, where an
    unobserved one adds the logarithm of its reconstruction.
    """
    w, h = plain(w), plain(h)
    cells = a.drop("salt").join(w, "i").join(h, "j").withColumn("r", reconstruct())
    if model.name == "gaussian":
        seen = cells.agg(F.sum(F.col("a") * F.col("a") - 2 * F.col("a") * F.col("r")).alias("s"))
        small = gram(w, "w", k).crossJoin(gram(h, "h", k).withColumnRenamed("c", "d"))
        return seen.crossJoin(small).select((F.coalesce("s", F.lit(0.0)) + vec_dot("c", "d")).alias("loss"))
    if model.name == "poisson":
        seen = cells.agg(F.sum(F.col("a") * F.log("r")).alias("s"))
        small = column_sum(w, "w", k).withColumnRenamed("s", "c").crossJoin(column_sum(h, "h", k).withColumnRenamed("s", "d"))
        return seen.crossJoin(small).select((vec_dot("c", "d") - F.coalesce("s", F.lit(0.0))).alias("loss"))
    if model.support == "all":
        _bounded(w, h, max_cells)
        every = _dense(w, h, "H", k, "log").agg(F.sum(F.col("y")[0]).alias("l"))
        seen = cells.agg(F.coalesce(F.sum(F.col("a") / F.col("r")), F.lit(0.0)).alias("s"))
        return seen.crossJoin(every).select((F.col("s") + F.col("l")).alias("loss"))
    return cells.agg(F.coalesce(F.sum(F.log("r") + F.col("a") / F.col("r")), F.lit(0.0)).alias("loss"))


def log_likelihood(a, w, h, model, sigma: float = 1.0) -> DataFrame:
    """One row (log_likelihood): log density of the observed cells, constants included."""
    cells = a.join(w, "i").join(h, "j").withColumn("r", reconstruct())
    if model.name == "gaussian":
        d = F.col("a") - F.col("r")
        cell = -0.5 * math.log(2 * math.pi * sigma * sigma) - d * d / (2 * sigma * sigma)
    elif model.name == "poisson":
        cell = F.col("a") * F.log("r") - F.col("r") - log_gamma(F.col("a") + 1)
    else:
        cell = -F.log("r") - F.col("a") / F.col("r")
    return cells.agg(F.sum(cell).alias("log_likelihood"))


def normalize_factors(w, h, k, norm="l1"):
    """(W, H) with unit columns of W and the scale moved into H; the product is unchanged."""
    if norm == "l1":
        scale = column_sum(w, "w", k)
    else:
        scale = gram(w, "w", k).select(F.array(*[F.sqrt(F.col("c")[f * k + f]) for f in range(k)]).alias("s"))
    scale = scale.select(F.transform("s", lambda s: F.greatest(s, F.lit(TINY))).alias("s"))
    down = w.crossJoin(F.broadcast(scale)).select("i", F.zip_with("w", "s", lambda v, s: v / s).alias("w"))
    return down, h.crossJoin(F.broadcast(scale)).select("j", F.zip_with("h", "s", lambda v, s: v * s).alias("h"))
