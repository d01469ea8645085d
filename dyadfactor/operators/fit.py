"""Alternating fits: one job line with cut lineage, or a restart per iteration; fold-in and warm start."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.functions.vectors import vec_norm
from dyadfactor.operators import factor as fc
from dyadfactor.plans import layout


def check_rank(a: DataFrame, k: int) -> None:
    m, n = a.agg(F.countDistinct("i"), F.countDistinct("j")).first()
    if not 1 <= k <= max(1, min(m, n)):
        raise ValueError(f"rank {k} must lie between 1 and {min(m, n)}")


class _Half:
    """One side's half-updates under a plan chosen once for its shape."""

    def __init__(self, shape, side, model, k, plan, partitions):
        self.side, self.model, self.k = side, model, k
        m, n = (shape["m"], shape["n"]) if side == "H" else (shape["n"], shape["m"])
        self.plan = plan or layout.choose(m, n, shape["nnz"], k, partitions, model.name)
        self.rows = n

    def run(self, cells, w, h):
        new = layout.written(fc.update(cells, w, h, self.side, self.model, self.k, self.plan))
        new.known_rows = self.rows  # so that a size check needs no job
        return new


def fit(a, k, model, iterations=20, order="HW", plan=None, partitions=None, tol=None, history=False, callback=None, w=None, h=None):
    """(W, H, losses).  ``losses`` has (iteration, loss) pairs if ``history`` or ``tol`` asks for them.

    Without ``plan`` each side takes the one that ``layout.choose`` names for the matrix's shape.
    Under ``colocated`` A is cached twice, by row and by column, and factors are dealt alike, so a
    half-update needs one exchange of partial sums.  Each updated factor is written to the shared
    folder, which cuts its lineage; its predecessor is deleted.
    """
    check_rank(a, k)
    spark = a.sparkSession
    p = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    shape = layout.stats(a)
    half = {side: _Half(shape, side, model, k, plan, p) for side in "HW"}
    placed = layout.Placed(a, p) if any(x.plan == "colocated" for x in half.values()) else None
    if w is None or h is None:
        w0, h0 = (layout.written(x) for x in fc.start(a, k))
        w, h = w if w is not None else w0, h if h is not None else h0
    now = {"W": w, "H": h}
    losses = []
    try:
        for t in range(1, iterations + 1):
            for side in order:
                far, key = ("W", "i") if side == "H" else ("H", "j")
                cells, seen = a, dict(now)
                if half[side].plan == "colocated":
                    cells, seen[far] = placed.by[key], placed.factor(now[far], key)
                new = half[side].run(cells, seen["W"], seen["H"])
                if seen[far] is not now[far]:
                    seen[far].unpersist()
                layout.discard(now[side])
                now[side] = new
            if history or tol is not None:
                losses.append((t, fc.loss(a, now["W"], now["H"], model, k).first()[0]))
                if tol is not None and len(losses) > 1 and abs(losses[-2][1] - losses[-1][1]) <= tol * max(1e-12, abs(losses[-2][1])):
                    break
            if callback:
                callback(t, now["W"], now["H"])
    finally:
        if placed:
            placed.free()
    return now["W"], now["H"], losses


def fit_restarting(a, k, model, iterations=2, plan="shuffle"):
    """The same updates with A written and read anew and both factors written in every iteration."""
    w, h = fc.start(a, k)
    for _ in range(iterations):
        copy = layout.written(a)
        w, h = iterate(copy, k, model, 1, w, h, plan)
        layout.discard(copy)
    return w, h


def iterate(a, k, model, iterations, w=None, h=None, plan="shuffle"):
    """Both factors after a few iterations, each half-update written before the next."""
    if w is None or h is None:
        w, h = fc.start(a, k)
    for _ in range(iterations):
        new = layout.written(fc.update(a, w, h, "H", model, k, plan))
        layout.discard(h)
        h = new
        new = layout.written(fc.update(a, w, h, "W", model, k, plan))
        layout.discard(w)
        w = new
    return w, h


def fold_in(a_new, h, model, k, iterations=1):
    """Vectors of new rows with H fixed."""
    w = fc.init_factor(a_new, "i", k, 1, "w")
    for _ in range(iterations):
        w = fc.update(a_new, w, h, "W", model, k)
    return w


def warm_start(factor, ids, key, name, k, seed):
    """Old vectors where they exist, start vectors for new ids."""
    fresh = fc.init_factor(ids, key, k, seed, "_new")
    return fresh.join(factor, key, "left").select(key, F.coalesce(name, "_new").alias(name))


def unit_rows(frame, name):
    return frame.withColumn(name, F.transform(name, lambda x: x / F.greatest(vec_norm(name), F.lit(fc.TINY))))
