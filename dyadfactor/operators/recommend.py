"""Baselines, recommendation and its evaluation on held-out pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from dyadfactor.functions.vectors import portable_unit, vec_argmax, vec_dot
from dyadfactor.operators import factor as fc
from dyadfactor.operators.fit import unit_rows
from dyadfactor.plans import layout
from dyadfactor.sources.dyads import walk


def svd_fit(a: DataFrame, k: int, power_iters: int = 4, seed: int = 5, plan: str = "broadcast"):
    """(U(i, w), S, V(j, h)) of the truncated SVD by subspace iteration; only k x k matrices reach the driver.

    ``broadcast`` copies a factor within its bound and shuffles beyond it.
    """
    import numpy as np

    def orthonormal(frame, key, name):
        frame = layout.written(frame)
        c = np.array(fc.gram(frame, name, k).first()[0]).reshape(k, k)
        values, vectors = np.linalg.eigh(c)
        return rotate(frame, name, vectors / np.sqrt(np.maximum(values, 1e-300)))

    def rotate(frame, name, turn):
        out = layout.written(fc.times_matrix(frame, name, turn, name))
        layout.discard(frame)
        return out

    cells = [portable_unit("j", F.lit(f), seed) - 0.5 for f in range(k)]
    v = orthonormal(a.select("j").distinct().select(F.col("j").cast("long").alias("j"), F.array(*cells).alias("h")), "j", "h")
    for _ in range(power_iters):
        u = orthonormal(layout.product(a, v, "i", "j", "h", k, plan).withColumnRenamed("x", "w"), "i", "w")
        v = orthonormal(layout.product(a, u, "j", "i", "w", k, plan).withColumnRenamed("x", "h"), "j", "h")
    av = layout.written(layout.product(a, v, "i", "j", "h", k, plan).withColumnRenamed("x", "w"))
    c = np.array(fc.gram(av, "w", k).first()[0]).reshape(k, k)
    values, vectors = np.linalg.eigh(c)
    order = np.argsort(-values)
    s = np.sqrt(np.maximum(values[order], 0.0))
    u = rotate(av, "w", vectors[:, order] / np.maximum(s, 1e-300))
    return u, s.tolist(), rotate(v, "h", vectors[:, order])


def svd_factors(a, k, power_iters=4):
    """(W, H) whose products are the SVD scores."""
    u, s, v = svd_fit(a, k, power_iters)
    scaled = u.select("i", F.zip_with("w", F.array(*[F.lit(x) for x in s]), lambda x, y: x * y).alias("w"))
    return scaled, v


def random_scores(pairs: DataFrame, seed: int = 11) -> DataFrame:
    return pairs.withColumn("score", portable_unit("i", "j", seed))


def popularity_scores(pairs: DataFrame, a: DataFrame) -> DataFrame:
    freq = a.groupBy("j").agg(F.count("*").cast("double").alias("score"))
    return pairs.join(freq, "j", "left").withColumn("score", F.coalesce("score", F.lit(0.0)))


def score_pairs(w, h, pairs: DataFrame) -> DataFrame:
    """Reconstruction of the given pairs only."""
    both = pairs.join(w, "i", "left").join(h, "j", "left")
    return both.withColumn("score", F.coalesce(vec_dot("w", "h"), F.lit(0.0))).drop("w", "h")


def top_rows(a: DataFrame, u: int) -> DataFrame:
    """(i, n): the rows with most different columns."""
    return a.groupBy("i").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "i").limit(u)


def holdout(a: DataFrame, users: DataFrame, seed: int = 3) -> DataFrame:
    """(i, j): one stored column per user, by smallest hash."""
    x = a.join(users.select("i"), "i", "left_semi").select("i", "j", portable_unit("i", "j", seed).alias("u"))
    return x.groupBy("i").agg(F.min_by("j", F.struct("u", "j")).alias("j"))


def train_without(a: DataFrame, held: DataFrame) -> DataFrame:
    return a.join(held, ["i", "j"], "left_anti")


def negatives(a: DataFrame, users: DataFrame, columns: int, c: int = 99, seed: int = 13) -> DataFrame:
    """(i, j): exactly ``c`` columns a user lacks (all of them if there are fewer).

    Every user walks over the columns from a hashed start by a hashed prime step, which meets no
    column twice; as many steps as the user has columns, and ``c`` more, hold enough free ones.
    ``users`` carries that number as ``n``, as ``top_rows`` gives it.
    """
    first, step = walk("i", seed, columns)
    steps = F.sequence(F.lit(0).cast("long"), F.least(F.lit(columns), F.col("n") + c) - 1)
    d = users.select("i", first.alias("s"), step.alias("t"), F.explode(steps).alias("d"))
    d = d.select("i", "d", F.pmod(F.col("s") + F.col("d") * F.col("t"), F.lit(columns)).alias("j"))
    free = d.join(a.select("i", "j"), ["i", "j"], "left_anti")
    w = Window.partitionBy("i").orderBy("d")
    return free.withColumn("r", F.row_number().over(w)).where(F.col("r") <= c).select("i", "j")


def cases(held: DataFrame, negative: DataFrame) -> DataFrame:
    """(i, j, is_holdout)."""
    return held.withColumn("is_holdout", F.lit(True)).unionByName(negative.join(held.select("i"), "i", "left_semi").withColumn("is_holdout", F.lit(False)))


def holdout_rank(scores: DataFrame) -> DataFrame:
    """(i, rank): 1 + better + half of the ties, by sums and not by sorting."""
    own = scores.where("is_holdout").select("i", F.col("score").alias("own"))
    x = scores.where("not is_holdout").join(own, "i")
    rank = 1 + F.sum((F.col("score") > F.col("own")).cast("double")) + 0.5 * F.sum((F.col("score") == F.col("own")).cast("double"))
    return x.groupBy("i").agg(rank.alias("rank"))


def mean_rank(scores: DataFrame) -> DataFrame:
    return holdout_rank(scores).agg(F.avg("rank").alias("mean_rank"), F.count("*").alias("cases"))


def mean_rank_of(users, held, scores) -> float | None:
    """``mean_rank`` of as many arrays as cases have columns; as there, a user needs a held-out case and another one."""
    import numpy as np

    ids, at = np.unique(users, return_inverse=True)
    own = np.full(len(ids), np.nan)
    own[at[held]] = scores[held]
    other, mine = at[~held], own[at[~held]]
    rank = 1 + np.bincount(other, (scores[~held] > mine) + 0.5 * (scores[~held] == mine), len(ids))
    rank = rank[(np.bincount(other, minlength=len(ids)) > 0) & ~np.isnan(own)]
    return float(rank.mean()) if len(rank) else None


def recommend(w, h, a: DataFrame, users: DataFrame, s: int = 5) -> DataFrame:
    """(i, j, score, rank): the best columns a user lacks.

    H goes by in blocks; each block keeps its own best few per user before blocks meet.
    """
    own = w.join(users.select("i"), "i", "left_semi")
    blocks = h.select("j", "h", F.pmod(F.xxhash64("j"), F.lit(16)).alias("b"))
    own = own.withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(15).cast("long"))))
    x = own.join(blocks, "b").select("i", "j", "b", vec_dot("w", "h").alias("score")).join(a.select("i", "j"), ["i", "j"], "left_anti")
    near = F.row_number().over(Window.partitionBy("i", "b").orderBy(F.desc("score"), "j"))
    x = x.withColumn("rank", near).where(F.col("rank") <= s)
    best = F.row_number().over(Window.partitionBy("i").orderBy(F.desc("score"), "j"))
    return x.withColumn("rank", best).where(F.col("rank") <= s).select("i", "j", "score", "rank")


def related_columns(h, wanted: DataFrame, s: int = 5) -> DataFrame:
    """(j, other, cosine, rank): nearest columns of H for the wanted ones.

    As in ``recommend``, H goes by in blocks and each keeps its own best few per wanted column.
    """
    unit = unit_rows(h, "h")
    left = unit.join(wanted.select("j"), "j", "left_semi").withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(15).cast("long"))))
    blocks = unit.select(F.col("j").alias("other"), F.col("h").alias("g"), F.pmod(F.xxhash64("j"), F.lit(16)).alias("b"))
    x = left.join(blocks, "b").where("j <> other").select("j", "other", "b", vec_dot("h", "g").alias("cosine"))
    near = F.row_number().over(Window.partitionBy("j", "b").orderBy(F.desc("cosine"), "other"))
    x = x.withColumn("rank", near).where(F.col("rank") <= s)
    best = F.row_number().over(Window.partitionBy("j").orderBy(F.desc("cosine"), "other"))
    return x.withColumn("rank", best).where(F.col("rank") <= s).select("j", "other", "cosine", "rank")


def top_members(factor: DataFrame, key: str, name: str, s: int = 5) -> DataFrame:
    """(f, key, v, rank): the ids with the largest component f."""
    x = factor.select(key, F.posexplode(name).alias("f", "v"))
    return x.withColumn("rank", F.row_number().over(Window.partitionBy("f").orderBy(F.desc("v"), key))).where(F.col("rank") <= s)


def assign(factor: DataFrame, key: str, name: str) -> DataFrame:
    """(key, cluster): position of the largest component."""
    return factor.select(key, vec_argmax(name).alias("cluster"))


def purity(assigned: DataFrame, truth: DataFrame, key: str, label: str) -> DataFrame:
    """One row (purity): share of ids in their cluster's commonest label."""
    x = assigned.join(truth, key).groupBy("cluster", label).agg(F.count("*").alias("n")).groupBy("cluster").agg(F.max("n").alias("best"), F.sum("n").alias("all"))
    return x.agg((F.sum("best") / F.sum("all")).alias("purity"))
