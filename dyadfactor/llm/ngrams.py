"""Interpolated modified Kneser-Ney model of words, kept as sharded tables from counts to scores.

The log probability of a word is a sum over orders of one number per n-gram that was seen and
one per context that was seen, and every n-gram but those at a text's end is a context as often
as it stands in the text.  So a model is one table (key, value), a text's bits are the sum of
its distinct n-grams of all orders joined with that table, and nothing but a few sums of each
order reaches the driver.

Trusted texts are counted in two folds by text.  A trusted text is scored by the fold that it
is not in, all other texts by the mean of both, so perplexities of seen and unseen texts compare.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm import words as W
from dyadfactor.llm.common import stored

ORDER, FOLDS = 3, 2
#: Words that stand before and after each text.
BEGIN, END = 1, 2


def padded(hashes: np.ndarray, first: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Words of rows with ``order - 1`` begins and one end each; row of each word; index in its row."""
    size = np.diff(first)
    full = size + order
    at = np.append(0, np.cumsum(full))
    out = np.full(at[-1], BEGIN, np.uint64)
    row = np.repeat(np.arange(len(size)), full)
    into = np.arange(at[-1]) - at[:-1][row]
    out[(into >= order - 1) & (into < full[row] - 1)] = hashes[first[0] : first[-1]]
    out[at[1:] - 1] = END
    return out, row, into


def _distinct(order: int, orders: list[int]):
    """(row id, lower-cased text) -> (rid, k, w1 ... w_order, n): each row's distinct n-grams, shorter ones with leading zeros."""
    weights = W.constants(7, order)

    def run(batches):
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(1))
            rid = batch.column(0).to_numpy(zero_copy_only=False)
            for a, b in W.slices(offsets):
                part = raw[offsets[a] : offsets[b]]
                starts, ends, first = W.word_bounds(part, offsets[a : b + 1] - offsets[a])
                seq, row, into = padded(W.word_hashes(part, starts, ends), first, order)
                full = np.diff(first)[row] > 0
                for k in orders:
                    ok = full & (into >= (order - 2 if k < order else order - 1))
                    end = np.flatnonzero(ok)
                    if len(end) == 0:
                        continue
                    own = [seq[end - d] if d < k else np.zeros(len(end), np.uint64) for d in range(order - 1, -1, -1)]
                    mark = np.zeros(len(end), np.uint64)
                    for w, c in zip(own, weights, strict=True):
                        mark = W.mix(mark + w * c)
                    mark = W.mix(mark + row[end].astype(np.uint64))
                    _, one, n = np.unique(mark, return_index=True, return_counts=True)
                    one_row = rid[a:b][row[end][one]]
                    columns = [pa.array(one_row), pa.array(np.full(len(one), k, np.int32)), *[pa.array(w[one].view(np.int64)) for w in own], pa.array(n.astype(np.int32))]
                    yield pa.RecordBatch.from_arrays(columns, names=["rid", "k", *names(order), "n"])

    return run


def names(order: int) -> list[str]:
    return [f"w{i}" for i in range(1, order + 1)]


def grams(rows: DataFrame, order: int, orders: list[int]) -> DataFrame:
    """(rid, k, w1 ... w_order, n) of ``rows(rid, text)``."""
    schema = ", ".join(["rid long", "k int", *[f"{w} long" for w in names(order)], "n int"])
    return rows.select("rid", F.lower("text").alias("text")).mapInArrow(_distinct(order, orders), schema)


def key_of(k: int, words: list[str], order: int):
    """64-bit key of a k-gram whose words are the last columns of ``words``."""
    return F.xxhash64(F.lit(k), *[F.lit(0).cast("long")] * (order - len(words)), *words)


def discounts(counts: DataFrame) -> dict[int, list[float]]:
    """Three modified discounts of each fold."""
    found = {}
    for r in counts.groupBy("fold").agg(*[F.sum((F.col("n") == k).cast("double")).alias(f"n{k}") for k in range(1, 5)]).collect():
        n1, n2, n3, n4 = (float(r[f"n{k}"] or 0) for k in range(1, 5))
        y = n1 / (n1 + 2 * n2) if n1 else 0.0
        found[r.fold] = [min(max(k - (k + 1) * y * b / a if a else 0.5 * k, 0.05), k - 0.05) for k, (a, b) in enumerate(((n1, n2), (n2, n3), (n3, n4)), 1)]
    return found


def levels(trusted: DataFrame, order: int = ORDER) -> tuple[list[tuple[DataFrame, DataFrame]], dict[int, float]]:
    """Per order its (fold, words, p, back) of seen n-grams and (fold, words, gamma) of seen contexts; an unseen word's p by fold.

    ``trusted(rid, text)``; ``back`` is the probability of the n-gram's suffix one order lower.
    """
    every = names(order)
    c = grams(trusted, order, [order]).withColumn("fold", F.pmod("rid", F.lit(FOLDS)).cast("int"))
    c = stored(c.groupBy("fold", *every).agg(F.sum("n").alias("n")))
    counts = [c]
    for k in range(order - 1, 0, -1):  # a lower order counts the different words seen before it
        c = stored(c.groupBy("fold", *every[order - k :]).agg(F.count("*").alias("n")))
        counts.append(c)
    out, lower, unseen = [], None, {}
    for k, c in enumerate(reversed(counts), 1):
        own, ctx = every[order - k :], every[order - k : -1]
        off = F.lit(0.0)
        for fold, d in discounts(c).items():
            off = F.when(F.col("fold") == fold, F.when(F.col("n") == 1, d[0]).when(F.col("n") == 2, d[1]).otherwise(d[2])).otherwise(off)
        mass = c.groupBy("fold", *ctx).agg(F.sum("n").cast("double").alias("total"), F.sum(off).alias("mass"), F.count("*").alias("types"))
        gamma = mass.select("fold", *ctx, (F.col("mass") / F.col("total")).alias("gamma"), "total", "types")
        seen = c.select("fold", *own, (F.col("n") - off).alias("left"))
        if k == 1:
            gamma = gamma.collect()  # a row per fold
            unseen = {r.fold: r.gamma / (r.types + 1) for r in gamma}
            base = F.lit(0.0)
            total = F.lit(1.0)
            for r in gamma:
                base = F.when(F.col("fold") == r.fold, unseen[r.fold]).otherwise(base)
                total = F.when(F.col("fold") == r.fold, r.total).otherwise(total)
            p = seen.select("fold", *own, (F.col("left") / total + base).alias("p"), F.lit(1.0).alias("back"), F.lit(1.0).alias("gamma"))
            contexts = None
        else:
            contexts = stored(gamma.select("fold", *ctx, "gamma", "total"))
            low = lower.select("fold", *own[1:], F.col("p").alias("back"))
            p = seen.join(contexts, ["fold", *ctx]).join(low, ["fold", *own[1:]])
            p = p.select("fold", *own, (F.col("left") / F.col("total") + F.col("gamma") * F.col("back")).alias("p"), "back", "gamma")
        lower = stored(p)
        out.append((lower, contexts))
    return out, unseen


def model(trusted: DataFrame, order: int = ORDER) -> tuple[DataFrame, dict[int, float]]:
    """(key, v0, v1): what each occurrence of an n-gram adds to a text's log2 probability, by fold; log2 p of an unseen word by fold."""
    every = names(order)
    tables, unseen = levels(trusted, order)
    parts = []
    for k, (p, contexts) in enumerate(tables, 1):
        parts.append(p.select(key_of(k, every[order - k :], order).alias("key"), "fold", F.log2(F.col("p") / F.col("back") / F.col("gamma")).alias("v")))
        if contexts is not None:
            parts.append(contexts.select(key_of(k - 1, every[order - k : -1], order).alias("key"), "fold", F.log2("gamma").alias("v")))
    rows = parts[0]
    for x in parts[1:]:
        rows = rows.unionByName(x)
    both = rows.groupBy("key").agg(*[F.sum(F.when(F.col("fold") == f, F.col("v"))).alias(f"v{f}") for f in range(FOLDS)])
    return both, {f: float(np.log2(unseen[f])) if f in unseen else 0.0 for f in range(FOLDS)}


def bits(rows: DataFrame, trusted: DataFrame, order: int = ORDER) -> DataFrame:
    """(rid, n_words, b0, b1): bits of each of ``rows(rid, text)`` that has words, under the model of each fold of ``trusted(rid, text)``."""
    table, unseen = model(trusted, order)
    g = grams(rows, order, list(range(1, order + 1)))
    last = F.col(names(order)[-1])
    kind = F.when((F.col("k") > 1) | (last == BEGIN), 0).when(last == END, 2).otherwise(1)
    g = g.select("rid", F.xxhash64("k", *names(order)).alias("key"), "n", kind.alias("kind"))
    found = g.join(table, "key", "left")
    values = [F.coalesce(f"v{f}", F.when(F.col("kind") > 0, unseen[f]).otherwise(0.0)) for f in range(FOLDS)]
    return found.groupBy("rid").agg(F.sum(F.when(F.col("kind") == 1, F.col("n")).otherwise(0)).alias("n_words"), *[(-F.sum(F.col("n") * v)).alias(f"b{f}") for f, v in enumerate(values)])
