"""Interpolated modified Kneser-Ney model of symbols (code points), in sharded count tables.

The alphabet is whatever the trusted texts hold.  Counts, continuation counts, discounts and
probabilities are joins and sums of tables keyed by the n-gram itself.  The log probability of a
symbol is a sum over orders of one number per n-gram that was seen and one per context that was
seen, so a model is one table (key, v0, v1) and a text's bits are the sum over its n-grams of all
orders.  The commonest rows of that table, at most ``HOT_ROWS`` of them whatever the model's size,
go to every task and settle most n-grams where the text is read; a text's distinct other n-grams
are joined with the whole table.

Trusted texts are counted in two folds by text; a trusted text is scored by the fold it is not in.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm import words as W
from dyadfactor.llm.common import stored

ORDER, FOLDS = 5, 2
#: Rows of the model that every task holds at most (24 bytes each, 48 in the table they are looked up in).
HOT_ROWS = 1 << 20
#: Symbols that stand before and after each text; no text holds them, as control characters are blanks.
BEGIN, END, SPACE = 1, 2, 32
HELD_GRAMS = 1 << 21


def code_points(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of UTF-8 rows and the first code point of each row plus the total."""
    head = (raw & 0xC0) != 0x80
    at = np.flatnonzero(head)
    count = np.concatenate([[0], np.cumsum(head)])
    b0 = raw[at].astype(np.uint32)
    pad = np.concatenate([raw, np.zeros(4, np.uint8)])
    b1, b2, b3 = ((pad[at + k] & 0x3F).astype(np.uint32) for k in (1, 2, 3))
    point = np.where(b0 < 0x80, b0, np.where(b0 < 0xE0, (b0 & 31) << 6 | b1, np.where(b0 < 0xF0, (b0 & 15) << 12 | b1 << 6 | b2, (b0 & 7) << 18 | b1 << 12 | b2 << 6 | b3)))
    return point, count[offsets]


def padded(raw: np.ndarray, offsets: np.ndarray, order: int):
    """Symbols of rows with ``order - 1`` begins and one end each, row and place of each symbol, and each row's own length.

    Runs of blanks and control characters are one blank, and none stands first or last.
    """
    point, first = code_points(raw, offsets)
    n = len(point)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    blank = (point <= SPACE) | (point == 0x7F) | (point == 0x85) | (point == 0xA0)
    solid = np.concatenate([[0], np.cumsum(~blank)])
    before = solid[:-1] > solid[first[:-1]][row]
    next_solid = np.zeros(n, bool)
    next_solid[:-1] = ~blank[1:] & (row[1:] == row[:-1])
    keep = ~blank | (before & next_solid)
    point = np.where(blank, SPACE, point)[keep]
    size = np.bincount(row[keep], minlength=len(first) - 1)
    full = size + order
    at = np.append(0, np.cumsum(full))
    out = np.full(at[-1], BEGIN, np.uint32)
    where = np.repeat(np.arange(len(size)), full)
    into = np.arange(at[-1]) - at[:-1][where]
    out[(into >= order - 1) & (into < full[where] - 1)] = point
    out[at[1:] - 1] = END
    return out, where, into, size


def key_hashes(symbols: np.ndarray, order: int):
    """For k = 1 ... order the 64-bit keys of the k symbols that end at places k - 1, k, ... of ``symbols``."""
    weights = W.constants(7, 2 * order)
    wide = symbols.astype(np.uint64)
    total = np.zeros(len(wide), np.uint64)
    for k in range(1, order + 1):
        if len(wide) < k:
            return
        total = total[1:] if k > 1 else total
        total += wide[: len(wide) - k + 1] * weights[k - 1]
        yield k, W.mix(total + weights[order + k - 1])


def _count(order: int):
    """(fold, text) -> (gram, n0, n1): n-grams of the highest order, added up over the partition."""

    def run(batches):
        held = [[np.zeros(0, np.uint64)], [np.zeros((0, order), np.uint32)], [np.zeros((0, FOLDS), np.int64)]]
        size = 0

        def merged():
            key, sign, n = (np.concatenate(x) for x in held)
            uniq, one, back = np.unique(key, return_index=True, return_inverse=True)
            total = np.stack([np.bincount(back, n[:, f], len(uniq)) for f in range(FOLDS)], axis=1).astype(np.int64)
            return uniq, sign[one], total

        def out(sign, total):
            for a in range(0, len(sign), 100_000):
                part = np.ascontiguousarray(sign[a : a + 100_000])
                grams = part.view(f"<U{order}").ravel()
                yield pa.RecordBatch.from_arrays([pa.array(grams, pa.string()), *[pa.array(total[a : a + 100_000, f]) for f in range(FOLDS)]], names=["gram", "n0", "n1"])

        for batch in batches:
            fold = batch.column(0).to_numpy(zero_copy_only=False)
            raw, offsets = W.text_buffers(batch.column(1))
            for a, b in W.slices(offsets):
                symbols, row, into, own = padded(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], order)
                end = np.flatnonzero((into >= order - 1) & (own > 0)[row])
                if not len(end):
                    continue
                *_, (_, last) = key_hashes(symbols, order)
                key = last[end - order + 1] + fold[a:b][row[end]].astype(np.uint64)  # folds apart by one
                uniq, one, n = np.unique(key, return_index=True, return_counts=True)
                place = end[one]
                which = fold[a:b][row[place]]
                counts = np.zeros((len(uniq), FOLDS), np.int64)
                counts[np.arange(len(uniq)), which] = n
                held[0].append(uniq - which.astype(np.uint64))
                held[1].append(np.stack([symbols[place - d] for d in range(order - 1, -1, -1)], axis=1))
                held[2].append(counts)
                size += len(uniq)
                if size > HELD_GRAMS:
                    key, sign, total = merged()
                    if len(key) * 2 > HELD_GRAMS:
                        yield from out(sign, total)
                        key, sign, total = key[:0], sign[:0], total[:0]
                    held[0], held[1], held[2] = [key], [sign], [total]
                    size = len(key)
        _, sign, total = merged()
        yield from out(sign, total)

    return run


def _cuts(counts: DataFrame) -> list[list[float]]:
    """Three modified discounts of each fold."""
    sums = [F.sum((F.col(f"n{f}") == k).cast("double")).alias(f"c{f}_{k}") for f in range(FOLDS) for k in range(1, 5)]
    row = counts.agg(*sums).first()
    found = []
    for f in range(FOLDS):
        n1, n2, n3, n4 = (float(row[f"c{f}_{k}"] or 0) for k in range(1, 5))
        y = n1 / (n1 + 2 * n2) if n1 else 0.0
        found.append([min(max(k - (k + 1) * y * b / a if a else 0.5 * k, 0.05), k - 0.05) for k, (a, b) in enumerate(((n1, n2), (n2, n3), (n3, n4)), 1)])
    return found


def model(trusted: DataFrame, order: int = ORDER) -> tuple[DataFrame, list[float]]:
    """(key, v0, v1, weight): what each occurrence of an n-gram adds to a text's log2 probability; log2 p of an unseen symbol by fold.

    ``trusted(fold, text)``.  A value is null where the fold has not seen the n-gram.
    """
    folds = range(FOLDS)
    c = trusted.select("fold", F.lower("text").alias("text")).mapInArrow(_count(order), "gram string, n0 long, n1 long")
    counts = [stored(c.groupBy("gram").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")))]
    for _ in range(order - 1):  # a lower order counts the different symbols seen before it
        c = counts[-1].groupBy(F.expr("substring(gram, 2)").alias("gram"))
        counts.append(stored(c.agg(*[F.sum((F.col(f"n{f}") > 0).cast("long")).alias(f"n{f}") for f in folds])))
    parts, lower, unseen = [], None, []
    for k, c in enumerate(reversed(counts), 1):
        cuts = _cuts(c)

        def off(f, cuts=cuts):
            n = F.col(f"n{f}")
            return F.when(n == 0, 0.0).when(n == 1, cuts[f][0]).when(n == 2, cuts[f][1]).otherwise(cuts[f][2])

        context = F.expr(f"substring(gram, 1, {k - 1})")
        sums = [s for f in folds for s in (F.sum(f"n{f}").cast("double").alias(f"t{f}"), F.sum(off(f)).alias(f"m{f}"), F.sum((F.col(f"n{f}") > 0).cast("long")).alias(f"u{f}"))]
        mass = c.groupBy(context.alias("ctx")).agg(*sums)
        if k == 1:
            row = mass.first()  # one row: the empty context
            gammas = [(row[f"m{f}"] / row[f"t{f}"] if row and row[f"t{f}"] else 1.0) for f in folds]
            unseen = [gammas[f] / ((row[f"u{f}"] if row else 0) + 1) for f in folds]
            p = [F.when(F.col(f"n{f}") > 0, (F.col(f"n{f}") - off(f)) / F.lit((row[f"t{f}"] if row else 0) or 1.0) + unseen[f]) for f in folds]
            lower = stored(c.select("gram", *[p[f].alias(f"p{f}") for f in folds], (F.col("n0") + F.col("n1")).alias("weight")))
            # a symbol that only the other fold holds is unseen here
            parts.append(lower.select("gram", *[F.coalesce(F.log2(f"p{f}"), F.lit(float(np.log2(unseen[f])))).alias(f"v{f}") for f in folds], "weight"))
            continue
        mass = stored(mass.select("ctx", *[F.when(F.col(f"t{f}") > 0, F.col(f"m{f}") / F.col(f"t{f}")).alias(f"g{f}") for f in folds], *[f"t{f}" for f in folds]))
        back = lower.select(F.col("gram").alias("suffix"), *[F.col(f"p{f}").alias(f"b{f}") for f in folds])
        seen = c.withColumn("ctx", context).withColumn("suffix", F.expr("substring(gram, 2)")).join(mass, "ctx").join(back, "suffix")
        p = [F.when(F.col(f"n{f}") > 0, (F.col(f"n{f}") - off(f)) / F.col(f"t{f}") + F.col(f"g{f}") * F.col(f"b{f}")) for f in folds]
        gain = [F.log2(F.col(f"p{f}") / F.col(f"b{f}") / F.col(f"g{f}")).alias(f"v{f}") for f in folds]
        weight = (F.col("n0") + F.col("n1")).alias("weight")
        own = stored(seen.select("gram", *[x.alias(f"p{f}") for f, x in zip(folds, p, strict=True)], *[f"b{f}" for f in folds], *[f"g{f}" for f in folds], weight))
        parts.append(own.select("gram", *gain, "weight"))
        parts.append(mass.select(F.col("ctx").alias("gram"), *[F.log2(f"g{f}").alias(f"v{f}") for f in folds], (F.col("t0") + F.col("t1")).cast("long").alias("weight")))
        lower = own.select("gram", *[f"p{f}" for f in folds])
    rows = parts[0]
    for x in parts[1:]:
        rows = rows.unionByName(x)
    whole = rows.groupBy("gram").agg(*[F.sum(f"v{f}").alias(f"v{f}") for f in folds], F.max("weight").alias("weight"))
    return stored(whole.mapInArrow(_keyed(order), "key long, v0 double, v1 double, weight long")), [float(np.log2(u)) for u in unseen]


def _keyed(order: int):
    """(gram, v0, v1, weight) -> the same under the gram's 64-bit key."""

    def run(batches):
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(0))
            point, first = code_points(raw, offsets)
            size = np.diff(first)
            key = np.zeros(len(size), np.uint64)
            for k in np.unique(size).tolist():
                at = np.flatnonzero(size == k)
                signs = point[first[at][:, None] + np.arange(k)].ravel()
                key[at] = next(h for n, h in key_hashes(signs, order) if n == k)[::k]
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), *batch.columns[1:]], names=["key", "v0", "v1", "weight"])

    return run


class Lookup:
    """Open-addressed table of 64-bit keys other than 0; a key that it does not hold has zeros."""

    def __init__(self, key: np.ndarray, values: np.ndarray):
        self.bits = max(10, int(np.ceil(np.log2(max(1, 2 * len(key))))))
        self.mask = (1 << self.bits) - 1
        self.key, at = np.zeros(self.mask + 1, np.uint64), np.zeros(self.mask + 1, np.int64)
        todo, slot = np.arange(len(key)), self.slot(key)
        while len(todo):
            free = self.key[slot] == 0
            _, first = np.unique(slot[free], return_index=True)
            take = np.flatnonzero(free)[first]
            self.key[slot[take]], at[slot[take]] = key[todo[take]], todo[take]
            rest = np.ones(len(todo), bool)
            rest[take] = False
            todo, slot = todo[rest], (slot[rest] + 1) & self.mask
        filled = (self.key != 0)[:, None]
        self.values = np.where(filled, values[at] if len(values) else 0.0, np.zeros((1, values.shape[1])))

    def slot(self, key):
        return (key >> np.uint64(64 - self.bits)).view(np.int64)

    def find(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Values of each key, and where a key is missing."""
        slot = self.slot(key)
        there = self.key[slot]
        open_ = np.flatnonzero(there != key)
        lost = [open_[there[open_] == 0]]
        open_ = open_[there[open_] != 0]
        while len(open_):
            slot[open_] = (slot[open_] + 1) & self.mask
            there = self.key[slot[open_]]
            lost.append(open_[there == 0])
            open_ = open_[(there != key[open_]) & (there != 0)]
        lost = np.concatenate(lost)
        return self.values[slot], lost  # a missing key ends at an empty slot, whose values are zeros


def _score(key, values, unseen, order, complete):
    """(..., text) -> the columns before it and (n, b0, b1, cold keys, their numbers, whether a lone symbol)."""

    def run(batches):
        table = Lookup(key.view(np.uint64), values)
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(batch.num_columns - 1))
            n, bits = np.zeros(batch.num_rows, np.int64), np.zeros((batch.num_rows, FOLDS))
            cold = [[], [], [], []]
            for a, b in W.slices(offsets):
                symbols, row, into, own = padded(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], order)
                n[a:b] = own
                total = np.zeros((len(symbols), FOLDS))
                for k, keys in key_hashes(symbols, order):
                    got, lost = table.find(keys)
                    short = np.flatnonzero(into[k - 1 :] < (order - 2 if k < order else order - 1))  # n-grams that begin before the text
                    got[short] = 0.0
                    if k == 1 and len(lost):
                        got[lost[symbols[lost] != BEGIN]] = unseen
                    total[k - 1 :] += got
                    if not complete and len(lost):
                        end = lost + k - 1
                        fine = (into[end] >= (order - 2 if k < order else order - 1)) & (own[row[end]] > 0)
                        lost, end = lost[fine], end[fine]
                        mark = W.mix(keys[lost] + W.mix(row[end].astype(np.uint64)))
                        _, one, times = np.unique(mark, return_index=True, return_counts=True)
                        cold[0].append(a + row[end[one]])
                        cold[1].append(keys[lost[one]].view(np.int64))
                        cold[2].append(times.astype(np.int32))
                        cold[3].append(np.full(len(one), k == 1) & (symbols[end[one]] != BEGIN))
                first = np.append(0, np.cumsum(own + order)[:-1])
                bits[a:b] = -np.add.reduceat(total, first, axis=0)
            who, ckey, times, one = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in cold)
            order_ = np.argsort(who, kind="stable")
            ends = np.searchsorted(who[order_], np.arange(batch.num_rows + 1)).astype(np.int32)
            lists = [pa.ListArray.from_arrays(pa.array(ends), pa.array(x[order_], t)) for x, t in ((ckey, pa.int64()), (times.astype(np.int32), pa.int32()), (one.astype(bool), pa.bool_()))]
            front = batch.columns[:-1]
            yield pa.RecordBatch.from_arrays([*front, pa.array(n), *[pa.array(np.ascontiguousarray(bits[:, f])) for f in range(FOLDS)], *lists], names=[*batch.schema.names[:-1], "n_symbols", "b0", "b1", "cold", "times", "lone"])

    return run


def hot_rows(table: DataFrame, most: int) -> tuple[np.ndarray, np.ndarray, bool]:
    """Keys and values of the rows that stand often enough for at most ``most`` of them, and whether those are all."""
    step = F.floor(F.log2(F.col("weight") + 1) * 8).cast("int")  # a few hundred steps at most
    sizes = sorted(((r.s, r.n) for r in table.groupBy(step.alias("s")).agg(F.count("*").alias("n")).collect()), reverse=True)
    total, least = 0, None
    for s, n in sizes:
        if total + n > most:
            break
        total, least = total + n, s
    complete = total == sum(n for _, n in sizes)
    found = table.where(step >= (1 << 30 if least is None else least)).select("key", "v0", "v1").toArrow()  # at most ``most`` rows
    values = np.stack([found[f"v{f}"].to_numpy() for f in range(FOLDS)], axis=1) if len(found) else np.zeros((0, FOLDS))
    return found["key"].to_numpy().astype(np.int64), values, complete


def scored(rows: DataFrame, trusted: DataFrame, order: int = ORDER, most_hot: int = HOT_ROWS) -> DataFrame:
    """``rows(..., text)`` without the text, with (n_symbols, b0, b1): bits under the model of each fold of ``trusted(fold, text)``.

    Every row stays, repeated ones as often as they stand; a text without symbols has n_symbols 0.
    """
    table, unseen = model(trusted, order)
    key, values, complete = hot_rows(table, most_hot)
    values = np.nan_to_num(values)  # a fold that has not seen an n-gram adds nothing for it
    front = [c for c in rows.columns if c != "text"]
    x = rows.select(F.monotonically_increasing_id().alias("_r"), *front, F.lower("text").alias("text"))
    schema = ", ".join(f"`{c}` {x.schema[c].dataType.simpleString()}" for c in ["_r", *front])
    got = x.mapInArrow(_score(key, values, np.array(unseen), order, complete), schema + ", n_symbols long, b0 double, b1 double, cold array<long>, times array<int>, lone array<boolean>")
    if complete:
        return got.drop("_r", "cold", "times", "lone")
    got = stored(got)
    rest = got.select("_r", F.explode(F.arrays_zip("cold", "times", "lone")).alias("z")).select("_r", F.col("z.cold").alias("key"), F.col("z.times").alias("n"), F.col("z.lone").alias("lone"))
    gain = [F.when(F.col(f"v{f}").isNull(), 0.0).otherwise(F.col(f"v{f}") - F.when(F.col("lone"), unseen[f]).otherwise(0.0)) for f in range(FOLDS)]
    more = rest.join(table, "key").groupBy("_r").agg(*[F.sum(F.col("n") * gain[f]).alias(f"m{f}") for f in range(FOLDS)])
    both = got.join(more, "_r", "left")
    return both.select(*front, "n_symbols", *[(F.col(f"b{f}") - F.coalesce(f"m{f}", F.lit(0.0))).alias(f"b{f}") for f in range(FOLDS)])
