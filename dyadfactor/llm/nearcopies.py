"""Near copies by five-word shingle similarity: min-hash bands propose pairs, exact similarity decides.

Texts with equal shingle sets are one set from the start.  Two sets share a band with probability
1 - (1 - s^ROWS)^BANDS at similarity s: all but 7e-6 of the pairs at 0.8, fewer missed above.
Pairs of a band are first taken with its smallest member only.  Where those verified links leave a
band's other members in different parts, the band is searched in one task, without a row per pair:
parities of hashed shingles bound the similarity from above, and a spanning forest of the parts that
may still link goes on to be verified.  Parts that may link after that, through pairs the forest did
not hold, meet once with their whole sets, and those decide.  Rows, but not the comparisons inside a
task, grow with the members of a band; no link of a band is left out.
"""

from __future__ import annotations

from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm import words as W
from dyadfactor.llm.common import components, stored
from dyadfactor.llm.simhash import _lower

WIDTH, ROWS, BANDS, LEAST = 5, 5, 30, 0.8
_LOW = np.frombuffer(_lower(), np.uint8)


def _sets(batch):
    """Each row's distinct shingle hashes, sorted; a text of fewer words is one shingle, one without words has none."""
    raw, offsets = W.text_buffers(batch.column(1))
    for a, b in W.slices(offsets):
        part = _LOW[raw[offsets[a] : offsets[b]]]
        starts, ends, first = W.word_bounds(part, offsets[a : b + 1] - offsets[a])
        h = W.word_hashes(part, starts, ends)
        whole = W.windows(h, WIDTH, 57)
        for i in range(a, b):
            s, e = first[i - a], first[i - a + 1]
            if e - s >= WIDTH:
                yield i, np.unique(whole[s : e - WIDTH + 1])
            elif e > s:
                yield i, W.windows(h[s:e], e - s, 57 + int(e - s))
            else:
                yield i, h[:0]


def _bands(batches):
    """(id, text) -> (id, mark, bands): a hash of the shingle set and of each band's minima."""
    c = W.constants(91, ROWS * BANDS)
    spread = W.constants(17, ROWS)
    for batch in batches:
        at, mark, bands = [], [], []
        for i, s in _sets(batch):
            if len(s) == 0:
                continue
            low = np.full(len(c), np.uint64(0xFFFFFFFFFFFFFFFF))
            for x in range(0, len(s), 4096):  # a bijection of each shingle by number
                np.minimum(low, W.mix(s[x : x + 4096, None] ^ c).min(axis=0), out=low)
            key = W.mix((low.reshape(BANDS, ROWS) * spread).sum(axis=1, dtype=np.uint64) + np.arange(BANDS, dtype=np.uint64))
            at.append(i)
            mark.append(W.mix(W.mix(s).sum(dtype=np.uint64, keepdims=True) + np.uint64(len(s)))[0])
            bands.append(key.view(np.int64))
        flat = pa.array(np.concatenate(bands) if bands else np.zeros(0, np.int64))
        rows = pa.ListArray.from_arrays(pa.array(np.arange(0, BANDS * len(at) + 1, BANDS, dtype=np.int32)), flat)
        yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at, pa.int64())), pa.array(np.array(mark, np.uint64).view(np.int64)), rows], names=["id", "mark", "bands"])


def _parities(own: np.ndarray) -> np.ndarray:
    """Bits of the shingle hashes, each the parity of its shingles; four to eight bits a shingle, 64 at least."""
    n = max(64, 1 << (4 * len(own) - 1).bit_length()) if len(own) else 64
    at = (W.mix(own) & np.uint64(n - 1)).astype(np.int64)
    return np.packbits((np.bincount(at, minlength=n) & 1).astype(np.uint8), bitorder="little").view(np.uint64)


def _shingles(batches):
    for batch in batches:
        found = {i: s for i, s in _sets(batch)}
        every = [found[i] for i in range(batch.num_rows)]
        own = pa.array([s.view(np.int64) for s in every], pa.list_(pa.int64()))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), own, pa.array([len(s) for s in every], pa.int64()), pa.array([_parities(s).tobytes() for s in every], pa.binary())],
            names=["rep", "own", "size", "bits"],
        )


def _groups(batches):
    """Tables of one value of the first column each, from batches sorted by it."""
    waiting = []
    for batch in batches:
        if batch.num_rows == 0:
            continue
        key = batch.column(0).to_numpy()
        for a, b in pairwise([0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]):
            if waiting and waiting[0].column(0)[0].as_py() != key[a]:
                yield pa.Table.from_batches(waiting)
                waiting = []
            waiting.append(batch.slice(a, b - a))
    if waiting:
        yield pa.Table.from_batches(waiting)


def _may_link(size: np.ndarray, bits: list, least: float):
    """(i, js) -> which of js can reach ``least`` with i, as far as sizes and parities tell; none that does is denied."""
    width = np.array([len(x) for x in bits])
    row = np.zeros(len(bits), np.int64)
    stack = {}
    for w in np.unique(width).tolist():
        own = np.flatnonzero(width == w)
        row[own] = np.arange(len(own))
        stack[w] = np.stack([bits[i] for i in own])

    def halved(x):
        return x[..., : x.shape[-1] // 2] ^ x[..., x.shape[-1] // 2 :]

    def near(i, js):
        out = np.zeros(len(js), bool)
        both = size[js] + size[i]
        apart = np.abs(size[js] - size[i])
        fits = (both - apart) / 2 >= least * (both + apart) / 2 - 1e-6
        for w in np.unique(width[js[fits]]).tolist():
            at = np.flatnonzero(fits & (width[js] == w))
            x, y = stack[w][row[js[at]]], bits[i]
            while x.shape[1] > len(y):
                x = halved(x)
            while len(y) > x.shape[1]:
                y = halved(y)
            far = np.maximum(np.bitwise_count(x ^ y).sum(axis=1, dtype=np.int64), apart[at])
            out[at] = (both[at] - far) / 2 >= least * (both[at] + far) / 2 - 1e-6
        return out

    return near


def _forest(part: np.ndarray, near):
    """Pairs of members that connect all parts which ``near`` connects; members of one part are together already."""
    _, part = np.unique(part, return_inverse=True)
    by = np.argsort(part, kind="stable")
    members = np.split(by, np.flatnonzero(np.diff(part[by])) + 1)
    new = np.ones(len(members), bool)
    rest = np.arange(len(part))
    found = []
    for p in range(len(members)):
        if not new[p]:
            continue
        new[p] = False
        queue = members[p].tolist()
        rest = rest[new[part[rest]]]
        while queue and len(rest):
            i = queue.pop()
            hit = rest[near(i, rest)]
            if len(hit) == 0:
                continue
            for q, j in zip(*(x.tolist() for x in np.unique(part[hit], return_index=True)), strict=True):
                found.append((i, int(hit[j])))
                new[q] = False
                queue.extend(members[q].tolist())
            rest = rest[new[part[rest]]]
    return found


def _edges(rep, part, pairs):
    left, right = (np.array([x[k] for x in pairs], np.int64) for k in (0, 1))
    return pa.RecordBatch.from_arrays([pa.array(x) for x in (rep[left], rep[right], part[left], part[right])], names=["a", "b", "p", "q"])


def _possible(least: float):
    """(key, rep, part, size, bits) sorted by key -> a forest of each band's parts that may link."""

    def run(batches):
        for group in _groups(batches):
            rep, part, size = (group.column(c).to_numpy() for c in ("rep", "part", "size"))
            bits = [np.frombuffer(x, np.uint64) for x in group.column("bits").to_pylist()]
            if pairs := _forest(part, _may_link(size, bits, least)):
                yield _edges(rep, part, pairs)

    return run


def _decided(least: float):
    """(cluster, rep, part, own) sorted by cluster -> a forest of each cluster's parts that do link."""

    def run(batches):
        for group in _groups(batches):
            rep, part = (group.column(c).to_numpy() for c in ("rep", "part"))
            own = [x for c in group.column("own").chunks for x in (c[i].values.to_numpy().view(np.uint64) for i in range(len(c)))]
            size = np.array([len(x) for x in own])
            may = _may_link(size, [_parities(x) for x in own], least)

            def near(i, js, own=own, size=size, may=may):
                out = may(i, js)
                for k in np.flatnonzero(out).tolist():
                    same = len(np.intersect1d(own[i], own[js[k]], assume_unique=True))
                    out[k] = same >= least * (size[i] + size[js[k]] - same)
                return out

            if pairs := _forest(part, near):
                yield _edges(rep, part, pairs)

    return run


EDGES = "a long, b long, p long, q long"


def _open(shared: DataFrame, part: DataFrame, sets: DataFrame) -> DataFrame:
    """(key, rep, part, size, bits) of the bands whose members, but for the smallest, are in several parts.

    All pairs of a band with its smallest member are decided before.
    """
    others = shared.where("rep <> low").select("key", "rep").distinct()
    known = others.join(part.hint("shuffle_hash"), others["rep"] == part["node"], "left").select("key", "rep", F.coalesce("component", "rep").alias("part"))
    known = stored(known)
    mixed = stored(known.groupBy("key").agg(F.min("part").alias("p"), F.max("part").alias("q")).where("p < q").select("key"))
    left = known.join(mixed, "key", "left_semi")
    return stored(left.join(sets.select("rep", "size", "bits"), "rep").select("key", "rep", "part", "size", "bits"))


def _searched(rows: DataFrame, search) -> DataFrame:
    """``search`` over whole groups of the first column."""
    key = rows.columns[0]
    return stored(rows.repartition(key).sortWithinPartitions(key).mapInArrow(search, EDGES))


def _verified(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    a = sets.select(F.col("rep").alias("a"), F.col("own").alias("s"))
    b = sets.select(F.col("rep").alias("b"), F.col("own").alias("t"))
    both = pairs.join(a.hint("shuffle_hash"), "a").join(b.hint("shuffle_hash"), "b")
    same = F.size(F.array_intersect("s", "t"))
    return stored(both.where(same >= least * (F.size("s") + F.size("t") - same)).select("a", "b"))


def links(docs: DataFrame, id_col="doc_id", text_col="text", least=LEAST, known=None) -> DataFrame:
    """Edges (a, b) of row ids that connect all rows whose shingle sets have Jaccard similarity ``least`` or more.

    Null ids, and texts without words, have no edge.  Rows that edges ``known(a, b)`` connect need not
    be connected again.
    """
    x = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    rows = stored(x.mapInArrow(_bands, "id long, mark long, bands array<long>"))
    reps = stored(rows.groupBy("mark").agg(F.min("id").alias("rep")))
    equal = stored(rows.select("id", "mark").join(reps.hint("shuffle_hash"), "mark").where("id <> rep").select(F.col("id").alias("a"), F.col("rep").alias("b")))
    # ids that differ in text may stand for several sets; an id then has each set's edges
    alone = rows.join(reps.select("mark", F.col("rep").alias("id")).hint("shuffle_hash"), ["mark", "id"], "left_semi").dropDuplicates(["mark"])
    keyed = alone.select(F.col("id").alias("rep"), F.explode("bands").alias("key"))
    low = keyed.groupBy("key").agg(F.min("rep").alias("low"), F.max("rep").alias("high")).where("low < high")
    shared = stored(keyed.join(low.hint("shuffle_hash"), "key").select("key", "rep", "low"))
    named = stored(shared.select("rep").distinct())
    # no hint: while the named are few they are broadcast and no text moves
    sets = x.join(named, x["id"] == named["rep"], "left_semi").mapInArrow(_shingles, "rep long, own array<long>, size long, bits binary")
    sets = stored(sets.distinct())
    edges = equal.unionByName(_verified(shared.where("rep <> low").select(F.col("low").alias("a"), F.col("rep").alias("b")).distinct(), sets, least))
    part = components(edges if known is None else edges.unionByName(known))
    left = _open(shared, part, sets)
    forest = _searched(left, _possible(least))
    if forest.isEmpty():
        return edges
    more = _verified(forest.select("a", "b").distinct(), sets, least)
    # pairs that the forest left out, once its links are known
    part = components(part.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))
    left = _open(shared, part, sets)
    meet = components(_searched(left, _possible(least)).select(F.col("p").alias("a"), F.col("q").alias("b")).distinct())
    members = stored(left.select("rep", "part").distinct().join(meet, F.col("part") == meet["node"]).select(F.col("component").alias("cluster"), "rep", "part"))
    last = _searched(members.join(sets.select("rep", "own"), "rep").select("cluster", "rep", "part", "own"), _decided(least))
    return edges.unionByName(more).unionByName(last.select("a", "b"))
