"""Operator 6: SimHash near-duplicates found with a Gray-order hierarchical index.

Fingerprints are reduced to distinct values first.  Two 64-bit values at most r bits apart agree on
at least k of r + k bit blocks, so each value goes to the groups that fix k of them: one of five
blocks (five wide groups) at four bits while an average group holds at most ``GROUP_VALUES``, more
blocks beyond.  Inside a group the values stand in Gray-code order, where neighbours share most bits;
runs of them form nodes that keep the bits all members share (mask and pattern), nodes form
upper nodes, and two nodes are left unread when their shared patterns already differ in more
than four bits, or joined unread when they cannot differ in more.  A group sends on a star per
connected part, never its pairs.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm import words as W
from dyadfactor.llm.common import components, settle, stored

#: Values that an average group may hold before groups fix one block more.
GROUP_VALUES = 4096
#: Groups up to which a tree is not worth building; their pairs are compared.
SMALL_GROUP = 6
FAN = 16


def _lower() -> bytes:
    return bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def _fingerprints(width: int):
    """(id, text) -> (id, fingerprint as a signed long)."""
    from xxhash import xxh64_intdigest

    low = _lower()

    def of_text(text: bytes, spread=W.SLICE_BYTES // 16) -> int:
        own = text.translate(low).split()
        if not own:
            return 0
        if len(own) <= width:
            return xxh64_intdigest(b" ".join(own), 42)
        joined = b" ".join(own)
        ends = np.cumsum(np.fromiter(map(len, own), np.int64, len(own)) + 1) - 1
        begins = np.append(0, ends[:-1] + 1)[: len(own) - width + 1]
        ends = ends[width - 1 :]
        n = len(ends)
        count = np.zeros(64, np.int64)
        for a in range(0, n, spread):
            h = [xxh64_intdigest(joined[s:e], 42) for s, e in zip(begins[a : a + spread].tolist(), ends[a : a + spread].tolist(), strict=True)]
            bits = np.unpackbits(np.array(h, dtype="<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            count += bits.sum(axis=0, dtype=np.int64)
        return int(np.packbits(count * 2 > n, bitorder="little").view("<u8")[0])

    def run(batches):
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(1))
            out = np.fromiter((of_text(raw[offsets[i] : offsets[i + 1]].tobytes()) for i in range(batch.num_rows)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out.view(np.int64))], names=["id", "fp"])

    return run


def fingerprints(docs: DataFrame, id_col="doc_id", text_col="text", width=4) -> DataFrame:
    """(id, fp): 64-bit SimHash of the ``width``-word shingles of A-Z-lower-cased text, repeats included.

    A text of fewer words is one shingle; a text without words (null, empty) has fingerprint 0.
    """
    pairs = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return pairs.mapInArrow(_fingerprints(width), f"id {pairs.schema['id'].dataType.simpleString()}, fp long")


def kept_blocks(n: int, radius: int) -> int:
    """Blocks that a group fixes, for ``n`` values."""
    keep = 1
    while n >> (64 * keep // (radius + keep)) > GROUP_VALUES and keep < 4:
        keep += 1
    return keep


def block_masks(blocks: int, keep: int) -> list[int]:
    """Bit masks of every choice of ``keep`` out of ``blocks`` nearly equal runs of the 64 bits."""
    cut = [64 * i // blocks for i in range(blocks + 1)]
    runs = [((1 << (b - a)) - 1) << a for a, b in zip(cut, cut[1:], strict=False)]
    return [sum(c) for c in combinations(runs, keep)]


def _as_signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def gray_rank(column):
    """Position of a value in the reflected Gray sequence."""
    for shift in (1, 2, 4, 8, 16, 32):
        column = column.bitwiseXOR(F.shiftrightunsigned(column, shift))
    return column


def group_roots(values: np.ndarray, radius: int) -> np.ndarray:
    """Index of the first connected member for each of the Gray-ordered ``values``."""
    n = len(values)
    label = np.arange(n)
    levels = []
    ones, zeros = values, ~values
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    while len(ones) > 1:
        at = np.arange(0, len(ones), FAN)
        ones, zeros = np.bitwise_and.reduceat(ones, at), np.bitwise_and.reduceat(zeros, at)
        levels.append((ones | zeros, ones))
    if not levels:
        return label
    top = len(levels) - 1
    pairs = [(top, np.zeros(1, np.int64), np.zeros(1, np.int64))]
    size_below = [n, *[len(x[0]) for x in levels]]
    while pairs:
        level, a, b = pairs.pop()
        if len(a) > 4096:
            half = len(a) // 2
            pairs += [(level, a[:half], b[:half]), (level, a[half:], b[half:])]
            continue
        below = size_below[level]
        i = (a[:, None] * FAN + np.arange(FAN))[:, :, None]
        j = (b[:, None] * FAN + np.arange(FAN))[:, None, :]
        i, j = np.broadcast_arrays(i, j)
        ok = (i < below) & (j < below) & ((i < j) if level == 0 else (i <= j))
        i, j = i[ok], j[ok]
        if level == 0:
            far = label[i] != label[j]
            i, j = i[far], j[far]
            near = np.bitwise_count(values[i] ^ values[j]) <= radius
            label = settle(n, i[near], j[near], label)
            continue
        mask, pattern = levels[level - 1]
        both = mask[i] & mask[j]
        least = np.bitwise_count((pattern[i] ^ pattern[j]) & both)
        alive = least <= radius
        i, j, both, least = i[alive], j[alive], both[alive], least[alive]
        most = least + np.bitwise_count(both ^ full)
        span = FAN**level
        sure = most <= radius
        if sure.any():  # every member of one is near every member of the other: one part, no pairs read
            heads_i, heads_j = i[sure] * span, j[sure] * span
            both_heads = np.concatenate([heads_i, heads_j])
            inner = (both_heads[:, None] + np.arange(span)).ravel()
            head = np.repeat(both_heads, span)
            fits = inner < n
            label = settle(n, np.concatenate([head[fits], heads_i]), np.concatenate([inner[fits], heads_j]), label)
        if not sure.all():
            pairs.append((level - 1, i[~sure], j[~sure]))
    return label


def _stars(radius: int):
    """(combo, key, fp, rep) sorted by group and Gray rank -> star edges (a, b) of representatives."""

    def close(key, value, rep, final):
        """Edges of all whole groups; the rows of the last group are kept back unless final."""
        if len(key) == 0:
            return None, (key, value, rep)
        cut = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        keep = len(key) if final else cut[-1]
        rest = (key[keep:], value[keep:], rep[keep:])
        key, value, rep = key[:keep], value[:keep], rep[:keep]
        cut = cut[cut < keep]
        size = np.diff(np.append(cut, keep))
        left, right = [], []
        small = np.repeat(size <= SMALL_GROUP, size)
        at = np.flatnonzero(small)
        group = np.repeat(np.arange(len(cut)), size)
        for d in range(1, SMALL_GROUP):
            i = at[: len(at) - d]
            j = at[d:]
            same = group[i] == group[j]
            if not same.any():
                break
            i, j = i[same], j[same]
            near = np.bitwise_count(value[i] ^ value[j]) <= radius
            left.append(rep[i[near]])
            right.append(rep[j[near]])
        for g in np.flatnonzero(size > SMALL_GROUP):
            a, b = cut[g], cut[g] + size[g]
            root = group_roots(value[a:b], radius)
            moved = np.flatnonzero(root != np.arange(b - a))
            left.append(rep[a:b][root[moved]])
            right.append(rep[a:b][moved])
        return (np.concatenate(left), np.concatenate(right)) if left else None, rest

    def run(batches):
        waiting = []  # batches of one group that is still open

        def joined():
            return (np.concatenate(x) for x in zip(*waiting, strict=True))

        for batch in batches:
            if batch.num_rows == 0:
                continue
            # two groups whose 64-bit keys collide are merely searched together
            key = batch.column(0).to_numpy()
            waiting.append((key, batch.column(1).to_numpy().view(np.uint64), batch.column(2).to_numpy()))
            if key[-1] == waiting[0][0][0]:
                continue
            found, rest = close(*joined(), False)
            waiting = [rest] if len(rest[0]) else []
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(found[0]), pa.array(found[1])], names=["a", "b"])
        if waiting:
            found, _ = close(*joined(), True)
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(found[0]), pa.array(found[1])], names=["a", "b"])

    return run


def near_links(distinct: DataFrame, radius: int = 4) -> DataFrame:
    """Edges (a, b) between representatives that connect all values at most ``radius`` bits apart.

    ``distinct(fp long, rep long)`` holds each value once.
    """
    keep = kept_blocks(distinct.count(), radius)
    masks = block_masks(radius + keep, keep)
    keyed = distinct.select(
        "fp",
        "rep",
        F.explode(
            F.array(*[F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(_as_signed(m)).cast("long"))) for i, m in enumerate(masks)])
        ).alias("key"),
    )
    return (
        keyed.repartition("key")
        .withColumn("rank", gray_rank(F.col("fp")).bitwiseXOR(F.lit(-(1 << 63))))
        .sortWithinPartitions("key", "rank")
        .select("key", "fp", "rep")
        .mapInArrow(_stars(radius), "a long, b long")
    )


def near_duplicates(docs: DataFrame, id_col="doc_id", text_col="text", radius=4, width=4) -> DataFrame:
    """One row per row of ``docs``: (id, fp, component), the smallest id reachable over links.

    Rows link when their fingerprints differ in at most ``radius`` bits.  Null ids get a
    fingerprint and no component.  Repeated rows share a component.  Empty input: no rows.
    """
    prints = stored(fingerprints(docs.select(F.col(id_col).cast("long").alias(id_col), text_col), id_col, text_col, width))
    distinct = stored(prints.where("id is not null").groupBy("fp").agg(F.min("id").alias("rep")))
    found = components(near_links(distinct, radius))
    classes = distinct.join(found, distinct["rep"] == found["node"], "left").select(
        "fp", F.coalesce("component", "rep").alias("component")
    )
    return (
        prints.where("id is not null").join(classes, "fp").select("id", "fp", "component")
        .unionByName(prints.where("id is null").select("id", "fp", F.lit(None).cast("long").alias("component")))
    )
