"""Operator 9: best-fit packing into several permitted sequence lengths.

Texts longer than the longest sequence are cut; the pieces are dealt by hash to shards of
bounded size, and each shard is packed by itself: longest piece first into the fullest bin
that still takes it, else into a new bin of the size that costs least per token it can expect
to hold, given the pieces still to come.  In the end each bin shrinks to the smallest
permitted length that holds its contents.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm.bpe import Codec, read_spec
from dyadfactor.llm.common import stored

CAPACITIES = (512, 1024, 2048, 4096, 8192)
#: Tokens' worth that any bin costs besides its length.
BIN_COST = 24
SHARD_PIECES = 50_000


def pack(lengths, capacities=CAPACITIES, bin_cost=BIN_COST):
    """(bin, offset) of each piece and the final capacity of each bin; lengths are at most the largest capacity.

    Equal lengths are taken in the order given.
    """
    sizes = sorted(capacities)
    top = sizes[-1]
    lengths = np.asarray(lengths, np.int64)
    order = np.argsort(-lengths, kind="stable")
    # volume[x]: tokens in pieces still to come that are no longer than x, kept as a tree of sums
    tree = [0] * (top + 1)

    def add(x, v):
        while x <= top:
            tree[x] += v
            x += x & -x

    def below(x):
        total = 0
        while x > 0:
            total += tree[x]
            x -= x & -x
        return total

    for x, n in zip(*map(np.ndarray.tolist, np.unique(lengths[lengths > 0], return_counts=True)), strict=True):
        add(x, x * n)
    room = [[] for _ in range(top + 1)]
    free = 0  # bit r is set if a bin with r tokens left exists
    fill, size = [], []
    bin_of, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    for i in order.tolist():
        x = int(lengths[i])
        if x == 0:
            continue
        add(x, -x)
        fits = free >> x
        if fits:
            r = x + ((fits & -fits).bit_length() - 1)
            b = room[r].pop()
            if not room[r]:
                free &= ~(1 << r)
        else:
            b = len(fill)
            c = min((s for s in sizes if s >= x), key=lambda s: ((s + bin_cost) / max(1, min(s, x + below(s - x))), s))
            fill.append(0)
            size.append(c)
            r = c
        bin_of[i], offset[i] = b, fill[b]
        fill[b] += x
        left = r - x
        if left:
            room[left].append(b)
            free |= 1 << left
    final = [next(s for s in sizes if s >= f) for f in fill]
    return bin_of, offset, np.array(final, np.int64)


def _pieces(top: int, spec: str | None):
    """(id, text) -> (id, piece, start, length) in tokens, or words; a text without any gives one piece of length 0."""

    def run(batches):
        codec = Codec(spec) if spec else None
        for batch in batches:
            if codec:
                sizes = (codec.size(t.as_py()) if t.is_valid else 0 for t in batch.column(1))
            else:
                sizes = (len(t.as_buffer().to_pybytes().split()) if t.is_valid else 0 for t in batch.column(1))
            n = np.fromiter(sizes, np.int64, batch.num_rows)
            parts = np.maximum(1, -(-n // top))
            row = np.repeat(np.arange(len(n)), parts)
            piece = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
            length = np.minimum(top, n[row] - piece * top)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), pa.array(piece), pa.array(piece * top), pa.array(length)], names=["id", "piece", "start", "length"])

    return run


def _shards(capacities, bin_cost):
    def run(batches):
        from pyspark import TaskContext

        table = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        if table is None or not len(table):
            return
        table = table.sort_by([("length", "descending"), ("id", "ascending"), ("piece", "ascending")]).combine_chunks()
        length = table["length"].to_numpy()
        bin_of, offset, final = pack(length, capacities, bin_cost)
        number = bin_of + (np.int64(TaskContext.get().partitionId()) << 32)
        empty = length == 0
        cols = [pa.array(number, mask=empty), pa.array(np.where(empty, 0, final[bin_of])), *[table[c].combine_chunks() for c in ("id", "piece", "start", "length")], pa.array(offset)]
        names = ["bin_id", "capacity", "id", "piece", "start", "length", "offset"]
        whole = pa.Table.from_arrays(cols, names=names)
        yield from whole.to_batches(max_chunksize=10_000)

    return run


def pack_documents(docs: DataFrame, id_col="doc_id", text_col="text", vocabulary=None, capacities=CAPACITIES, bin_cost=BIN_COST, shard_pieces=SHARD_PIECES) -> DataFrame:
    """(bin_id, capacity, id, piece, start, length, offset): one row per piece.

    ``vocabulary`` is the path of a byte-level BPE vocabulary whose tokens are counted; without one,
    words are.  Every token of every text is in exactly one piece; a text longer than the largest
    capacity, of any length, is cut into pieces.  Null and empty texts get one row without a bin
    (bin_id null, length 0), as do null ids a piece like any other.  Repeated rows are packed as
    often as they stand; ties of length go by id and piece.  Extra columns are ignored; an empty
    input gives no rows.
    """
    if not capacities or min(capacities) < 1:
        raise ValueError("capacities must be positive")
    two = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    spec = read_spec(vocabulary) if vocabulary else None
    pieces = stored(two.mapInArrow(_pieces(max(capacities), spec), "id long, piece long, start long, length long"))
    shards = max(1, -(-pieces.count() // shard_pieces))
    dealt = pieces.repartition(shards, F.xxhash64("id", "piece", "length"))
    schema = "bin_id long, capacity long, id long, piece long, start long, length long, offset long"
    return dealt.mapInArrow(_shards(tuple(capacities), bin_cost), schema)
