"""Operator 10: exact substring de-duplication by a compacted de Bruijn graph of words.

Edges are k-word windows (k = 13).  Each edge belongs to the bucket of its minimiser, the
smallest hashed m-word tuple inside it, so equal edges always share a bucket.  Consecutive
edges of a document in one bucket form a segment, which is a path that needs no look inside
it as long as its bucket holds only that one segment; a bucket with several different
segments is a junction, and only there single edges are compared.

1. every document sends its minimisers; a bucket seen by two documents is kept;
2. the segments of those buckets are grouped; the smallest holder is the source, every
   other holder loses the whole segment;
3. at junctions the sources' single edges are grouped, and a source loses the edges that
   also start in a smaller document;
4. documents meet their own lists once and drop the words those edges cover.

Nothing is a pair of documents, so a passage shared by n documents costs n rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm import words as W
from dyadfactor.llm.common import stored

MINIMISER_WORDS = 5


def segments(raw, offsets, k: int, m: int):
    """Edges and segments of some rows: (edge hash, edge row, segment first edge, segment length, bucket, segment hash)."""
    starts, ends, first = W.word_bounds(raw, offsets)
    h = W.word_hashes(raw, starts, ends)
    edge = W.windows(h, k, 11)
    n = len(edge)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    if n == 0:
        none = np.zeros(0, np.int64)
        return edge, none, none, none, edge, edge, (starts, ends, first)
    low = W.sliding_min(W.windows(h, m, 23), k - m + 1)
    whole = row[:n] == row[k - 1 :]
    new = whole.copy()
    new[1:] &= (low[1:] != low[:-1]) | (row[1:n] != row[: n - 1])
    new[0] = whole[0]
    at = np.arange(n)
    begun = np.maximum.accumulate(np.where(new, at, 0))
    new |= whole & ((at - begun) % k == 0)  # first and last edge then cover every word between
    head = np.flatnonzero(new)
    good = np.flatnonzero(whole)
    size = np.diff(np.append(np.searchsorted(good, head), len(good)))
    c = W.constants(31, 4)
    with np.errstate(over="ignore"):
        seg = W.mix(edge[head] * c[0] + edge[head + size - 1] * c[1] + size.astype(np.uint64) * c[2] + low[head] * c[3])
    return edge, row[:n], head, size, low[head], seg, (starts, ends, first)


def _signed(x):
    return pa.array(x.view(np.int64))


def _emit(k: int, m: int, with_segment: bool):
    names = ["bucket", "segment", "id"] if with_segment else ["bucket", "id"]

    def run(batches):
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(1))
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for a, b in W.slices(offsets):
                _, row, head, _, low, seg, _ = segments(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], k, m)
                who = pa.array(ids[a:b][row[head]]) if len(head) else pa.array([], pa.int64())
                cols = [_signed(low), _signed(seg), who] if with_segment else [_signed(low), who]
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def _member(values: np.ndarray, chosen: np.ndarray) -> np.ndarray:
    if len(chosen) == 0:
        return np.zeros(len(values), dtype=bool)
    chosen = np.sort(chosen)
    at = np.minimum(np.searchsorted(chosen, values), len(chosen) - 1)
    return chosen[at] == values


def _list(column, i) -> np.ndarray:
    x = column[i]
    return x.values.to_numpy(zero_copy_only=False).view(np.uint64) if x.is_valid else np.zeros(0, np.uint64)


def _junction_edges(k: int, m: int):
    """(id, text, segments) -> (bucket, edge, id) for the edges of the listed segments."""

    def run(batches):
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(1))
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            lists = batch.column(2)
            for a in range(batch.num_rows):
                text = raw[offsets[a] : offsets[a + 1]]
                edge, _, head, size, low, seg, _ = segments(text, np.array([0, len(text)]), k, m)
                pick = _member(seg, _list(lists, a))
                head, size, low = head[pick], size[pick], low[pick]
                at = np.repeat(head - np.append(0, np.cumsum(size)[:-1]), size) + np.arange(size.sum())
                yield pa.RecordBatch.from_arrays(
                    [_signed(np.repeat(low, size)), _signed(edge[at]), pa.array(np.full(len(at), ids[a], np.int64))],
                    names=["bucket", "edge", "id"],
                )

    return run


def _cut(k: int, m: int, keep_text: bool):
    """(id, text, removed segments, removed edges) -> (id, n_words, n_removed, kept text or its digest)."""

    def run(batches):
        for batch in batches:
            raw, offsets = W.text_buffers(batch.column(1))
            lost, kept = [], []
            total = []
            for a in range(batch.num_rows):
                text = raw[offsets[a] : offsets[a + 1]]
                gone_segments, gone_edges = _list(batch.column(2), a), _list(batch.column(3), a)
                if len(gone_segments) == 0 and len(gone_edges) == 0:
                    own = text.tobytes().split()
                    gone, n = 0, len(own)
                else:
                    edge, _, head, size, _, seg, (starts, ends, _) = segments(text, np.array([0, len(text)]), k, m)
                    n = len(starts)
                    off = np.zeros(n + 1, np.int64)
                    pick = _member(seg, gone_segments)
                    np.add.at(off, head[pick], 1)
                    np.add.at(off, (head + size)[pick] + k - 1, -1)
                    lone = np.flatnonzero(_member(edge, gone_edges))
                    np.add.at(off, lone, 1)
                    np.add.at(off, lone + k, -1)
                    stay = np.flatnonzero(np.cumsum(off[:n]) == 0)
                    gone = n - len(stay)
                    blob = text.tobytes()
                    own = [blob[s:e] for s, e in zip(starts[stay].tolist(), ends[stay].tolist(), strict=True)]
                total.append(n)
                lost.append(gone)
                joined = b" ".join(own)
                if not keep_text:
                    kept.append(hashlib.sha256(joined).hexdigest())
                else:  # an untouched text keeps its own blanks
                    kept.append((joined if gone else text.tobytes()).decode())
            carried = [batch.column(i) for i in range(4, batch.num_columns)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(total, pa.int64()), pa.array(lost, pa.int64()), pa.array(kept, pa.string()), *carried],
                names=["id", "n_words", "n_removed", "kept", *[f"_c{i}" for i in range(len(carried))]],
            )

    return run


def remove_repeated_spans(docs: DataFrame, id_col="doc_id", text_col="text", k=13, m=MINIMISER_WORDS, keep_text=True, carry=()) -> DataFrame:
    """One row per row of ``docs``: (id, n_words, n_removed, kept) and the columns named in ``carry``.

    A word goes if a window of ``k`` words that covers it also starts in a row with a smaller id.
    ``kept`` is the remaining words joined by one space (the text itself where nothing goes), or
    with ``keep_text=False`` the SHA-256 of the words joined by one space.
    Null text: no words.  Null id: compared with nothing, kept whole.  Rows that share an id do
    not count as smaller than each other.  Empty input: no rows.
    """
    if not 1 <= m <= k:
        raise ValueError("need 1 <= m <= k")
    extra = [F.col(c).alias(f"_c{i}") for i, c in enumerate(carry)]
    every = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), *extra)
    known = every.where("id is not null and text is not null").select("id", "text")
    # written first: a join of plain exchanges, whose hot buckets adaptive execution can split
    shared = stored(
        known.mapInArrow(_emit(k, m, False), "bucket long, id long")
        .groupBy("bucket")
        .agg(F.min("id").alias("lo"), F.max("id").alias("hi"))
        .where("lo < hi")
        .select("bucket")
    )
    path = stored(
        known.mapInArrow(_emit(k, m, True), "bucket long, segment long, id long").join(shared, "bucket")
    )
    source = path.groupBy("bucket", "segment").agg(F.min("id").alias("source"))
    forks = source.groupBy("bucket").agg(F.min("segment").alias("a"), F.max("segment").alias("b")).where("a < b")
    forks = stored(forks.select("bucket", F.lit(True).alias("fork")))
    state = source.join(forks, "bucket", "left")
    todo = stored(
        path.join(state.hint("shuffle_hash"), ["bucket", "segment"])
        .where("source < id or fork is not null")
        .groupBy("id")
        .agg(
            F.collect_set(F.when(F.col("source") < F.col("id"), F.col("segment"))).alias("segments"),
            F.collect_set(F.when(F.col("source") == F.col("id"), F.col("segment"))).alias("open"),
        )
    )
    edges = stored(
        known.join(todo.where("size(open) > 0").select("id", "open"), "id")
        .select("id", "text", "open")
        .mapInArrow(_junction_edges(k, m), "bucket long, edge long, id long")
    )
    first = edges.groupBy("bucket", "edge").agg(F.min("id").alias("source"), F.max("id").alias("hi")).where("source < hi")
    lone = (
        edges.join(first.hint("shuffle_hash"), ["bucket", "edge"])
        .where("source < id")
        .groupBy("id")
        .agg(F.collect_set("edge").alias("edges"))
    )
    lists = stored(todo.where("size(segments) > 0").select("id", "segments").join(lone, "id", "full"))
    joined = every.join(lists, "id", "left").select("id", "text", "segments", "edges", *[f"_c{i}" for i in range(len(carry))])
    schema = "id long, n_words long, n_removed long, kept string" + "".join(f", _c{i} {every.schema[f'_c{i}'].dataType.simpleString()}" for i in range(len(carry)))
    return joined.mapInArrow(_cut(k, m, keep_text), schema).withColumnsRenamed({f"_c{i}": c for i, c in enumerate(carry)})
