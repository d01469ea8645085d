"""Vectorised word scanning over Arrow text columns (shared by the text operators).

A word is a maximal run of bytes that are not one of the six ASCII blanks
``[\\x20\\x09-\\x0D]``; UTF-8 continuation bytes are never blanks, so working on
bytes gives the same words as working on code points.  Everything here is numpy
over slices of a few MB, so memory does not grow with a batch or a document
beyond a small multiple of the longest document.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

SLICE_BYTES = 2 << 20
U64 = np.uint64


def constants(seed: int, n: int) -> np.ndarray:
    """n odd 64-bit constants from a splitmix sequence."""
    x = (np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15)) + U64(seed)
    return mix(x) | U64(1)


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit finaliser: a bijection that spreads every input bit."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


_BLANK = np.zeros(256, dtype=bool)
_BLANK[[0x20, 9, 10, 11, 12, 13]] = True
_BASE = 0x5851F42D4C957F2D
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(n, SLICE_BYTES + 4096)
        have = np.full(size, base, dtype=U64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        if size <= 4 * SLICE_BYTES:
            _powers[base] = have
    return have[:n]


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, row offsets) of a string column; nulls are empty texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + n + 1]
    data = column.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(offsets: np.ndarray, most: int = SLICE_BYTES):
    """Row ranges [a, b) of about ``most`` bytes each; a long row stands alone."""
    a, n = 0, len(offsets) - 1
    while a < n:
        b = int(np.searchsorted(offsets, offsets[a] + most, side="right")) - 1
        b = min(max(b, a + 1), n)
        yield a, b
        a = b


def word_bounds(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (exclusive) of all words, and the first word of each row plus the total."""
    n = len(raw)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    solid = ~_BLANK[raw]
    first = np.empty(n, dtype=bool)
    first[0] = True
    first[1:] = ~solid[:-1]
    inner = offsets[(offsets < n)]
    first[inner] = True
    last = np.empty(n, dtype=bool)
    last[-1] = True
    last[:-1] = ~solid[1:]
    last[offsets[(offsets > 0)] - 1] = True
    starts = np.flatnonzero(solid & first)
    ends = np.flatnonzero(solid & last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


_BYTE_VALUE = constants(0xA5A5, 256)


def word_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash per word: prefix sums of byte values times powers of an odd base."""
    n = len(raw)
    if len(starts) == 0:
        return np.zeros(0, U64)
    with np.errstate(over="ignore"):
        total = np.empty(n + 1, dtype=U64)
        total[0] = 0
        np.cumsum(_BYTE_VALUE[raw] * _power(_BASE, n), out=total[1:])
        h = (total[ends] - total[starts]) * _power(_BASE_INVERSE, n)[starts]
        return mix(h + (ends - starts).astype(U64))


def windows(hashes: np.ndarray, width: int, seed: int) -> np.ndarray:
    """Hash of ``width`` consecutive words from each position (rows run together)."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, U64)
    with np.errstate(over="ignore"):
        out = np.zeros(n, dtype=U64)
        for j, c in enumerate(constants(seed, width)):
            out += hashes[j : j + n] * c
        return mix(out)


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Smallest of ``width`` consecutive values, by doubling."""
    n = len(values) - width + 1
    if n <= 0:
        return values[:0]
    span, cur = 1, values
    while span * 2 <= width:
        cur = np.minimum(cur[: len(cur) - span], cur[span:])
        span *= 2
    rest = width - span
    return np.minimum(cur[:n], cur[rest : rest + n])
