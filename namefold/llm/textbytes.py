"""Whole texts as NumPy byte arrays: words, word hashes and shingle hashes without a Python loop over words."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_SEED = np.random.default_rng(20240229)
_BYTE_KEY = _SEED.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
LOWER_BYTES = LOWER.tobytes()
SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalizer that spreads all bits of each 64-bit value (splitmix)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def planes(values: np.ndarray) -> bytes:
    """64-bit integers byte plane by byte plane, so that the zeros of small values compress."""
    return np.ascontiguousarray(values).view(np.uint8).reshape(-1, 8).T.tobytes()


def from_planes(raw: bytes) -> np.ndarray:
    """The integers of ``planes``, unsigned."""
    return np.frombuffer(raw, np.uint8).reshape(8, -1).T.copy().view(np.uint64).ravel()


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (length n + 1) of a string or binary column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = column.chunk(0) if column.num_chunks else pa.array([], pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    kind = np.int64 if wide else np.int32
    at = np.frombuffer(offsets, kind, count=n + 1, offset=column.offset * np.dtype(kind).itemsize).astype(np.int64)
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return whole[at[0] : at[-1]], at - at[0]


def slices(offsets: np.ndarray, limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``limit`` bytes; a longer text is a range of its own."""
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1
        hi = min(max(hi, lo + 1), n)
        yield lo, hi
        lo = hi


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words in ``data``, and the index of the first word of each text (length n + 1)."""
    ink = ~SPACE[data]
    if len(data) == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    before = np.empty(len(data), bool)
    before[0] = False
    before[1:] = ink[:-1]
    starts = np.flatnonzero(ink & (~before | edge[:-1]))
    after = np.empty(len(data), bool)
    after[-1] = False
    after[:-1] = ink[1:]
    ends = np.flatnonzero(ink & (~after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word."""
    if len(starts) == 0:
        return np.zeros(0, np.uint64)
    size = ends - starts
    first = np.cumsum(size) - size
    within = np.arange(int(size.sum()), dtype=np.int64) - np.repeat(first, size)
    body = data[within + np.repeat(starts, size)]
    power = np.full(int(size.max()), _BASE, np.uint64)
    power[0] = 1
    power = np.multiply.accumulate(power)
    total = np.add.reduceat(_BYTE_KEY[body] * power[within], first)
    return mix64(total + size.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def shingle_sets(hashes: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes of the ``k``-word shingles of each text, and offsets. A text of fewer words has one, of all its words."""
    n = len(first) - 1
    count = np.diff(first)
    per = np.where(count >= k, count - k + 1, (count > 0).astype(np.int64))
    full = np.zeros(0, np.uint64)
    if len(hashes) >= k:
        full = hashes[: len(hashes) - k + 1].copy()
        for j in range(1, k):
            full = mix64(full * np.uint64(0x100000001B3) + hashes[j : len(hashes) - k + 1 + j])
    doc = np.repeat(np.arange(n), per)
    start = np.cumsum(per) - per
    at = np.arange(int(per.sum())) - np.repeat(start, per) + np.repeat(first[:-1], per)
    out = np.empty(len(at), np.uint64)
    long = np.repeat(count >= k, per)
    out[long] = full[at[long]]
    for d in np.flatnonzero((count > 0) & (count < k)):
        h = np.uint64(0x5851F42D4C957F2D)
        for x in hashes[first[d] : first[d + 1]]:
            h = mix64(np.array([h], np.uint64) * np.uint64(0x100000001B3) + x)[0]
        out[start[d]] = h
    order = np.lexsort((out, doc))
    out, doc = out[order], doc[order]
    keep = np.ones(len(out), bool)
    keep[1:] = (out[1:] != out[:-1]) | (doc[1:] != doc[:-1])
    out, doc = out[keep], doc[keep]
    return out, np.searchsorted(doc, np.arange(n + 1))
