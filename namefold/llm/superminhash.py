"""SuperMinHash signatures of shingle sets.

Every element ranks the ``m`` signature places by a random permutation of its own and bids ``rank + fraction``; a place
keeps its lowest bid. Ranks of one element are a permutation, so its bids can't pile up in one place, which lowers the
variance against independent hashes. Ranks are dealt one at a time for all elements together; a set stops as soon as no
place could be improved by a later rank, for large sets after two or three of them.
"""

from __future__ import annotations

import numpy as np

from namefold.llm.textbytes import mix64

_STEP = np.uint64(0x9E3779B97F4A7C15)


def signatures(sets: np.ndarray, offsets: np.ndarray, m: int) -> np.ndarray:
    """(n, m) float64: rank + fraction of the winning bids; empty sets have infinite places throughout."""
    n = len(offsets) - 1
    out = np.full(n * m, np.inf)
    size = np.diff(offsets)
    doc = np.repeat(np.arange(n, dtype=np.int64), size)
    seed = mix64(sets)
    live = size > 0
    order = None
    for rank in range(m):
        draw = mix64(seed + np.uint64((rank + 1) * int(_STEP) % 2**64))
        pick = rank + (((draw >> np.uint64(32)) * np.uint64(m - rank)) >> np.uint64(32)).astype(np.int64)
        if rank == 0:
            place = pick
        else:
            if order is None:
                order = np.tile(np.arange(m, dtype=np.uint8 if m <= 256 else np.uint16), (len(seed), 1))
                rows = np.arange(len(seed))
                order[rows, 0], order[rows, first] = first, 0
            rows = np.arange(len(seed))
            place = order[rows, pick].astype(np.int64)
            order[rows, pick] = order[rows, rank]
            order[rows, rank] = place
        bid = rank + (draw & np.uint64(0xFFFFFFFF)).astype(np.float64) * 2.0**-32
        np.minimum.at(out, doc * m + place, bid)
        worst = out.reshape(n, m).max(axis=1)
        done = live & (worst < rank + 1)
        live &= ~done
        if not live.any():
            break
        stay = live[doc]
        if rank == 0:
            first = pick
        if not stay.all():
            seed, doc = seed[stay], doc[stay]
            if rank == 0:
                first = first[stay]
            else:
                order = order[stay]
    return out.reshape(n, m)


def band_keys(signature: np.ndarray, rows: int) -> np.ndarray:
    """(n, m // rows) uint64: one key a band of ``rows`` places, different for every band."""
    n, m = signature.shape
    bits = mix64(signature.view(np.uint64).copy()).reshape(n, m // rows, rows)
    key = np.broadcast_to(np.arange(m // rows, dtype=np.uint64) * _STEP, (n, m // rows)).copy()
    for j in range(rows):
        key = mix64(key * np.uint64(0x100000001B3) + bits[:, :, j])
    return key


def agreement(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Estimated similarity of each pair of signatures: the share of equal places."""
    return (a == b).mean(axis=-1)
