"""Context-tree weighting over byte contexts, fitted once from counts.

Each byte is eight binary decisions. A decision's node is the bytes before (0 to ``depth`` of them) with the bits of
the byte so far; it estimates by Krichevsky-Trofimov from its two counts. The weighted probability of a node is half
its own estimate of all its decisions and half the product of its children's, one byte of context longer; what a node
predicts mixes its estimate and its child's by the posterior of those halves. A context never seen adds nothing.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np

from namefold.llm.textbytes import LOWER, from_planes, planes, slices

START, END = 0xFE, 0xFF  # bytes that UTF-8 never has: before a text, after a text


def log_gamma(x: np.ndarray) -> np.ndarray:
    """Natural logarithm of the gamma function for x > 0."""
    x = x.astype(float)
    shift = np.zeros_like(x)
    for _ in range(8):
        low = x < 8
        if not low.any():
            break
        shift[low] -= np.log(x[low])
        x = np.where(low, x + 1, x)
    r = 1 / x
    r2 = r * r
    return shift + (x - 0.5) * np.log(x) - x + 0.9189385332046727 + r * (1 / 12 - r2 * (1 / 360 - r2 * (1 / 1260 - r2 / 1680)))


def log_kt(n0: np.ndarray, n1: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov probability of a sequence with so many zeros and ones."""
    half = 0.5723649429247001
    return log_gamma(n0 + 0.5) + log_gamma(n1 + 0.5) - 2 * half - log_gamma(n0 + n1 + 1.0)


def gram_codes(data: np.ndarray, offsets: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Codes of ``depth`` bytes of context and the byte itself for every byte and the end of each text, and offsets."""
    n, size = len(offsets) - 1, np.diff(offsets)
    at = np.arange(n + 1) * (depth + 1) + offsets
    padded = np.full(int(at[-1]) + 0, START, np.uint8)
    padded[at[1:] - 1] = END
    body = np.arange(len(data)) + np.repeat(np.arange(n) * (depth + 1) + depth, size)
    padded[body] = data
    code = np.zeros(len(padded), np.uint64)
    for j in range(depth + 1):
        code[depth:] |= padded[j : len(padded) - depth + j].astype(np.uint64) << np.uint64(8 * (depth - j))
    keep = np.ones(len(padded), bool)
    for j in range(depth):
        keep[at[:-1] + j] = False
    return code[keep], offsets + np.arange(n + 1)


def gram_parts(data: np.ndarray, offsets: np.ndarray, depth: int, part: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, end text, codes, offsets) of A-Z lower-cased texts, a few together or a part of a long one at a time."""
    for lo, hi in slices(offsets, part):
        body = data[offsets[lo] : offsets[hi]]
        if len(body) <= 4 * part:
            yield lo, hi, *gram_codes(LOWER[body], offsets[lo : hi + 1] - offsets[lo], depth)
            continue
        for a in range(0, len(body) + 1, part):
            here = [np.full(max(0, depth - a), START, np.uint8), LOWER[body[max(0, a - depth) : a + part]], np.full(int(a + part > len(body)), END, np.uint8)]
            here = np.concatenate(here)
            n = len(here) - depth
            code = np.zeros(n, np.uint64)
            for j in range(depth + 1):
                code |= here[j : j + n].astype(np.uint64) << np.uint64(8 * (depth - j))
            yield lo, hi, code, np.array([0, n])


def _bits(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each of a byte's eight decisions: the bits before it with a leading one, and whether it is a one."""
    at = np.arange(8)
    symbol = (codes & np.uint64(255)).astype(np.int64)[:, None]
    return ((1 << at) | (symbol >> (8 - at))).astype(np.uint64), ((symbol >> (7 - at)) & 1).astype(bool)


def _node_keys(codes: np.ndarray, prefix: np.ndarray, d: int) -> np.ndarray:
    return (((codes >> np.uint64(8)) & np.uint64((1 << 8 * d) - 1)) << np.uint64(8))[:, None] | prefix


def _nodes(codes: np.ndarray, counts: np.ndarray, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys of all nodes in order, and how often each decided for one and for zero; one decision of the byte at a time."""
    parts = []
    order = np.argsort(codes, kind="stable")
    codes, counts = codes[order], counts[order].astype(float)
    context = ((codes >> np.uint64(8)) & np.uint64((1 << 8 * d) - 1)) << np.uint64(8)
    for j in range(8):
        keys = context | np.uint64(1 << j) | ((codes & np.uint64(255)) >> np.uint64(8 - j))
        first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))  # codes in order have keys in order
        one = (codes >> np.uint64(7 - j)) & np.uint64(1)
        parts.append((keys[first], np.add.reduceat(counts * one, first), np.add.reduceat(counts * (1 - one.astype(float)), first)))
    names, n1, n0 = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(names)
    return names[order], n1[order], n0[order]


class ContextTree:
    """Mixing weights and estimates of all nodes, by depth."""

    def __init__(self, levels: list[tuple[np.ndarray, np.ndarray]], base: int = 0, below: np.ndarray | None = None):
        """``levels[i]``: distinct codes of ``base + i`` bytes of context and one more, and their counts.

        Levels may leave out rare contexts; a context whose shorter one was left out goes too. With a ``base`` these are
        the parts of a tree below some contexts of that length; ``total`` has the weighted log probabilities of their
        nodes. ``below`` gives those of the deepest level, where a tree goes on in such parts.
        """
        whole = [levels[0]]
        for d in range(base + 1, base + len(levels)):
            codes, counts = levels[d - base]
            shorter = (codes >> np.uint64(8)) & np.uint64((1 << 8 * (d - 1)) - 1)
            held = np.isin(shorter, whole[-1][0] >> np.uint64(8))
            whole.append((codes[held], counts[held]))
        while not len(whole[-1][0]):
            whole.pop()
        levels = whole
        self.depth = base + len(levels) - 1
        self.keys: list[np.ndarray] = []
        self.p1: list[np.ndarray] = []
        self.weight: list[np.ndarray] = []
        own = []
        for d, (codes, counts) in enumerate(levels, base):
            names, n1, n0 = _nodes(codes, counts, d)
            self.keys.append(names)
            self.p1.append((n1 + 0.5) / (n0 + n1 + 1.0))
            own.append((log_kt(n0, n1), n0 + n1))
        total, weight = own[-1][0] if below is None else below, np.ones(len(own[-1][0]))
        for i in range(len(levels) - 2, -1, -1):
            self.weight.insert(0, weight)
            context = (self.keys[i + 1] >> np.uint64(8)) & np.uint64((1 << 8 * (base + i)) - 1)
            parent = np.searchsorted(self.keys[i], (context << np.uint64(8)) | (self.keys[i + 1] & np.uint64(255)))
            mine, n = own[i]
            covered = np.bincount(parent, own[i + 1][1], len(mine))
            # decisions in contexts that were left out keep this node's own estimate, in proportion
            below = np.bincount(parent, total, len(mine)) + mine * (1 - covered / n)
            total = np.logaddexp(mine, below) - np.log(2.0)
            weight = np.exp(mine - np.log(2.0) - total)
        self.weight.insert(0, weight)
        self.total = total

    def top(self, depth: int) -> ContextTree:
        """The tree's upper levels, to ``depth`` bytes of context."""
        out = ContextTree.__new__(ContextTree)
        out.depth, out.keys, out.p1, out.weight = depth, self.keys[: depth + 1], self.p1[: depth + 1], self.weight[: depth + 1]
        return out

    def on(self, part: ContextTree) -> ContextTree:
        """This upper tree with a part below it."""
        out = ContextTree.__new__(ContextTree)
        out.depth, out.keys, out.p1, out.weight = part.depth, self.keys + part.keys, self.p1 + part.p1, self.weight + part.weight
        return out

    def grams(self) -> np.ndarray:
        """Codes of all grams whose context is known at full depth, seen bytes and the other side of each last decision."""
        keys = self.keys[self.depth]
        last = keys[(keys & np.uint64(255)) >= np.uint64(128)]
        context = last >> np.uint64(8) << np.uint64(8)
        symbol = (last & np.uint64(127)) << np.uint64(1)
        return np.sort(np.concatenate([context | symbol, context | symbol | np.uint64(1)]))

    def pack(self) -> list[tuple[bytes, bytes, bytes]]:
        """The tree in little space, for sending."""
        squeeze = lambda x: zlib.compress(planes(x) if x.dtype.itemsize == 8 else x.tobytes(), 1)
        return [(squeeze(np.diff(k, prepend=np.uint64(0))), squeeze(p.astype(np.float32)), squeeze(w.astype(np.float32))) for k, p, w in zip(self.keys, self.p1, self.weight, strict=True)]

    @classmethod
    def unpack(cls, packed: list[tuple[bytes, bytes, bytes]]) -> ContextTree:
        """The tree that ``pack`` made, estimates in single precision."""
        self = cls.__new__(cls)
        self.depth = len(packed) - 1
        self.keys = [np.cumsum(from_planes(zlib.decompress(k)), dtype=np.uint64) for k, _, _ in packed]
        self.p1, self.weight = ([np.frombuffer(zlib.decompress(x[i]), np.float32) for x in packed] for i in (1, 2))
        return self

    def score_codes(self, codes: np.ndarray) -> np.ndarray:
        """log10 probability of the byte of each gram after its context; a context unknown at some depth leaves the estimate so far."""
        prefix, one = _bits(codes)
        p1, weight = [], []
        for d in range(self.depth + 1):
            key = _node_keys(codes, prefix, d)
            at = np.minimum(np.searchsorted(self.keys[d], key), len(self.keys[d]) - 1)
            seen = self.keys[d][at] == key
            p1.append(np.where(seen, self.p1[d][at].astype(float), p1[-1] if p1 else 0.5))
            weight.append(np.where(seen, self.weight[d][at].astype(float), 1.0))
        q = p1[-1]
        for d in range(self.depth - 1, -1, -1):
            q = weight[d] * p1[d] + (1 - weight[d]) * q
        return np.log10(np.where(one, q, 1 - q)).sum(axis=1)
