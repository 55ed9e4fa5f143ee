"""A run-length index of byte strings: run-compressed Burrows-Wheeler transform, suffix samples at run ends, matching statistics."""

from __future__ import annotations

import numpy as np


def suffix_order(symbols: np.ndarray, longest: int) -> np.ndarray:
    """Order of all suffixes by their first ``longest`` symbols or more (non-negative integers); ties in any order.

    Ranks double their reach each round. Past the end counts as smaller than any symbol.
    """
    n = len(symbols)
    bits = max(1, int(symbols.max(initial=0) + 1).bit_length())
    reach = max(1, 62 // bits)
    key = np.zeros(n, np.int64)
    for j in range(reach):
        key <<= bits
        if j < n:
            key[: n - j] += symbols[j:] + 1
    order = np.argsort(key)
    while True:
        sorted_key = key[order]
        new = np.concatenate([[False], sorted_key[1:] != sorted_key[:-1]])
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(new)
        if reach >= longest or (n and rank[order[-1]] == n - 1):
            return order
        key = rank * (n + 1)
        if reach < n:
            key[: n - reach] += rank[reach:] + 1
        order = np.argsort(key)
        reach *= 2


class RunIndex:
    """Index of one symbol string whose symbol 0 separates parts of at most ``longest`` symbols."""

    def __init__(self, symbols: np.ndarray, longest: int):
        self.symbols, self.longest = symbols, longest
        order = suffix_order(symbols, longest + 1)
        last = symbols[order - 1]  # the transform; the first suffix wraps round to the last symbol
        first = np.flatnonzero(np.concatenate([[True], last[1:] != last[:-1]])) if len(last) else np.zeros(0, np.int64)
        self.first = first
        self.head = last[first]
        length = np.diff(np.append(first, len(last)))
        by = np.argsort(self.head, kind="stable")
        begin = np.empty(len(first), np.int64)
        begin[by] = np.cumsum(length[by]) - length[by]
        self.step = begin  # where the first entry of a run goes when its symbol is put in front
        self.sample_first, self.sample_last = order[first], order[np.append(first[1:], len(last)) - 1] if len(last) else order
        self.length = length
        self.span = len(first) + 1
        self.by_symbol = self.head[by].astype(np.int64) * self.span + by
        self.runs_by_symbol = by

    @property
    def runs(self) -> int:
        """Number of runs of the transform."""
        return len(self.first)

    def _common(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Length of the common prefix of the suffixes at ``a`` and ``b``, at most ``most``."""
        out = np.zeros(len(a), np.int64)
        live = np.flatnonzero(most > 0)
        n = len(self.symbols)
        j = 0
        while len(live):
            x, y = a[live] + j, b[live] + j
            ok = (x < n) & (y < n)
            ok[ok] = self.symbols[x[ok]] == self.symbols[y[ok]]
            live = live[ok]
            out[live] += 1
            j += 1
            live = live[most[live] > j]
        return out

    def matching_statistics(self, texts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """For rows of symbols (padded at the right, true lengths in ``sizes``) the longest match from each place on.

        All rows are streamed together from their ends to their beginnings. A row follows its symbol through the
        transform while it can; else it jumps to the nearest run of the symbol above or below that has more in common
        with what is matched so far, known from the sample at that run's end.
        """
        n, width = texts.shape
        out = np.zeros((n, width), np.int64)
        if not len(self.symbols) or not n:
            return out
        at = np.zeros(n, np.int64)  # row of the sorted suffixes
        place = np.full(n, int(self.sample_first[0]), np.int64)  # its place in the text
        length = np.zeros(n, np.int64)
        total = len(self.symbols)
        for j in range(width - 1, -1, -1):
            rows = np.flatnonzero(sizes > j)
            if not len(rows):
                continue
            c = texts[rows, j].astype(np.int64)
            pos, here, have = at[rows], place[rows], length[rows]
            run = np.searchsorted(self.first, pos, "right") - 1
            same = self.head[run] == c
            off = np.flatnonzero(~same)
            if len(off):
                key = c[off] * self.span + run[off]
                k = np.searchsorted(self.by_symbol, key)
                up_ok = (k > 0) & (self.by_symbol[np.maximum(k - 1, 0)] // self.span == c[off])
                down_ok = (k < len(self.by_symbol)) & (self.by_symbol[np.minimum(k, len(self.by_symbol) - 1)] // self.span == c[off])
                up = self.runs_by_symbol[np.maximum(k - 1, 0)]
                down = self.runs_by_symbol[np.minimum(k, len(self.by_symbol) - 1)]
                up_len = np.where(up_ok, self._common(here[off], self.sample_last[up], np.where(up_ok, have[off], 0)), -1)
                down_len = np.where(down_ok, self._common(here[off], self.sample_first[down], np.where(down_ok, have[off], 0)), -1)
                use_up = up_len >= down_len
                got = np.where(use_up, up_len, down_len)
                none = got < 0
                new_run = np.where(use_up, up, down)
                run[off] = np.where(none, run[off], new_run)
                pos[off] = np.where(none, pos[off], np.where(use_up, self.first[new_run] + self.length[new_run] - 1, self.first[new_run]))
                here[off] = np.where(none, here[off], np.where(use_up, self.sample_last[new_run], self.sample_first[new_run]))
                have[off] = np.where(none, -1, got)
            go = have >= 0
            to = self.step[run] + pos - self.first[run]
            at[rows] = np.where(go, to, pos)
            place[rows] = np.where(go, (here - 1) % total, here)
            length[rows] = have + 1
            out[rows, j] = have + 1
        return out
