"""The indexed part of the repeated-passages operator."""

from __future__ import annotations

import random

import numpy as np

from namefold.llm.repeats import inner_repeats


def test_inner_repeats_ask_earlier_documents_only():
    """Strings of one anchor never occur under another, as by construction, so each anchor has letters of its own."""
    rng = random.Random(4)
    for _ in range(200):
        rows = []
        for a, letters in enumerate((b"ab", b"cd", b"ef")[: rng.randint(1, 3)]):
            rows += [(a * 7 - 9, rng.randrange(9), bytes(rng.choices(letters, k=rng.randint(4, 9)))) for _ in range(rng.randint(1, 14))]
        rows.sort(key=lambda r: (r[0], r[1]))
        got = inner_repeats(np.array([r[0] for r in rows]), np.array([r[1] for r in rows]), [r[2] for r in rows], 4)
        for i, (a, d, b) in enumerate(rows):
            for j in range(len(b) - 3):
                assert got[i, j] == any(x == a and y < d and b[j : j + 4] in z for x, y, z in rows)
