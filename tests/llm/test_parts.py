"""Local parts of the training-data operators against plain versions."""

from __future__ import annotations

import random
import re

import numpy as np
import pyarrow as pa
import pytest

from namefold.llm.ctw import ContextTree, gram_codes, log_gamma, log_kt
from namefold.llm.decontaminate import ItemIndex, best_match
from namefold.llm.linealign import common_blocks, patience
from namefold.llm.runindex import RunIndex
from namefold.llm.superminhash import agreement, signatures
from namefold.llm.textbytes import LOWER, buffers, from_planes, planes, shingle_sets, slices, word_hashes, word_spans
from namefold.llm.wordpiece import LongestMatch

TEXTS = ["The cat  sat\non the MAT", "", None, "one", "two words", "äö 中文 x y z", " \t\n", "a a a a a a", "x" * 5000 + " y"]


def test_words_and_shingles():
    data, at = buffers(pa.array(TEXTS))
    body = LOWER[data]
    starts, ends, first = word_spans(body, at)
    hashes = word_hashes(body, starts, ends)
    sets, offsets = shingle_sets(hashes, first, 3)
    for i, text in enumerate(TEXTS):
        words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
        assert first[i + 1] - first[i] == len(words)
        expected = {tuple(words[j : j + 3]) for j in range(len(words) - 2)} if len(words) >= 3 else ({tuple(words)} if words else set())
        assert offsets[i + 1] - offsets[i] == len(expected)
    sliced = pa.array(TEXTS).slice(3, 3)
    data, at = buffers(sliced)
    assert data.tobytes().decode() == "".join(TEXTS[3:6])
    assert list(slices(np.array([0, 5, 5, 20, 21]), 6)) == [(0, 2), (2, 3), (3, 4)]


def test_planes_round_trip():
    x = np.array([0, 1, 2**40, 2**63], np.uint64)
    assert (from_planes(planes(x)) == x).all()
    assert len(from_planes(planes(x[:0]))) == 0


@pytest.mark.parametrize("j", [0.5, 0.85])
def test_signatures_estimate_similarity(j):
    rng, estimates = np.random.default_rng(0), []
    for _ in range(60):
        n = 300
        both = int(2 * n * j / (1 + j))
        a = rng.integers(0, 2**63, n, dtype=np.uint64)
        b = np.concatenate([a[:both], rng.integers(0, 2**63, n - both, dtype=np.uint64)])
        s = signatures(np.concatenate([a, b]), np.array([0, n, 2 * n]), 128)
        estimates.append(agreement(s[0], s[1]))
    assert abs(np.mean(estimates) - j) < 0.02
    assert np.std(estimates) < np.sqrt(j * (1 - j) / 128)  # lower variance than independent hashes


def test_signatures_of_small_and_empty_sets():
    s = signatures(np.array([7, 7, 9], np.uint64), np.array([0, 1, 1, 3]), 16)
    assert np.isfinite(s[0]).all() and np.isinf(s[1]).all() and np.isfinite(s[2]).all()
    assert sorted(np.floor(s[0]).astype(int)) == list(range(16))  # one element's ranks are a permutation
    assert (s[2] <= s[0]).all()


def test_longest_match_is_greedy():
    rng = random.Random(1)
    for _ in range(200):
        first, later = ({tuple(rng.choices([1, 2, 3], k=rng.randint(1, 4))) for _ in range(rng.randint(1, 8))} for _ in range(2))
        auto = LongestMatch(first, later)
        for _ in range(20):
            word, i, n = tuple(rng.choices([1, 2, 3], k=rng.randint(1, 9))), 0, 0
            while i < len(word):
                j = next((j for j in range(len(word), i, -1) if word[i:j] in (later if i else first)), None)
                if j is None:
                    n = 0
                    break
                n, i = n + 1, j
            assert auto.count(word) == n


def _edit(p, t):
    row = [0] * (len(t) + 1)
    for i in range(1, len(p) + 1):
        new = [i]
        for j in range(1, len(t) + 1):
            new.append(min(row[j - 1] + (p[i - 1] != t[j - 1]), row[j] + 1, new[-1] + 1))
        row = new
    return min(row), row.index(min(row))


def test_bit_parallel_distance_and_pieces():
    rng = random.Random(2)
    for _ in range(500):
        p, t = "".join(rng.choices("abc", k=rng.randint(1, 12))), "".join(rng.choices("abc", k=rng.randint(0, 30)))
        d, end = _edit(p, t)
        assert best_match(p, t, 4) == ((d, end) if d <= 4 else None)
    for _ in range(60):
        items = [(i, "".join(rng.choices("abcd", k=rng.randint(10, 40)))) for i in range(5)]
        x = list(items[rng.randrange(5)][1])
        for _ in range(rng.randint(0, 4)):
            x[rng.randrange(len(x))] = rng.choice("abcd")
        text = "".join(rng.choices("abcd", k=50)) + "".join(x) + "".join(rng.choices("abcd", k=20))
        got = {k: (d, e) for k, d, _, e in ItemIndex(items, 0.1).search(text)}
        for k, (_, item) in enumerate(items):
            d, end = _edit(item, text)
            assert got.get(k) == ((d, end) if d <= int(len(item) * 0.1) else None)


def test_run_index_matching_statistics():
    rng = random.Random(3)
    for _ in range(120):
        parts = [[rng.randint(1, 3) for _ in range(rng.randint(1, 12))] for _ in range(rng.randint(1, 6))]
        text = [c for p in parts for c in [*p, 0]]
        index = RunIndex(np.array(text), 12)
        assert index.runs <= len(text)
        asked = [[rng.randint(1, 4) for _ in range(rng.randint(1, 12))] for _ in range(4)]
        grid = np.zeros((4, 12), np.int64)
        for i, q in enumerate(asked):
            grid[i, : len(q)] = q
        got = index.matching_statistics(grid, np.array([len(q) for q in asked]))
        for i, q in enumerate(asked):
            for j in range(len(q)):
                n = 0
                while j + n < len(q) and any(text[s : s + n + 1] == q[j : j + n + 1] for s in range(len(text) - n)):
                    n += 1
                assert got[i, j] == n


def test_patience_and_blocks():
    assert patience([1, 2, 3], [1, 2, 3]) == [(0, 0), (1, 1), (2, 2)]
    assert patience([1, 9, 2, 3], [7, 1, 2, 8, 3]) == [(0, 1), (2, 2), (3, 4)]
    assert patience([], [1]) == []
    assert patience([5, 5], [5, 5, 5]) == [(0, 0), (1, 1)]
    later, earlier = [(0, 11, 4), (1, 12, 4), (5, 13, 4)], [(3, 11), (4, 12), (9, 13)]
    assert common_blocks(later, earlier, 8) == [0, 1]
    assert common_blocks(later, earlier, 4) == [0, 1, 5]
    assert common_blocks(later, earlier, 9) == []


def test_context_tree():
    assert np.allclose(log_gamma(np.array([0.5, 1.0, 3.0, 100.5])), [0.5723649429247, 0.0, np.log(2), 361.4355404678], atol=1e-9)
    assert np.allclose(log_kt(np.array([0, 1, 1]), np.array([0, 0, 1])), np.log([1, 0.5, 0.125]))
    data, at = buffers(pa.array(["abracadabra", "abra", "", "cad"]))
    codes, offsets = gram_codes(data, at, 2)
    assert list(np.diff(offsets)) == [12, 5, 1, 4]
    names, n = np.unique(codes, return_counts=True)
    levels = []
    for d in range(3):
        c, back = np.unique(names & np.uint64((1 << 8 * (d + 1)) - 1), return_inverse=True)
        levels.append((c, np.bincount(back, n).astype(np.int64)))
    tree = ContextTree(levels)
    for context in (0x6162, 0x7878, 0xFEFE):  # seen, never seen, start
        p = 10 ** tree.score_codes((np.uint64(context) << np.uint64(8)) | np.arange(256, dtype=np.uint64))
        assert abs(p.sum() - 1) < 1e-9
    again = ContextTree.unpack(tree.pack())
    assert np.allclose(again.score_codes(codes), tree.score_codes(codes), atol=1e-4)


def test_probes_are_measured():
    from namefold.llm.ivfpq import Quantizer

    draw = np.random.default_rng(3)
    grouped = (draw.normal(size=(20, 8)) * 20)[draw.integers(0, 20, 2000)] + draw.normal(size=(2000, 8))
    noise = draw.normal(size=(2000, 8))
    few, many = (Quantizer(x, 20, 4).probes_for(x, 0.95) for x in (grouped, noise))
    assert few <= 3 < many <= 20
    assert Quantizer(noise, 20, 4).probes_for(noise, 1.0) >= many
    assert Quantizer(noise[:1], 1, 4).probes_for(noise[:1], 0.95) == 1


def test_large_component_of_a_bucket_meets_the_others_only(spark):
    from pyspark.sql import functions as F

    from namefold.llm.neardup import _dealt

    members = [(7, i, 1 if i < 60 else i) for i in range(1, 64)] + [(8, i, i) for i in range(1, 20)] + [(9, 1, 1), (9, 2, 2), (9, 3, 2)]
    now = spark.createDataFrame(members, "band long, doc_id long, component long").withColumn("reach", F.lit(5))
    rows = _dealt(now, 8).collect()
    assert len([r for r in rows if r["band"] == 7]) <= 59 + 4 * (1 + 8) and len([r for r in rows if r["band"] == 9]) == 3
    met = []
    for cell in {(r["band"], r["lo"], r["hi"]) for r in rows}:
        mine = [r for r in rows if (r["band"], r["lo"], r["hi"]) == cell]
        left, right = [r for r in mine if r["side"] != 1], [r for r in mine if r["side"] != 0]
        met += {(cell[0], *sorted((x["doc_id"], y["doc_id"]))) for x in left for y in right if x["component"] != y["component"]}
    want = [(b, i, j) for b, i, x in members for c, j, y in members if b == c and i < j and x != y]
    assert sorted(met) == sorted(want)
