"""String similarities in [0, 1] and the string model on top of them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

ALPHA, BETA = 20.0, 5.0
STRING_PRIOR = 0.5


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def levenshtein_sim(a: Column | str, b: Column | str) -> Column:
    """One minus the edit distance over the longer length; two empty strings are equal."""
    a, b = _col(a), _col(b)
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, 1.0).otherwise(1.0 - F.levenshtein(a, b) / longest)


def monge_elkan_tokens(a: Column | str, b: Column | str, sym: str = "mean") -> Column:
    """Mean over the tokens of ``a`` of the best edit similarity to a token of ``b``; made symmetric by ``mean`` or ``max``."""

    def one(x: Column, y: Column) -> Column:
        best = F.transform(F.split(x, " "), lambda s: F.array_max(F.transform(F.split(y, " "), lambda t: levenshtein_sim(s, t))))
        return F.aggregate(best, F.lit(0.0), lambda acc, v: acc + v) / F.size(best)

    a, b = _col(a), _col(b)
    if sym == "none":
        return one(a, b)
    return F.greatest(one(a, b), one(b, a)) if sym == "max" else (one(a, b) + one(b, a)) / 2


def string_posterior(sim: Column | str, alpha: float = ALPHA, beta: float = BETA) -> Column:
    """Smoothed probability that strings of that similarity name one thing; never 0 or 1."""
    return (alpha * _col(sim) + 1) / (alpha + beta)


def affine_alignment(a: str, b: str, match: float = 5.0, near: float = 3.0, miss: float = -3.0, gap_open: float = 5.0, gap_more: float = 1.0) -> float:
    """Best local alignment with affine gaps, letters of one class counted near, scaled by the shorter string's full match."""
    if not a or not b:
        return float(a == b)
    classes = {c: i for i, group in enumerate(("dt", "gj", "lr", "mn", "bpv", "aeiou", ",.")) for c in group}
    x, y = a.lower(), b.lower()
    kinds = np.array([classes.get(c, -1) for c in y])
    letters = np.array(list(y))
    n = len(y)
    step = np.arange(n) * gap_more
    best = 0.0
    above, drop = np.zeros(n + 1), np.full(n + 1, -np.inf)
    for c in x:
        score = np.where(letters == c, match, np.where((kinds == classes.get(c, -2)), near, miss))
        drop = np.maximum(above - gap_open, drop - gap_more)
        here = np.maximum(np.maximum(above[:-1] + score, drop[1:]), 0.0)
        # a gap along y: the best earlier cell less opening and steps
        run = np.maximum.accumulate(here + step)
        along = np.concatenate([[-np.inf], run[:-1] - gap_open - step[1:] + gap_more]) if n > 1 else np.array([-np.inf])
        here = np.maximum(here, along)
        above = np.concatenate([[0.0], here])
        best = max(best, float(here.max()))
    return min(1.0, best / (match * min(len(x), len(y))))


def jaro_winkler_pair(a: str, b: str, prefix: float = 0.1) -> float:
    """Jaro-Winkler similarity."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    used = [False] * len(b)
    left = []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == c:
                used[j] = True
                left.append(c)
                break
    m = len(left)
    if not m:
        return 0.0
    right = [c for c, u in zip(b, used, strict=True) if u]
    swaps = sum(p != q for p, q in zip(left, right, strict=True)) // 2
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    same = 0
    for p, q in zip(a[:4], b[:4], strict=False):
        if p != q:
            break
        same += 1
    return jaro + same * prefix * (1 - jaro) if jaro > 0.7 else jaro


def _pairwise(function):
    @F.pandas_udf(DoubleType())
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else function(x, y) for x, y in zip(a, b, strict=True)], dtype=float)

    return run


def monge_elkan_affine(a: Column | str, b: Column | str) -> Column:
    """Affine-gap local alignment similarity in Arrow batches; call it on distinct pairs."""
    return _pairwise(affine_alignment)(_col(a), _col(b))


def jaro_winkler(a: Column | str, b: Column | str) -> Column:
    """Jaro-Winkler similarity in Arrow batches."""
    return _pairwise(jaro_winkler_pair)(_col(a), _col(b))


def is_substring(a: Column | str, b: Column | str) -> Column:
    """Whether one name contains the other, letter case aside."""
    a, b = F.lower(_col(a)), F.lower(_col(b))
    return F.contains(a, b) | F.contains(b, a)


def initials(a: Column | str) -> Column:
    """First letters of the tokens, upper case."""
    return F.upper(F.array_join(F.transform(F.filter(F.split(_col(a), " "), lambda t: t != ""), lambda t: F.substring(t, 1, 1)), ""))


def is_acronym(a: Column | str, b: Column | str) -> Column:
    """Whether one name, without dots, is the initials of the other."""
    plain = lambda c: F.upper(F.regexp_replace(_col(c), r"[. ]", ""))
    return ((plain(a) == initials(b)) & (F.length(initials(b)) > 1)) | ((plain(b) == initials(a)) & (F.length(initials(a)) > 1))


def is_abbrev(a: Column | str, b: Column | str) -> Column:
    """Whether both have as many tokens and each token of one begins like the other's, dots aside."""

    def one(x: Column, y: Column) -> Column:
        s, t = F.split(F.lower(F.regexp_replace(x, r"\.", "")), " "), F.split(F.lower(F.regexp_replace(y, r"\.", "")), " ")
        return (F.size(s) == F.size(t)) & F.forall(F.arrays_zip(s.alias("s"), t.alias("t")), lambda z: F.startswith(z["t"], z["s"]))

    a, b = _col(a), _col(b)
    return one(a, b) | one(b, a)
