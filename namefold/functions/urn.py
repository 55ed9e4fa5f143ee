"""The urn model: how likely two names are one thing, from how many of their features are shared.

Each name has an urn of ``scale`` times as many potential features as were seen. Names of one thing share as many
potential features as the smaller urn has; a priori every overlap is equally likely. With side 1 the smaller urn
(P labels, p drawn) and side 2 the larger (Q, q drawn), summing over all overlaps by the identity
``sum_s C(s,u) C(P-s,p-u) = C(P+1,p+1)`` leaves a sum over u, the side-1 draws that fall into the common part:

    posterior = (p + 1) / (P + 1) / sum_{u=k..p} w(u),   w(p) = 1,
    w(u - 1) = w(u) * (u - k) / u * (Q - u + 1) / (Q - u + 1 - (q - k))
"""

from __future__ import annotations

import math
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from namefold.plans.lineage import materialize

URN_SCALE = 50
URN_THRESHOLD = 3.0
_BIG = 1e150


def urn_count_reference(k: int, p: int, q: int, big_p: int, big_q: int, s: int) -> int:
    """Ways to draw p of P and q of Q labels, s of them common, with exactly k drawn on both sides (exact, for tests)."""
    total = 0
    for a in range(0, p - k + 1):
        for b in range(0, q - k + 1):
            if a + b <= s - k:
                total += math.comb(s - k, a + b) * math.comb(a + b, a) * math.comb(big_p - s, p - k - a) * math.comb(big_q - s, q - k - b)
    return math.comb(s, k) * total


def urn_posterior_reference(k: int, p: int, q: int, scale: int = URN_SCALE) -> Fraction:
    """The posterior by the double sum over overlaps and draws (exact, for tests)."""
    big_p, big_q = scale * p, scale * q
    ways = [urn_count_reference(k, p, q, big_p, big_q, s) for s in range(k, min(big_p, big_q) + 1)]
    return Fraction(ways[-1], sum(ways))


def potential(n: Column, scale: int = URN_SCALE) -> Column:
    """Size of the urn of a name with ``n`` features."""
    return n * F.lit(scale)


def log_urn_posterior(k: Column | str, p: Column | str, q: Column | str, scale: int = URN_SCALE) -> Column:
    """Natural log of the posterior, folded in the JVM; the running sum is rescaled before it overflows."""
    k, a, b = (F.col(c) if isinstance(c, str) else c for c in (k, p, q))
    k, a, b = k.cast("long"), a.cast("long"), b.cast("long")
    small, large = F.least(a, b), F.greatest(a, b)
    big_q, rest = (large * scale).cast("double"), (large - k).cast("double")

    def step(acc: Column, u: Column) -> Column:
        room = big_q - u + 1
        w = acc["w"] * ((u - k) / u.cast("double")) * (room / (room - rest))
        s = acc["s"] + w
        over = s > _BIG
        shrink = F.when(over, F.lit(1 / _BIG)).otherwise(F.lit(1.0))
        return F.struct((w * shrink).alias("w"), (s * shrink).alias("s"), (acc["e"] + over.cast("double")).alias("e"))

    start = F.struct(F.lit(1.0).alias("w"), F.lit(1.0).alias("s"), F.lit(0.0).alias("e"))
    walk = F.when(small > k, F.sequence(small, k + 1, F.lit(-1).cast("long"))).otherwise(F.array().cast("array<bigint>"))
    log_sum = F.aggregate(walk, start, step, lambda x: F.log(x["s"]) + x["e"] * math.log(_BIG))
    return F.log((small + 1) / (small * scale + 1).cast("double")) - log_sum


def urn_posterior(k: Column | str, p: Column | str, q: Column | str, scale: int = URN_SCALE) -> Column:
    """Probability that names with p and q features, k of them shared, are one thing."""
    return F.exp(log_urn_posterior(k, p, q, scale))


def urn_prior(p: Column | str, q: Column | str, scale: int = URN_SCALE, kind: str = "published") -> Column:
    """``published``: one over the smaller urn; ``uniform``: one over the number of overlaps it allows."""
    a, b = (F.col(c) if isinstance(c, str) else c for c in (p, q))
    small = F.least(a, b).cast("double") * scale
    return 1.0 / small if kind == "published" else 1.0 / (small + 1)


def log_odds(x: Column) -> Column:
    """ln(x / (1 - x))."""
    return F.log(x / (1 - x))


def log_ratio(posterior: Column, prior: Column) -> Column:
    """Log likelihood ratio of merging: posterior odds over prior odds."""
    return log_odds(posterior) - log_odds(prior)


def urn_log_ratio(k: Column | str, p: Column | str, q: Column | str, scale: int = URN_SCALE, prior: str = "published") -> Column:
    """Log ratio of the urn model for a pair."""
    return log_ratio(urn_posterior(k, p, q, scale), urn_prior(p, q, scale, prior))


def _log_sums(k: np.ndarray, p: np.ndarray, q: np.ndarray, scale: int, window: float = 60.0) -> np.ndarray:
    """Log of the sum over u for triples with p <= q.

    ln w has one inner peak, near u = scale * k, besides its end at u = p; terms ``window`` below the larger of the two
    can't be seen in a double and are left out, so very frequent names cost their peak's width and not their count.
    """
    out = np.empty(len(k))
    for i, (kk, pp, qq) in enumerate(zip(k.tolist(), p.tolist(), q.tolist(), strict=True)):
        if pp <= 4096:
            u = np.arange(pp, kk, -1, dtype=float)
        else:
            u = _near(kk, pp, qq, scale, window)
        room = scale * qq - u + 1
        if pp <= 4096:
            step = np.log((u - kk) / u) + np.log(room / (room - (qq - kk)))
            lw = np.concatenate([[0.0], np.cumsum(step)])
        else:
            lw = _log_w(u, kk, pp, qq, scale)
        top = lw.max()
        out[i] = top + np.log(np.exp(lw - top).sum())
    return out


_lgamma = np.vectorize(math.lgamma, otypes=[float])


def _log_w(u: np.ndarray, k: int, p: int, q: int, scale: int) -> np.ndarray:
    g, big_q, r = _lgamma, scale * q, q - k
    return (g(p - k + 1.0) - g(u - k + 1.0)) - (g(p + 1.0) - g(u + 1.0)) + (g(big_q - u + 1.0) - g(big_q - p + 1.0)) - (g(big_q - u - r + 1.0) - g(big_q - p - r + 1.0))


def _near(k: int, p: int, q: int, scale: int, window: float) -> np.ndarray:
    """The u from k to p whose weight matters."""
    rough = np.unique(np.concatenate([np.linspace(k, p, 400).astype(int), np.minimum(k + np.arange(0, 4000, 20), p), np.maximum(p - np.arange(0, 4000, 20), k)]))
    lw = _log_w(rough.astype(float), k, p, q, scale)
    keep = np.flatnonzero(lw >= lw.max() - window)
    parts = [np.arange(rough[max(a - 1, 0)], rough[min(b + 1, len(rough) - 1)] + 1) for a, b in _ranges(keep)]
    return np.unique(np.concatenate(parts)).astype(float)


def _ranges(x: np.ndarray) -> list[tuple[int, int]]:
    cut = np.flatnonzero(np.diff(x) > 1)
    return list(zip(x[np.concatenate([[0], cut + 1])], x[np.concatenate([cut, [len(x) - 1]])], strict=True))


_enough: dict[tuple, dict[tuple[int, int], int]] = {}  # of a Python worker: what _least_shared found


def _least_shared(p: np.ndarray, q: np.ndarray, bar: float, scale: int, prior: str) -> np.ndarray:
    """For names of p <= q features: the least k whose log ratio reaches ``bar``, p + 1 where none does. The ratio grows with k."""
    known = _enough.setdefault((bar, scale, prior), {})
    sizes = list(zip(p.tolist(), q.tolist(), strict=True))
    new = np.array([x for x in sizes if x not in known], np.int64).reshape(-1, 2)
    if len(new):
        a, b = new[:, 0], new[:, 1]
        odds = np.log(scale * a - (1.0 if prior == "published" else 0.0))
        low, high = np.zeros(len(a), np.int64), a + 1
        while (open_ := np.flatnonzero(low < high)).size:
            k = (low + high)[open_] // 2
            post = (a[open_] + 1) / (scale * a[open_] + 1.0) * np.exp(-_log_sums(k, a[open_], b[open_], scale))
            good = np.log(post / (1 - post)) + odds[open_] >= bar
            high[open_[good]], low[open_[~good]] = k[good], k[~good] + 1
        known.update(zip(zip(a.tolist(), b.tolist(), strict=True), low.tolist(), strict=True))
    return np.array([known[x] for x in sizes], np.int64)


class UrnReach:
    """Says of arrays k, n_a, n_b which pairs can reach ``bar`` as the urn model's log ratio; all that do are among them."""

    def __init__(self, bar: float, scale: int = URN_SCALE, prior: str = "published") -> None:
        self.of = bar - 1e-6, scale, prior

    def __call__(self, k: np.ndarray, n_a: np.ndarray, n_b: np.ndarray) -> np.ndarray:
        small, large = np.minimum(n_a, n_b).astype(np.int64), np.maximum(n_a, n_b).astype(np.int64)
        if not len(k):
            return np.zeros(0, bool)
        width = int(large.max()) + 1
        if width <= 2048:
            place = small * width + large
            there = np.flatnonzero(np.bincount(place, minlength=width * width))
            least = np.zeros(width * width, np.int64)
            least[there] = _least_shared(there // width, there % width, *self.of)
            return k >= least[place]
        there, place = np.unique(small * width + large, return_inverse=True)
        return k >= _least_shared(there // width, there % width, *self.of)[place]


@F.pandas_udf(DoubleType())
def log_urn_sum_arrow(k: pd.Series, p: pd.Series, q: pd.Series, scale: pd.Series) -> pd.Series:
    """Arrow variant of the folded sum, for frequent names."""
    if not len(k):
        return pd.Series([], dtype=float)
    return pd.Series(_log_sums(k.to_numpy(np.int64), p.to_numpy(np.int64), q.to_numpy(np.int64), int(scale.iloc[0])))


def urn_posterior_arrow(k: Column | str, p: Column | str, q: Column | str, scale: int = URN_SCALE) -> Column:
    """The posterior in Arrow batches; exact to double precision also for names of many thousand features."""
    k, a, b = (F.col(c) if isinstance(c, str) else c for c in (k, p, q))
    small = F.least(a, b)
    return F.exp(F.log((small + 1) / (small * scale + 1).cast("double")) - log_urn_sum_arrow(k, small, F.greatest(a, b), F.lit(scale)))


def urn_table(pairs: DataFrame, scale: int = URN_SCALE, frequent: int = 4096, small: int = 100_000) -> DataFrame:
    """``pairs`` (k, n_a, n_b, ...) with ``p_urn``, evaluated once for each distinct triple and joined back.

    Triples of frequent names go through Arrow, the others through the folded column. They are written first: up to
    ``small`` of them go to the pairs, so that pairs need not move; more are joined by key.
    """
    pairs = pairs.withColumns({"_lo": F.least("n_a", "n_b"), "_hi": F.greatest("n_a", "n_b")})
    triples = pairs.select("k", "_lo", "_hi").distinct()
    low = triples.where(F.col("_lo") - F.col("k") <= frequent).withColumn("p_urn", urn_posterior("k", "_lo", "_hi", scale))
    high = triples.where(F.col("_lo") - F.col("k") > frequent).withColumn("p_urn", urn_posterior_arrow("k", "_lo", "_hi", scale))
    table = materialize(low.unionByName(high))
    table = F.broadcast(table) if table.count() <= small else table
    return pairs.join(table, ["k", "_lo", "_hi"]).drop("_lo", "_hi")
