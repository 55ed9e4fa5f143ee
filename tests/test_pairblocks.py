"""Pairs are counted where their lists meet, and only lists move."""

from __future__ import annotations

import re

import pytest

from namefold import queries
from namefold.operators import pairblocks
from namefold.operators.index import candidate_pairs, candidate_pairs_join, feature_index, sized_pairs
from namefold.plans.choices import plan_text

QUERIES = [
    "candidate_pairs_join", "candidate_pairs", "cosine_binary", "cosine_idf", "cosine_pairs", "cosine_threshold_sweep", "eligible_pairs", "shared_counts_all", "urn_potential",
]


@pytest.mark.parametrize("name", QUERIES)
def test_pairs_are_counted_before_they_move(spark, sf, name):
    dealt = re.findall(r"hashpartitioning\(([^)]*)\)", plan_text(queries.QUERIES[name](spark, sf)))
    assert not [x for x in dealt if re.search(r"\ba#", x) and re.search(r"\bb#", x)]


def _features(spark):
    held = {"f": "abcd", "g": "bcdé", "h": "abcdexyz", "i": "xé"}
    rows = [("object", n, f) for f, names in held.items() for n in names] + [("relation", "b", "f"), ("relation", "a", "f")]
    return spark.createDataFrame(rows, "kind string, name string, feature string")


def test_pairs_of_short_lists(spark):
    f = _features(spark)
    want = {("object", "b", "é", 1), ("object", "c", "é", 1), ("object", "d", "é", 1), ("object", "x", "é", 1), ("relation", "a", "b", 1)} | {("object", x, y, 1 if x == "a" else 2) for x, y in ("ab", "ac", "ad", "bc", "bd", "cd")}
    for got in (candidate_pairs(feature_index(f, 4)), candidate_pairs_join(f, 4)):
        rows = [tuple(r) for r in got.select("kind", "a", "b", "k").collect()]
        assert len(rows) == len(want) and set(rows) == want
    only = spark.createDataFrame([("object", "b"), ("object", "é")], "kind string, name string")
    assert [tuple(r) for r in candidate_pairs(feature_index(f, 4), only).collect()] == [("object", "b", "é", 1)]


def test_features_over_the_cap_count(spark):
    got = {(r["a"], r["b"]): (r["k"], r["n_a"], r["n_b"]) for r in sized_pairs(_features(spark), 4).where("kind = 'object'").collect()}
    assert got["a", "b"] == (2, 2, 3) and got["b", "c"] == (3, 3, 3) and got["b", "é"] == (1, 3, 2) and ("x", "y") not in got


def test_small_pieces(spark, monkeypatch):
    monkeypatch.setattr(pairblocks, "PIECE", 3)
    import pyarrow as pa

    lists = [list("abcd"), list("bcde"), list("ae")]
    batch = pa.RecordBatch.from_arrays([pa.array(["k"] * 3), pa.array([[ord(c) % 2 for c in x] for x in lists], pa.list_(pa.int32())), pa.array(lists)], names=["kind", "slices", "holders"])
    dealt = pa.Table.from_batches(list(pairblocks._deal_lists(2, False, False)(iter([batch])))).sort_by([("kind", "ascending"), ("block", "ascending")])
    out = pa.Table.from_batches(list(pairblocks._count(False, False, False, False, False)(iter(dealt.to_batches())))).to_pylist()
    assert sorted((r["a"] + r["b"], r["k"]) for r in out) == [("ab", 1), ("ac", 1), ("ad", 1), ("ae", 1), ("bc", 2), ("bd", 2), ("be", 1), ("cd", 2), ("ce", 1), ("de", 1)]


def test_neighbours_without_one_task_for_all(spark):
    from namefold.operators.blocking import sorted_neighbourhood_pairs

    words = sorted([f"Customer No {i}" for i in range(40)] + [f"x{i}" for i in range(30)])
    names = spark.createDataFrame([(w,) for w in words], "name string")
    want = sorted((words[i], words[i + d], d) for i in range(len(words)) for d in (1, 2, 3) if i + d < len(words))
    for options in ({}, {"run": 7}, {"run": 4}):
        near = sorted_neighbourhood_pairs(names, window=4, **options)
        assert sorted(tuple(r) for r in near.collect()) == want
    assert "SinglePartition" not in plan_text(near)


def test_boost_moves_no_pairs(spark, sf):
    from namefold.operators.features import object_features
    from namefold.operators.filters import boosted_pairs, feature_boost

    said = [("near", x, y) for x in "abcd" for y in "pq"] + [("in", "a", "1"), ("in", "a", "2"), ("in", "b", "1"), ("in", "b", "2"), ("in", "c", "2"), ("was", "1", "a"), ("was", "1", "d")]
    a = spark.createDataFrame(said, "rel string, arg1 string, arg2 string")
    functions = spark.createDataFrame([("in", "functional", 1), ("was", "one_to_one", 1)], "rel string, kind string, key_side int")
    f = object_features(a)
    want = {tuple(r) for r in feature_boost(sized_pairs(f, 3), a, functions, 3.0).select("a", "b", "k", "k_weighted").collect()}
    got = [tuple(r) for r in boosted_pairs(f, a, functions, 3.0, 3).select("a", "b", "k", "k_weighted").collect()]
    assert sorted(got) == sorted(want) and ("a", "b", 4, 8.0) in want
    test_pairs_are_counted_before_they_move(spark, sf, "feature_boost")


def test_pairs_of_clusters_move_after_counting(spark):
    from itertools import combinations

    from namefold.operators.cluster import _cosine_scores
    from namefold.operators.index import cluster_pairs

    held = {"f": [2, 10, 9, 3], "g": [2, 10, 300], "h": [2, 10, 9, 3, 300, 4, 5], "i": [9, 10]}
    home = {10: 9, 300: 2}
    f = spark.createDataFrame([("object", n, x, home.get(n, n)) for x, names in held.items() for n in names], "kind string, name long, feature string, home long")
    near = {x for x, names in held.items() if 1 < len({home.get(n, n) for n in names}) <= 4}
    size = {n: sum(n in names for names in held.values()) for n in {n for names in held.values() for n in names}}
    for chosen in (None, [2, 3, 9, 10]):
        names = None if chosen is None else spark.createDataFrame([("object", n) for n in chosen], "kind string, name long")
        for scope in ("all", "under_cap"):
            want = []
            for a, b in combinations(sorted(size if chosen is None else chosen), 2):
                both = [x for x in held if a in held[x] and b in held[x]]
                if home.get(a, a) != home.get(b, b) and near & set(both):
                    want.append(("object", a, b, home.get(a, a), home.get(b, b), len(both if scope == "all" else near & set(both)), size[a], size[b]))
            pairs = cluster_pairs(f, 4, True, names, scope)
            assert sorted(tuple(r) for r in pairs.collect()) == want
    for df in (pairs, _cosine_scores(f, 4, names)):
        dealt = re.findall(r"hashpartitioning\(([^)]*)\)", plan_text(df))
        assert not [x for x in dealt if re.search(r"\b(a|c1)#", x) and re.search(r"\b(b|c2)#", x)]


def test_doubles_are_packed_without_loss():
    import numpy as np

    r = np.random.default_rng(1)
    for values in (1.0 / r.integers(1, 51, 5000) ** 2, np.sqrt(1 + 0.3 * r.random(5000)), np.array([0.0, -0.0, np.nan, np.inf]), np.zeros(0)):
        packed = pairblocks._numbers_out(values)
        assert pairblocks._numbers_in(packed).tobytes() == values.tobytes()
        assert len(packed[2]) <= 7.2 * len(values) + 60
    assert len(pairblocks._numbers_out(1.0 / r.integers(1, 51, 5000) ** 2)[2]) < 5000


@pytest.mark.parametrize("name", ["cosine_binary", "cosine_idf"])
def test_common_features_propose_pairs_too(spark, sf, name):
    from namefold.operators.cosine import cosine_pairs

    rows = [("object", f"n{i:03}", "common") for i in range(60)] + [("object", f"n{i:03}", f"own {i}") for i in range(60)]
    weight = name.split("_")[1]
    f = spark.createDataFrame([*rows, ("object", "other", "own 0")], "kind string, name string, feature string")
    assert cosine_pairs(f, weight).count() == 1 and cosine_pairs(f, weight, None).count() == 60 * 59 // 2 + 1
    import duckdb

    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = {(a, b): c for a, b, c in con.execute(f"SELECT a, b, cosine FROM ({queries.ORACLES[name]})").fetchall()}
    got = {(r["a"], r["b"]): r["cosine"] for r in queries.QUERIES[name](spark, sf).collect()}
    assert got.keys() == want.keys() and all(abs(got[p] - want[p]) <= 2e-6 for p in want)
    capped = {(a, b) for a, b in con.execute(f"SELECT a, b FROM ({queries.ORACLES['cosine_pairs']})").fetchall()}
    assert len(capped) < len(got)


@pytest.mark.parametrize("prior", ["published", "uniform"])
def test_pairs_below_a_bar_end_where_they_are_counted(spark, prior):
    from namefold.functions.urn import UrnReach
    from namefold.operators import index
    from namefold.operators.score import score_urn

    held = {f"f{i}": [f"n{j}" for j in range(24) if (i * j + i + j) % 5 < 2 or j < 3 and i % 3] for i in range(40)}
    f = spark.createDataFrame([("object", n, x) for x, names in held.items() for n in names], "kind string, name string, feature string")
    scored = score_urn(index.sized_pairs(f, 8), prior=prior).collect()
    bars = sorted(r["urn_ratio"] for r in scored)
    for bar in (bars[len(bars) // 2], bars[-1], bars[-1] + 1):
        want = sorted((r["a"], r["b"], r["k"], r["n_a"], r["n_b"]) for r in scored if r["urn_ratio"] >= bar)
        kept = index.sized_pairs(f, 8, keep=UrnReach(bar, prior=prior)).select("a", "b", "k", "n_a", "n_b")
        assert sorted(tuple(r) for r in kept.collect()) == want and len(want) < len(scored)


@pytest.mark.parametrize("name", ["connected_pairs", "error_classes"])
def test_rounds_write_only_pairs_in_reach(spark, sf, monkeypatch, name):
    import math

    from namefold.operators import index
    from namefold.operators.score import score_urn

    seen = []
    of = index.counted_pairs
    monkeypatch.setattr(index, "counted_pairs", lambda *a, **k: seen.append(of(*a, **k)) or seen[-1])
    queries.QUERIES[name](spark, sf)
    assert len(seen) == 1 and seen[0].count()
    assert not score_urn(seen[0]).where(f"urn_ratio < {math.log(5.0) - 1e-5}").count()


def test_least_shared_of_large_names():
    import numpy as np

    from namefold.functions.urn import UrnReach, _least_shared

    reach = UrnReach(3.0)
    n_a, n_b = np.array([20, 5000, 3000, 20]), np.array([30, 6000, 30, 30])
    least = _least_shared(np.minimum(n_a, n_b), np.maximum(n_a, n_b), *reach.of)
    assert (least > 0).all() and reach(least, n_a, n_b).all() and not reach(least - 1, n_a, n_b).any() and not len(reach(least[:0], n_a[:0], n_b[:0]))
