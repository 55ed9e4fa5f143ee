"""Models, index and measures on worked numbers and against plain versions."""

from __future__ import annotations

import itertools
import math
import random
import re

import pytest
from pyspark.sql import functions as F

from namefold.functions import strings as S
from namefold.functions.combine import combine_posterior, coordination_score, joint_log_ratio
from namefold.functions.urn import _log_sums, log_ratio, urn_count_reference, urn_log_ratio, urn_posterior, urn_posterior_arrow, urn_posterior_reference, urn_prior, urn_table
from namefold.operators.cluster import collapse, connected_names, fold
from namefold.operators.evaluate import chi_square_2x2, f1_gain, metrics, pairwise_scores, threshold_sweep
from namefold.operators.features import all_features, nary_features, object_features
from namefold.operators.filters import function_filter
from namefold.operators.index import candidate_pairs, candidate_pairs_join, feature_index, holder_counts, log_cap, shared_counts
from namefold.operators.matching import greedy_matching
from namefold.operators.sweeps import at_thresholds, best_thresholds, chi_square_p, model_sweep, replicate
from namefold.plans.choices import plan_text


def test_counts_agree_with_enumeration():
    """All ways to draw from small urns, counted one by one."""
    for big_p, big_q in ((4, 6), (5, 5), (6, 4)):
        for s, p, q in itertools.product(range(min(big_p, big_q) + 1), range(1, 4), range(1, 4)):
            left, right = list(range(big_p)), list(range(s)) + list(range(100, 100 + big_q - s))
            seen: dict[int, int] = {}
            for a in itertools.combinations(left, p):
                for b in itertools.combinations(right, q):
                    k = len(set(a) & set(b))
                    seen[k] = seen.get(k, 0) + 1
            for k in range(min(p, q) + 1):
                assert urn_count_reference(k, p, q, big_p, big_q, s) == seen.get(k, 0)


RATIOS = [(4, 659, 26, 4.642524), (0, 1, 1, 0.969905), (1, 1, 1, 2.0), (2, 2, 2, 3.030612), (1, 25, 25, 1.696234), (2, 25, 25, 2.681617), (3, 25, 25, 3.689765), (26, 26, 26, 27.529827)]


def test_urn_ratios(spark):
    df = spark.createDataFrame([r[:3] for r in RATIOS], "k long, p long, q long")
    out = df.select("k", "p", "q", F.exp(urn_log_ratio("k", "p", "q")).alias("r"), F.exp(urn_log_ratio("k", "q", "p")).alias("turned"), urn_posterior("k", "p", "q").alias("x"), urn_posterior_arrow("k", "p", "q").alias("y")).collect()
    for got, expected in zip(out, RATIOS, strict=True):
        assert abs(got["r"] - expected[3]) < 1e-5 and abs(got["r"] - got["turned"]) < 1e-9 and abs(got["x"] - got["y"]) < 1e-12


def test_urn_posterior_is_exact(spark):
    cases = [(k, p, q, c) for c in (2, 3, 10) for p in range(1, 5) for q in range(1, 6) for k in range(min(p, q) + 1)]
    for scale in (2, 3, 10):
        mine = [c[:3] for c in cases if c[3] == scale]
        got = spark.createDataFrame(mine, "k long, p long, q long").select(urn_posterior("k", "p", "q", scale).alias("x")).collect()
        for (k, p, q), r in zip(mine, got, strict=True):
            assert abs(r["x"] - float(urn_posterior_reference(k, min(p, q), max(p, q), scale))) < 1e-12


def test_urn_of_frequent_names(spark):
    import numpy as np

    for k, p, q in ((3, 5000, 7000), (200, 20000, 30000), (0, 9000, 9000), (9000, 9000, 9500)):
        u = np.arange(p, k, -1, dtype=float)
        room = 50 * q - u + 1
        lw = np.concatenate([[0], np.cumsum(np.log((u - k) / u) + np.log(room / (room - (q - k))))])
        full = lw.max() + math.log(np.exp(lw - lw.max()).sum())
        assert abs(full - _log_sums(np.array([k]), np.array([p]), np.array([q]), 50)[0]) < 1e-6 * max(1, full)
    df = spark.createDataFrame([(2, 60000, 70000), (2, 30, 40)], "k long, n_a long, n_b long")
    out = urn_table(df).orderBy("n_a").collect()
    assert len(out) == 2 and all(0 <= r["p_urn"] < 1 for r in out)
    monotone = spark.range(0, 21).select(urn_log_ratio(F.col("id"), F.lit(20), F.lit(50)).alias("r")).collect()
    assert all(a["r"] < b["r"] for a, b in itertools.pairwise(monotone))


def test_strings(spark):
    df = spark.createDataFrame([(0.0,), (0.5,), (1.0,)], "s double").select(S.string_posterior("s").alias("p")).collect()
    assert [round(r["p"], 9) for r in df] == [0.04, 0.44, 0.84]
    row = spark.createDataFrame([("D.C.", "District of Columbia", "John F. Kennedy", "J. F. Kennedy")], "a string, b string, c string, d string")
    r = row.select(S.is_acronym("a", F.lit("District Columbia")), S.is_abbrev("d", "c"), S.is_substring(F.lit("kennedy"), "c"), S.levenshtein_sim(F.lit(""), F.lit(""))).first()
    assert list(r) == [True, True, True, 1.0]
    assert S.affine_alignment("abc", "abc") == 1.0 and S.affine_alignment("", "x") == 0.0 and 0 <= S.affine_alignment("Customer#12", "Cust 12") < 1
    assert abs(S.jaro_winkler_pair("MARTHA", "MARHTA") - 0.961111) < 1e-5 and S.jaro_winkler_pair("", "a") == 0.0


def _affine_plain(a, b):
    classes = {c: i for i, g in enumerate(("dt", "gj", "lr", "mn", "bpv", "aeiou", ",.")) for c in g}
    n, m = len(a), len(b)
    h = [[0.0] * (m + 1) for _ in range(n + 1)]
    for i in range(1, n + 1):
        for j in range(1, m + 1):
            s = 5 if a[i - 1] == b[j - 1] else 3 if classes.get(a[i - 1], -2) == classes.get(b[j - 1], -1) else -3
            up = max((h[i - g][j] - 5 - (g - 1) for g in range(1, i + 1)), default=0)
            left = max((h[i][j - g] - 5 - (g - 1) for g in range(1, j + 1)), default=0)
            h[i][j] = max(0, h[i - 1][j - 1] + s, up, left)
    return min(1.0, max(map(max, h)) / (5 * min(n, m)))


def test_affine_alignment_against_full_table():
    rng = random.Random(1)
    for _ in range(200):
        a, b = ("".join(rng.choices("abdtlrx", k=rng.randint(1, 9))) for _ in range(2))
        assert abs(S.affine_alignment(a, b) - _affine_plain(a, b)) < 1e-9, (a, b)


def test_combination(spark):
    one = spark.range(1).select(
        combine_posterior(F.lit(0.3), F.lit(0.01), F.lit(0.01)).alias("neutral_urn"), coordination_score(F.lit(10), F.lit(100), F.lit(200)).alias("c"), coordination_score(F.lit(0), F.lit(0), F.lit(5)).alias("none"),
        joint_log_ratio(F.lit(0.3), F.lit(0.02), F.lit(0.01), "bayes_factor").alias("b"), (log_ratio(F.lit(0.3), F.lit(0.5)) + log_ratio(F.lit(0.02), F.lit(0.01))).alias("sum"),
        joint_log_ratio(F.lit(0.3), F.lit(0.02), F.lit(0.01)).alias("literal"), log_ratio(combine_posterior(F.lit(0.3), F.lit(0.02), F.lit(0.01)), F.lit(0.01)).alias("direct"), urn_prior(F.lit(25), F.lit(30), kind="uniform").alias("u"),
    ).first()
    assert abs(one["neutral_urn"] - 0.3) < 1e-12 and one["c"] == 0.005 and one["none"] is None
    assert abs(one["b"] - one["sum"]) < 1e-12 and abs(one["literal"] - one["direct"]) < 1e-9 and abs(one["u"] - 1 / 1251) < 1e-15


@pytest.fixture(scope="module")
def small(spark):
    rng = random.Random(9)
    rows = [(f"r{rng.randrange(3)}", f"a{rng.randrange(8)}", f"b{rng.randrange(6)}") for _ in range(60)] + [("r0", "a1", "a1"), ("r1", "a1", "a2"), ("r1", "a2", "a1")]
    return spark.createDataFrame(sorted(set(rows)), "rel string, arg1 string, arg2 string")


def test_index(spark, small):
    rows = [tuple(r) for r in small.collect()]
    holders: dict = {}
    for r, x, y in rows:
        holders.setdefault(("object", r, y), set()).add(x)
        holders.setdefault(("object", r, x), set()).add(y)
        holders.setdefault(("relation", x, y), set()).add(r)
    f = all_features(small)
    assert {(r["kind"], r["feature"]["x"], r["feature"]["y"]): r["n_holders"] for r in holder_counts(f).collect()} == {k: len(v) for k, v in holders.items()}
    for cap, inclusive in ((3, True), (3, False), (50, True)):
        want: dict = {}
        for (kind, *_), names in holders.items():
            if len(names) <= cap if inclusive else len(names) < cap:
                for a, b in itertools.combinations(sorted(names), 2):
                    want[kind, a, b] = want.get((kind, a, b), 0) + 1
        index = feature_index(f, cap, inclusive)
        assert {(r["kind"], r["a"], r["b"]): r["k"] for r in candidate_pairs(index).collect()} == want
        assert {(r["kind"], r["a"], r["b"]): r["k"] for r in candidate_pairs_join(f, cap, inclusive).collect()} == want
        every = {}
        for (kind, *_), names in holders.items():
            for a, b in itertools.combinations(sorted(names), 2):
                every[kind, a, b] = every.get((kind, a, b), 0) + 1
        got = {(r["kind"], r["a"], r["b"]): r["k"] for r in shared_counts(candidate_pairs(index), f, "all", cap, inclusive).collect()}
        assert got == {p: every[p] for p in want}
    assert log_cap(10) == 50 and log_cap(10**9) == 75
    three = spark.createDataFrame([("r", ["a", "b", "c"])], "rel string, args array<string>")
    assert {(x["name"], x["feature"]) for x in nary_features(three).collect()} == {("a", "r\x1fb\x1fc"), ("b", "r\x1fa\x1fc"), ("c", "r\x1fa\x1fb"), ("r", "a\x1fb\x1fc")}


def _scan(edges, bar):
    used, out = set(), set()
    for k, a, b, s in sorted(edges, key=lambda e: (-round(e[3], 9), min(e[1:3]), max(e[1:3]))):
        if s >= bar and a not in used and b not in used:
            used |= {a, b}
            out.add((min(a, b), max(a, b)))
    return out


def test_matching(spark):
    rng = random.Random(6)
    for trial in range(4):
        pairs = {tuple(sorted(rng.sample(range(40), 2))) for _ in range(150)}
        edges = [("object", a, b, float(rng.randint(0, 6))) for a, b in pairs]
        if trial == 3:
            edges = [("object", i, i + 1, float(50 - i)) for i in range(30)]  # a chain, one edge a step
        df = spark.createDataFrame(edges, "kind string, c1 long, c2 long, log_ratio double")
        for local in (0, 10**6):
            assert {(r["c1"], r["c2"]) for r in greedy_matching(df, 1.0, local).collect()} == _scan(edges, 1.0)


def test_mutual_recursion(spark):
    """Two names share nothing until relations and other names have merged."""
    rows = []
    for i in range(12):
        rows += [("met", f"host {i}", f"guest {i}"), ("came across", f"host {i}", f"guest {i}")]
        rows += [("owns", "Ann Lee", f"thing {i}"), ("owns", "A. Lee", f"thing {i}")]
    for i in range(3):
        rows += [("met", "J. Roe", f"guest {i + 20}"), ("came across", "Jane Roe", f"guest {i + 20}")]
    rows += [("met", "J. Roe", "Ann Lee"), ("came across", "Jane Roe", "A. Lee")]
    a = spark.createDataFrame(rows, "rel string, arg1 string, arg2 string")
    of = lambda labels: {r["name"]: r["cluster"] for r in labels.collect()}
    with_, stats = fold(a, model="urn", threshold=2.5, min_count=1)
    with_, without = of(with_), of(fold(a, model="urn", threshold=2.5, min_count=1, mutual=False)[0])
    assert with_["met"] == with_["came across"] == without["met"] == without["came across"]
    assert with_["Ann Lee"] == with_["A. Lee"]
    assert with_["J. Roe"] == with_["Jane Roe"] and without["J. Roe"] != without["Jane Roe"]
    assert stats.rounds >= 2
    again, _ = fold(collapse(a, fold(a, model="urn", threshold=2.5, min_count=1)[0]), model="urn", threshold=2.5, min_count=1, max_rounds=1)
    assert again.count() > 0


def test_delta_equals_full(spark, small):
    of = lambda **o: {(r["kind"], r["name"]): r["cluster"] for r in fold(small, model="urn", threshold=2.2, min_count=1, **o)[0].collect()}
    assert of() == of(delta=True)
    turns = of(alternate=True)
    assert turns == of(alternate=True, delta=True) and len(set(turns.values())) < len(turns)
    assert set(of(linkage="union")) == set(of())


def test_function_filter(spark):
    """Similar names, one value each under a relation whose key is the second argument."""
    a = spark.createDataFrame([("is capital of", "Annapolis", "North Dale"), ("is capital of", "Brighton", "South Dale"), ("is capital of", "Annapolis", "N. Dale")], "rel string, arg1 string, arg2 string")
    pairs = spark.createDataFrame([("North Dale", "South Dale"), ("N. Dale", "North Dale"), ("East Dale", "North Dale")], "a string, b string")
    f = lambda kind, side: spark.createDataFrame([("is capital of", kind, side)], "rel string, kind string, key_side int")
    left = lambda kind, side: {tuple(r) for r in function_filter(pairs, a, f(kind, side)).select("a", "b").collect()}
    assert left("one_to_one", 2) == {("N. Dale", "North Dale"), ("East Dale", "North Dale")} == left("functional", 2)
    assert len(left("functional", 1)) == 3


def test_measures(spark):
    c = spark.createDataFrame([("object", n, k) for n, k in (("a1", "x"), ("a2", "x"), ("b1", "x"), ("b2", "y"), ("b3", "y"), ("c1", "z"))], "kind string, name string, cluster string")
    g = spark.createDataFrame([("object", n, e) for n, e in (("a1", 1), ("a2", 1), ("b1", 2), ("b2", 2), ("b3", 2), ("c1", 3))], "kind string, name string, entity_id long")
    m = metrics(c, g).first()
    assert (m["prec"], m["rec"]) == (0.8, 0.8)
    perfect = metrics(g.withColumn("cluster", F.col("entity_id").cast("string")), g).first()
    assert (perfect["prec"], perfect["rec"], perfect["f1"]) == (1, 1, 1)
    p = pairwise_scores(c, g).first()
    assert (p["tp"], p["predicted"], p["actual"]) == (2, 4, 4)
    assert chi_square_2x2(30, 20, 20, 30)[0] == 4.0 and chi_square_2x2(30, 20, 20, 30)[2] and not chi_square_2x2(26, 24, 24, 26)[2]
    assert abs(f1_gain(0.68, 0.57) - 0.193) < 1e-3
    scored = spark.createDataFrame([("object", "a1", "a2", 5.0), ("object", "a1", "b1", 3.0)], "kind string, a string, b string, s double")
    rows = {r["threshold"]: (r["pairs"], r["true_pairs"]) for r in threshold_sweep(scored, g, "s", [1, 4, 9]).collect()}
    assert rows == {1.0: (2, 1), 4.0: (1, 1), 9.0: (0, 0)}


def test_closure(spark):
    pairs = [("object", f"n{i}", f"n{i + 1}") for i in range(30) if i % 10]
    got = {r["name"]: r["cluster"] for r in connected_names(spark.createDataFrame(pairs, "kind string, a string, b string")).collect()}
    assert len(set(got.values())) == 3


def test_plans(spark, sf):
    from namefold import queries

    text = plan_text(queries.QUERIES["urn_posterior"](spark, sf))
    assert not {"CartesianProduct", "ArrowEvalPython", "BatchEvalPython", "FlatMapGroupsInPandas"} & set(re.findall(r"\w+", text))
    assert "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in text
    assert plan_text(object_features(spark.createDataFrame([("r", "a", "b")], "rel string, arg1 string, arg2 string"))).count("Exchange") == 2  # once in the tree, once in the details


def test_registered_runs_end_only_when_no_pair_is_left(spark, sf):
    """Sixteen names of one thing need more rounds of matching than three."""
    from namefold.queries.clusters import run_model

    rows = [("bought", f"name {i:02d}", f"thing {j}") for i in range(16) for j in range(12)]
    labels, stats = run_model(spark, sf, "urn", workload=lambda s, d: s.createDataFrame(rows, "rel string, arg1 string, arg2 string"), kinds=("object",), mutual=False, min_count=12)
    assert stats.merges[-1] == 0 and stats.rounds > 3
    assert labels.where("name like 'name %'").select("cluster").distinct().count() == 1


def test_chi_square_p(spark):
    rows = spark.createDataFrame([(0.0,), (0.5,), (3.841,), (20.0,)], "x double").select("x", chi_square_p(F.col("x")).alias("p")).collect()
    assert all(abs(r["p"] - math.erfc(math.sqrt(r["x"] / 2))) < 2e-7 for r in rows)


def test_picked_thresholds(spark):
    names = [(i // 2, n) for i, n in enumerate("abcdef")]
    pairs = [("m", "object", x, y, 3.0 if e == f else 1.0) for e, x in names for f, y in names if x < y]
    scored = spark.createDataFrame(pairs, "model string, kind string, a string, b string, score double")
    gold = spark.createDataFrame([("object", n, e) for e, n in names], "kind string, name string, entity_id long")
    sweep = model_sweep(scored, gold, {"m": [0.5, 2.0, 3.0, 4.0]})
    got = {r["threshold"]: (r["pairs"], r["true_pairs"], r["total"]) for r in sweep.collect()}
    assert got == {0.5: (15, 3, 3), 2.0: (3, 3, 3), 3.0: (3, 3, 3), 4.0: (0, 0, 3)}
    best = best_thresholds(sweep)
    assert [(r["threshold"], r["f1"]) for r in best.collect()] == [(3.0, 1.0)]
    assert at_thresholds(scored, gold, best).first()["true_pairs"] == 3


def test_replicate_keeps_copies_apart(spark):
    a = spark.createDataFrame([("r", "x", "y"), ("s", "x", "z")], "rel string, arg1 string, arg2 string")
    got = {tuple(r) for r in replicate(a, 2).collect()}
    assert got == {("r", "x~1", "y~1"), ("s", "x~1", "z~1"), ("r", "x~2", "y~2"), ("s", "x~2", "z~2")}


def test_urn_table_leaves_pairs_in_place(spark):
    """Few triples go to the pairs, whatever the size from which Spark broadcasts; many are joined by key with the same result."""
    pairs = spark.range(3000).selectExpr("id as pair", "id % 3 as k", "3 + id % 5 as n_a", "3 + id % 7 as n_b")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        few, many = urn_table(pairs), urn_table(pairs, small=0)
        plan = few._jdf.queryExecution().executedPlan().toString()
        assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan
        assert sorted(few.collect()) == sorted(many.collect()) and few.count() == 3000
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_cost_of_copies_without_moving_them(spark):
    from namefold.operators.features import all_features
    from namefold.operators.index import comparison_cost
    from namefold.operators.sweeps import replicated_cost
    from namefold.plans.choices import plan_text

    rows = [("r", f"a{i % 7}", f"b{i % 5}") for i in range(20)] + [("s", "a1", "b1"), ("s", "b1", "a1"), ("r", "a1", "a1"), ("s", "a1~1", "b1")]
    a = spark.createDataFrame(sorted(set(rows)), "rel string, arg1 string, arg2 string")
    cost = replicated_cost(a, (1, 3), cap=4)
    want = set()
    for f in (1, 3):
        more = replicate(a, f)
        want |= {(f, r["kind"], r["comparisons"], r["bound"], more.count()) for r in comparison_cost(all_features(more), more.count(), 4).collect()}
    assert {tuple(r) for r in cost.collect()} == want
    assert "copy#" not in "".join(line for line in plan_text(cost).splitlines() if "hashpartitioning" in line)


def test_token_runs_compare_all_that_share_and_go_on(spark, monkeypatch):
    from namefold.queries import clusters

    names = [f"alphabet{c}" for c in ",.;:!?)]}>*~"]
    rows = [("is", n, "common") for n in names] + [("is", n, f"{n} {i}") for n in names for i in range(24)] + [("is", f"rare {i}", "common") for i in range(60)]
    monkeypatch.setattr(clusters.W, "tokens", lambda s, d: s.createDataFrame(rows, "rel string, arg1 string, arg2 string"))
    got = {r["kind"]: r for r in clusters.QUERIES["fold_tokens_string"](spark, "").collect()}
    assert got["object"]["rec"] == 1.0 and got["object"]["prec"] == 1.0
