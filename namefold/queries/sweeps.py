"""Queries over parameters: thresholds picked on development entities, floors, smoothing, weights, known errors, more data."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.functions.urn import URN_THRESHOLD, UrnReach
from namefold.operators.assertions import build_names, dedup_assertions
from namefold.operators.cluster import initial_clusters, relabel
from namefold.operators.cosine import cosine_pairs
from namefold.operators.evaluate import development_split, error_report
from namefold.operators.features import object_features
from namefold.operators.index import sized_pairs
from namefold.operators.matching import greedy_matching
from namefold.operators.score import score_joint, score_strings, score_urn
from namefold.operators.sweeps import at_thresholds, best_thresholds, frequency_floors, model_sweep, neighbour_tests, replicate, replicated_cost, smoothing_sweep, weighted_counts
from namefold.plans.lineage import materialize
from namefold.queries.clusters import _GREEDY
from namefold.queries.index import PAIRS, collapsed_object_pairs, features_sql, star, star_collapsed
from namefold.queries.models import _LO, _J, _TOKENS, _URN_ALL, _cosine_sql, urn_sql
from namefold.queries.workloads import GOLD, NAMES, STAR, STAR_SET
from namefold.sources import workloads as W

#: Bars that each model is tried at: cosines, and natural logs of ratios.
BARS = {
    "cosine": [0.02, 0.05, 0.1, 0.15, 0.2, 0.25, 0.3, 0.4, 0.5, 0.6],
    "string": [-2.0, -1.0, 0.0, 0.5, 1.0, 1.25, 1.5, 1.6],
    "urn": [-1.0, 0.0, 0.5, 1.0, 1.25, 1.5, 1.75, 2.0, 2.5, 3.0],
    "joint": [-1.0, 0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0, 3.5, 4.0],
}
ORDER = ["cosine", "string", "urn", "joint"]
SETTINGS = [(10, 5), (20, 2.5), (20, 5), (20, 10), (40, 5)]
FLOORS = [1, 5, 10, 25]
RATIOS = [1, 2, 3, 4, 5, 6, 8]


def _gold(spark, sf_dir) -> DataFrame:
    return W.customer_gold(spark, sf_dir).where("kind = 'object'")


def _held_out(gold: DataFrame) -> DataFrame:
    return gold.join(development_split(gold).select("entity_id").distinct(), "entity_id", "left_anti")


def all_scores(spark, sf_dir) -> DataFrame:
    """(model, kind, a, b, score) of all candidate pairs under each model."""
    pairs = score_joint(score_strings(score_urn(collapsed_object_pairs(spark, sf_dir), memo=True)), "bayes_factor")
    each = F.explode(F.array(*[F.struct(F.lit(m).alias("model"), F.round(f"{m}_ratio", 6).alias("score")) for m in ORDER[1:]]))
    cosine = cosine_pairs(object_features(star_collapsed(spark, sf_dir))).select(F.lit("cosine").alias("model"), "kind", "a", "b", F.round("cosine", 6).alias("score"))
    return materialize(pairs.select("kind", "a", "b", each.alias("m")).select("m.model", "kind", "a", "b", "m.score").unionByName(cosine))


def _shown(df: DataFrame, *keys: str) -> DataFrame:
    return df.select(*keys, "pairs", "true_pairs", "total", *[F.round(c, 6).alias(c) for c in ("prec", "rec", "f1")])


def _measured(spark, sf_dir) -> DataFrame:
    """Every model on the held-out entities at the threshold that was best on the development entities."""
    scored, gold = all_scores(spark, sf_dir), _gold(spark, sf_dir)
    picked = materialize(best_thresholds(model_sweep(scored, development_split(gold), BARS)))
    return materialize(at_thresholds(scored, _held_out(gold), picked))


def _picked(spark, sf_dir) -> DataFrame:
    picked = best_thresholds(model_sweep(all_scores(spark, sf_dir), development_split(_gold(spark, sf_dir)), BARS))
    return picked.withColumn("f1", F.round("f1", 6))


def _tests(spark, sf_dir) -> DataFrame:
    tests = neighbour_tests(_measured(spark, sf_dir), ORDER)
    return tests.select("model", "against", *[F.round(c, 4).alias(c) for c in ("chi_prec", "p_prec", "chi_rec", "p_rec", "f1_gain")])


def _smoothing(spark, sf_dir) -> DataFrame:
    scored = score_strings(score_urn(collapsed_object_pairs(spark, sf_dir), memo=True)).select("kind", "a", "b", "sim", "p_urn", "prior")
    return _shown(smoothing_sweep(scored, _gold(spark, sf_dir), SETTINGS, 2.0), "alpha", "beta")


def _floors(spark, sf_dir) -> DataFrame:
    scored = score_urn(collapsed_object_pairs(spark, sf_dir), memo=True).select("kind", "a", "b", F.round(F.exp("urn_ratio"), 6).alias("score"))
    return _shown(frequency_floors(scored, build_names(star(spark, sf_dir)), _gold(spark, sf_dir), FLOORS, URN_THRESHOLD), "floor", "names", "compared")


def _weights(spark, sf_dir) -> DataFrame:
    """The urn model over plain counts and over counts weighted by idf."""
    f = object_features(star_collapsed(spark, sf_dir))
    given = {"count": collapsed_object_pairs(spark, sf_dir), "idf": weighted_counts(f)}
    scored = [score_urn(p, memo=True).select(F.lit(w).alias("model"), "kind", "a", "b", F.round(F.exp("urn_ratio"), 6).alias("score")) for w, p in given.items()]
    swept = model_sweep(reduce(DataFrame.unionByName, scored), _gold(spark, sf_dir), {w: RATIOS for w in given})
    return _shown(swept.withColumnRenamed("model", "weight"), "weight", "threshold")


def _flawed_pairs(spark, sf_dir, keep=None) -> DataFrame:
    f = object_features(W.flawed_star(spark, sf_dir).select(F.lit("acquired").alias("rel"), "arg1", "arg2").distinct())
    return sized_pairs(f, keep=keep)


def _errors(spark, sf_dir) -> DataFrame:
    """What is wrong after one round at ratio 5, where some customers share a name and some parts were read as two."""
    pairs = materialize(_flawed_pairs(spark, sf_dir, UrnReach(math.log(5.0))))
    edges = score_urn(pairs, memo=True).select("kind", F.col("a").alias("c1"), F.col("b").alias("c2"), F.col("urn_ratio").alias("log_ratio"))
    gold = W.flawed_gold(spark, sf_dir)
    merges = greedy_matching(edges, math.log(5.0))
    clusters = relabel(initial_clusters(gold.select("kind", "name").distinct()), merges)
    return error_report(clusters, gold, W.split_parts(spark, sf_dir))


QUERIES = {
    "model_sweep": lambda s, d: _shown(model_sweep(all_scores(s, d), development_split(_gold(s, d)), BARS), "model", "threshold"),
    "picked_thresholds": _picked,
    "held_out_models": lambda s, d: _shown(_measured(s, d), "model", "threshold"),
    "neighbour_significance": _tests,
    "smoothing_sweep": _smoothing,
    "frequency_floors": _floors,
    "urn_idf_pairs": lambda s, d: weighted_counts(object_features(star_collapsed(s, d))),
    "weights_sweep": _weights,
    "assertions_flawed": W.flawed_star,
    "error_classes": _errors,
    "assertions_replicated": lambda s, d: replicate(dedup_assertions(W.alias_star(s, d), keep_count=False), 3),
    "replicated_cost": lambda s, d: replicated_cost(materialize(star(s, d))),
}

_DEV, _TEST = "entity_id % 10 < 3", "entity_id % 10 >= 3"


def _gold_sql(where: str = "true") -> str:
    return f"SELECT * FROM ({GOLD}) WHERE kind = 'object' AND {where}"


def _rates_sql(counted: str, keys: str, where: str = "true") -> str:
    """(keys, pairs, true_pairs, total, prec, rec, f1) unrounded."""
    return f"""SELECT {keys}, pairs, true_pairs, total, true_pairs / nullif(pairs, 0) AS prec, true_pairs / total AS rec, CASE WHEN true_pairs > 0 THEN 2 * (true_pairs / pairs) * (true_pairs / total) / (true_pairs / pairs + true_pairs / total) ELSE 0 END AS f1
FROM ({counted}) CROSS JOIN (SELECT (sum(n * (n - 1)) // 2)::BIGINT AS total FROM (SELECT count(*) AS n FROM ({_gold_sql(where)}) GROUP BY entity_id))"""


def _shown_sql(body: str) -> str:
    return f"SELECT * REPLACE (round(prec, 6) AS prec, round(rec, 6) AS rec, round(f1, 6) AS f1) FROM ({body})"


def _judged_sql(scored: str, where: str = "true") -> str:
    return f"SELECT p.*, ga.entity_id = gb.entity_id AS same FROM ({scored}) p JOIN ({_gold_sql(where)}) ga ON ga.name = p.a JOIN ({_gold_sql(where)}) gb ON gb.name = p.b"


_COUNT = "count(j.a) AS pairs, count(*) FILTER (j.same) AS true_pairs"
_ALL_MODELS = f"""SELECT 'cosine' AS model, a, b, cosine AS score FROM ({_cosine_sql('1.0 / h')}) UNION ALL SELECT unnest(['string', 'urn', 'joint']), a, b, unnest([round(s, 6), round(u, 6), round(s + u, 6)])
FROM (SELECT a, b, {_LO('p_string')} AS s, {_LO('p_urn')} - {_LO('prior')} AS u FROM ({_J}))"""


def _model_sweep_sql(scored: str, bars: dict[str, list[float]], where: str) -> str:
    rows = ", ".join(f"('{m}', {float(x)}::DOUBLE)" for m, b in bars.items() for x in b)
    return _rates_sql(f"SELECT t.model, threshold, {_COUNT} FROM (VALUES {rows}) t(model, threshold) LEFT JOIN ({_judged_sql(scored, where)}) j ON j.model = t.model AND j.score >= t.threshold GROUP BY ALL", "model, threshold", where)


_DEV_SWEEP = _model_sweep_sql("FROM scores", BARS, _DEV)
_PICK = f"SELECT model, threshold, f1 FROM (SELECT *, row_number() OVER (PARTITION BY model ORDER BY round(f1, 9) DESC, threshold DESC) AS r FROM ({_DEV_SWEEP})) WHERE r = 1"
_HELD = _rates_sql(f"SELECT t.model, threshold, {_COUNT} FROM ({_PICK}) t LEFT JOIN ({_judged_sql('FROM scores', _TEST)}) j ON j.model = t.model AND j.score >= t.threshold GROUP BY ALL", "model, threshold", _TEST)
_WITH = f"WITH scores AS MATERIALIZED ({_ALL_MODELS})"
_CHI = "coalesce(({a} + {b} + {c} + {d})::DOUBLE * power({a}::DOUBLE * {d} - {b}::DOUBLE * {c}, 2) / nullif(({a} + {b})::DOUBLE * ({c} + {d}) * ({a} + {c}) * ({b} + {d}), 0), 0)"
_P = "(1 / (1 + 0.3275911 * sqrt({x} / 2)))"
_ERFC = "(((((1.061405429 * t - 1.453152027) * t + 1.421413741) * t - 0.284496736) * t + 0.254829592) * t)"


def _p_sql(x: str) -> str:
    return f"{_ERFC.replace('* t', '* ' + _P.format(x=x))} * exp(-{x} / 2)"


_SETS = ", ".join(f"({float(x)}::DOUBLE, {float(y)}::DOUBLE)" for x, y in SETTINGS)
_URN_SCORES = f"SELECT a, b, round(urn_ratio, 6) AS score FROM ({_URN_ALL})"
_SMOOTH = "(alpha * sim + 1) / (alpha + beta)"
_CFEATS = features_sql(f"SELECT DISTINCT 'acquired' AS rel, arg1, arg2 FROM ({STAR_SET})", "object")
_IDF = f"""WITH f AS ({_CFEATS}), c AS (SELECT x, y, count(*) AS h FROM f GROUP BY x, y), m AS (SELECT count(DISTINCT name) AS m FROM f), g AS (SELECT f.*, h, ln(m / h) AS w FROM f JOIN c ON f.x = c.x AND f.y = c.y CROSS JOIN m),
v AS MATERIALIZED (SELECT name, x, y, h, w / (SELECT avg(w) FROM g) AS w FROM g), n AS (SELECT name, greatest(1, round(round(sum(w), 6)))::BIGINT AS n FROM v GROUP BY name),
k AS (SELECT l.name AS a, r.name AS b, sum(l.w) AS k, min(l.h) AS least FROM v l JOIN v r ON l.x = r.x AND l.y = r.y AND l.name < r.name GROUP BY ALL)
SELECT 'object' AS kind, a, b, least(round(round(k, 6))::BIGINT, na.n, nb.n) AS k, na.n AS n_a, nb.n AS n_b FROM k JOIN n na ON na.name = a JOIN n nb ON nb.name = b WHERE least <= 50"""
_RATIO = "p_urn / (1 - p_urn) * (50.0 * least(n_a, n_b) - 1)"
_BOTH_WEIGHTS = f"SELECT 'count' AS model, a, b, score FROM ({_URN_SCORES}) UNION ALL SELECT 'idf', a, b, round({_RATIO}, 6) FROM ({urn_sql(_IDF)})"
_FLAWED = W.SQL_FLAWED
_BAD_GOLD = f"""SELECT * FROM ({_gold_sql()}) WHERE NOT regexp_matches(name, '^Cust [0-9]+$') UNION SELECT kind, CASE WHEN entity_id % 25 = 1 THEN printf('Cust %d', entity_id - 1) ELSE name END, entity_id FROM ({_gold_sql()}) WHERE regexp_matches(name, '^Cust [0-9]+$')
UNION SELECT 'object', printf('part %d %s', p_partkey, half), -2 * p_partkey - (half = 'right')::INT FROM part CROSS JOIN (SELECT unnest(['left', 'right']) AS half) WHERE p_partkey % 25 = 2"""
_COPIES = "SELECT rel, arg1 || '~' || i AS arg1, arg2 || '~' || i AS arg2, f FROM (SELECT DISTINCT rel, arg1, arg2 FROM ({star})) CROSS JOIN (SELECT unnest([{factors}]) AS f) CROSS JOIN LATERAL (SELECT unnest(range(1, f + 1)) AS i)"
_MORE = _COPIES.format(star=STAR, factors="1, 2, 4")
#: SQL of ``error_classes``; its scan edge by edge is too slow for whole tables, so tests run it on the smallest ones.
ERROR_CLASSES = f"""WITH g AS MATERIALIZED ({_BAD_GOLD}), e AS MATERIALIZED ({_GREEDY.replace(STAR, _FLAWED)}), c AS MATERIALIZED (SELECT g.name, g.entity_id, coalesce(e.c1, g.name) AS cluster FROM g LEFT JOIN e ON e.c2 = g.name),
m AS (SELECT name, count(DISTINCT entity_id) AS meanings FROM g GROUP BY name), h AS (SELECT entity_id, count(DISTINCT cluster) AS homes FROM c GROUP BY entity_id),
p AS (SELECT cluster, count(DISTINCT name) AS n, count(DISTINCT entity_id) AS e, max(meanings) AS meanings, min(homes) AS homes, bool_and(entity_id < 0) AS halves FROM c JOIN m USING (name) JOIN h USING (entity_id) GROUP BY cluster)
SELECT 'object' AS kind, CASE WHEN meanings > 1 AND e > 1 THEN 'homonym' WHEN e = 1 THEN 'pure' WHEN halves THEN 'extraction' WHEN homes > 1 THEN 'split' ELSE 'mixed' END AS class, count(*) AS clusters, sum(n)::BIGINT AS names FROM p WHERE n > 1 GROUP BY ALL"""

ORACLES = {
    "model_sweep": f"{_WITH} {_shown_sql(_DEV_SWEEP)}",
    "picked_thresholds": f"{_WITH} SELECT * REPLACE (round(f1, 6) AS f1) FROM ({_PICK})",
    "held_out_models": f"{_WITH} {_shown_sql(_HELD)}",
    "neighbour_significance": f"""{_WITH}, h AS MATERIALIZED (SELECT *, list_position({ORDER}, model) AS at FROM ({_HELD})),
c AS (SELECT x.model, y.model AS against, {_CHI.format(a='x.true_pairs', b='(x.pairs - x.true_pairs)', c='y.true_pairs', d='(y.pairs - y.true_pairs)')} AS cp, {_CHI.format(a='x.true_pairs', b='(x.total - x.true_pairs)', c='y.true_pairs', d='(y.total - y.true_pairs)')} AS cr, x.f1 / nullif(y.f1, 0) - 1 AS gain FROM h x JOIN h y ON x.at = y.at + 1)
SELECT model, against, round(cp, 4) AS chi_prec, round({_p_sql('cp')}, 4) AS p_prec, round(cr, 4) AS chi_rec, round({_p_sql('cr')}, 4) AS p_rec, round(gain, 4) AS f1_gain FROM c""",
    "smoothing_sweep": _shown_sql(_rates_sql(f"SELECT alpha, beta, count(*) FILTER (hit) AS pairs, count(*) FILTER (hit AND same) AS true_pairs FROM (SELECT alpha, beta, same, round({_LO(_SMOOTH)} + {_LO('p_urn')} - {_LO('prior')}, 6) >= 2.0 AS hit FROM (VALUES {_SETS}) t(alpha, beta) CROSS JOIN ({_judged_sql(f'SELECT *, {_TOKENS} AS sim FROM ({_URN_ALL})')})) GROUP BY ALL", "alpha, beta")),
    "frequency_floors": _shown_sql(_rates_sql(f"""SELECT floor, names, coalesce(compared, 0) AS compared, coalesce(pairs, 0) AS pairs, coalesce(true_pairs, 0) AS true_pairs FROM (SELECT unnest({FLOORS}) AS floor)
JOIN LATERAL (SELECT count(*) AS names FROM ({NAMES}) n SEMI JOIN ({_gold_sql()}) g ON g.name = n.name WHERE n.kind = 'object' AND freq >= floor) ON true
LEFT JOIN (SELECT f AS floor, count(*) AS compared, count(*) FILTER (score >= 3) AS pairs, count(*) FILTER (score >= 3 AND same) AS true_pairs FROM ({_judged_sql(_URN_SCORES)}) j JOIN ({NAMES}) x ON x.kind = 'object' AND x.name = j.a JOIN ({NAMES}) y ON y.kind = 'object' AND y.name = j.b JOIN (SELECT unnest({FLOORS}) AS f) ON least(x.freq, y.freq) >= f GROUP BY f) USING (floor)""", "floor, names, compared")),
    "urn_idf_pairs": _IDF,
    "weights_sweep": f"WITH scores AS MATERIALIZED ({_BOTH_WEIGHTS}) SELECT model AS weight, * EXCLUDE (model) FROM ({_shown_sql(_model_sweep_sql('FROM scores', {'count': RATIOS, 'idf': RATIOS}, 'true'))})",
    "assertions_flawed": _FLAWED,
    "assertions_replicated": f"SELECT rel, arg1, arg2 FROM ({_COPIES.format(star=STAR, factors='3')})",
    "replicated_cost": f"""WITH a AS MATERIALIZED ({_MORE}), t AS (SELECT f, 'object' AS kind, arg1 AS name, rel AS x, arg2 AS y FROM a UNION SELECT f, 'object', arg2, rel, arg1 FROM a UNION SELECT f, 'relation', rel, arg1, arg2 FROM a), s AS (SELECT f, count(*) AS m FROM a GROUP BY f)
SELECT f::INT AS factor, kind, sum(CASE WHEN n <= 50 THEN n * (n - 1) // 2 ELSE 0 END)::BIGINT AS comparisons, 24.5 * any_value(m) * CASE kind WHEN 'object' THEN 2 ELSE 1 END AS bound, any_value(m) AS assertions FROM (SELECT f, kind, x, y, count(*) AS n FROM t GROUP BY ALL) JOIN s USING (f) GROUP BY f, kind""",
}
