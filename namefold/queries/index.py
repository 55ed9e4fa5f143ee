"""Queries over features, index and candidate pairs of W1."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.operators.assertions import build_names, dedup_assertions
from namefold.operators.cluster import collapse
from namefold.operators.features import all_features, has_feature, nary_features, object_features, relation_features, share_feature
from namefold.operators.index import candidate_pairs, candidate_pairs_join, capped_share, comparison_cost, feature_index, feature_sizes, holder_counts, log_cap, shared_counts, shared_profile, sized_pairs
from namefold.queries.workloads import NAMES, STAR_SET
from namefold.sources import workloads as W


def star(spark, sf_dir) -> DataFrame:
    """W1 as a set."""
    return dedup_assertions(W.alias_star(spark, sf_dir), keep_count=False)


def star_collapsed(spark, sf_dir) -> DataFrame:
    """W1 after its relation names have merged: what the second round sees."""
    labels = spark.createDataFrame([("relation", r, "acquired") for r in ("bought", "purchased", "acquired")], "kind string, name string, cluster string")
    return collapse(W.alias_star(spark, sf_dir), labels)


def features(spark, sf_dir) -> DataFrame:
    return all_features(star(spark, sf_dir))


def flat(df: DataFrame) -> DataFrame:
    """Features with their two parts as columns."""
    return df.select(*[c for c in df.columns if c != "feature"], F.col("feature.x").alias("x"), F.col("feature.y").alias("y"))


def collapsed_object_pairs(spark, sf_dir, keep=None) -> DataFrame:
    """(kind, a, b, k, n_a, n_b) of objects that share a feature under the cap once the relation names have merged; ``keep``: see ``counted_pairs``."""
    f = object_features(star_collapsed(spark, sf_dir))
    return sized_pairs(f, keep=keep)


def _ternary(spark, sf_dir) -> DataFrame:
    items = W.table(spark, sf_dir, "orders").join(W.table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    args = F.array(F.format_string("customer %d", F.col("o_custkey")), F.format_string("part %d", F.col("l_partkey")), F.format_string("supplier %d", F.col("l_suppkey")))
    return items.select(F.lit("bought from").alias("rel"), args.alias("args")).distinct()


def _names(spark, sf_dir):
    return build_names(star(spark, sf_dir)).where("freq >= 25").select("kind", "name")


def _index(spark, sf_dir, **options):
    index = feature_index(features(spark, sf_dir), **options)
    return flat(index).select("kind", "x", "y", "n_holders", F.array_join("holders", "|").alias("holders"))


def _log_capped(spark, sf_dir):
    a = W.actors(spark, sf_dir)
    n = a.count()
    return capped_share(object_features(dedup_assertions(a)), log_cap(n)).withColumn("cap", F.lit(log_cap(n)))


def _profile(spark, sf_dir):
    few = spark.createDataFrame([("object", n) for n in ("Customer No 2", "Cust 2", "Customer#000000002", "Customer No 5", "Cust 5", "Customer No 11", "Cust 11")], "kind string, name string")
    return shared_profile(object_features(star_collapsed(spark, sf_dir)), few)


def _shared(spark, sf_dir):
    pairs = spark.createDataFrame([("relation", "acquired", "bought"), ("relation", "bought", "purchased"), ("object", "Cust 2", "Customer No 2")], "kind string, a string, b string")
    return share_feature(features(spark, sf_dir), pairs)


def _having(spark, sf_dir):
    wanted = spark.createDataFrame([("object", ("bought", "part 7")), ("object", ("acquired", "part 7"))], "kind string, feature struct<x:string,y:string>")
    return has_feature(features(spark, sf_dir), wanted)


QUERIES = {
    "object_properties": lambda s, d: flat(object_features(star(s, d))),
    "object_properties_positional": lambda s, d: flat(object_features(star(s, d), positional=True)).withColumn("x", F.regexp_replace("x", "\x01", "/")),
    "relation_instances": lambda s, d: flat(relation_features(star(s, d))),
    "ternary_features": lambda s, d: nary_features(_ternary(s, d)).withColumn("feature", F.regexp_replace("feature", "\x1f", "|")),
    "collapse_once": star_collapsed,
    "holder_counts": lambda s, d: flat(holder_counts(features(s, d))),
    "feature_index": _index,
    "feature_index_strict": lambda s, d: _index(s, d, cap=20, cap_inclusive=False),
    "capped_share": lambda s, d: capped_share(features(s, d), 20),
    "capped_share_actors": lambda s, d: capped_share(object_features(dedup_assertions(W.actors(s, d)))),
    "capped_share_tokens": lambda s, d: capped_share(object_features(dedup_assertions(W.tokens(s, d)))),
    "log_cap_actors": _log_capped,
    "candidate_pairs": lambda s, d: candidate_pairs(feature_index(features(s, d))),
    "candidate_pairs_join": lambda s, d: candidate_pairs_join(features(s, d)),
    "candidate_pairs_under_cap_15": lambda s, d: candidate_pairs(feature_index(features(s, d), 15)),
    "eligible_pairs": lambda s, d: candidate_pairs(feature_index(features(s, d)), _names(s, d)),
    "second_round_pairs": collapsed_object_pairs,
    "shared_counts_under_cap": lambda s, d: shared_counts(candidate_pairs(feature_index(features(s, d), 12)), features(s, d), "under_cap", 12),
    "shared_counts_all": lambda s, d: sized_pairs(features(s, d), 12).drop("n_a", "n_b"),
    "feature_sizes": lambda s, d: feature_sizes(features(s, d)),
    "comparison_cost": lambda s, d: comparison_cost(features(s, d), star(s, d).count()),
    "comparison_cost_plain": lambda s, d: comparison_cost(object_features(W.plain(s, d)), W.plain(s, d).count()),
    "has_feature": _having,
    "share_feature": _shared,
    "shared_profile": _profile,
}

#: SQL building blocks over a set of assertions.
def features_sql(assertions: str, kinds: str = "both") -> str:
    """(kind, name, x, y)."""
    objects = f"SELECT 'object' AS kind, arg1 AS name, rel AS x, arg2 AS y FROM ({assertions}) UNION SELECT 'object', arg2, rel, arg1 FROM ({assertions})"
    return objects if kinds == "object" else f"{objects} UNION SELECT 'relation', rel, arg1, arg2 FROM ({assertions})"


def pairs_sql(feats: str, cap: int, names: str | None = None) -> str:
    """(kind, a, b, k)."""
    low = f"SELECT kind, name, x, y FROM (SELECT *, count(*) OVER (PARTITION BY kind, x, y) AS n FROM ({feats})) WHERE n <= {cap}"
    if names:
        low = f"SELECT f.* FROM ({low}) f SEMI JOIN ({names}) m ON f.kind = m.kind AND f.name = m.name"
    return f"WITH low AS ({low}) SELECT l.kind, l.name AS a, r.name AS b, count(*) AS k FROM low l JOIN low r ON l.kind = r.kind AND l.x = r.x AND l.y = r.y AND l.name < r.name GROUP BY ALL"


FEATS = features_sql(STAR_SET)
COLLAPSED = f"SELECT DISTINCT 'acquired' AS rel, arg1, arg2 FROM ({STAR_SET})"
COLLAPSED_FEATS = features_sql(COLLAPSED, "object")
COUNTS = f"SELECT kind, x, y, count(*) AS n_holders FROM ({FEATS}) GROUP BY kind, x, y"
#: (kind, a, b, k, n_a, n_b) of ``collapsed_object_pairs``.
PAIRS = f"""WITH f AS ({COLLAPSED_FEATS}), n AS (SELECT name, count(*) AS n FROM f GROUP BY name),
c AS (SELECT x, y FROM f GROUP BY x, y HAVING count(*) <= 50), low AS (SELECT f.* FROM f JOIN c ON f.x = c.x AND f.y = c.y),
cand AS (SELECT DISTINCT l.name AS a, r.name AS b FROM low l JOIN low r ON l.x = r.x AND l.y = r.y AND l.name < r.name),
k AS (SELECT l.name AS a, r.name AS b, count(*) AS k FROM f l JOIN f r ON l.x = r.x AND l.y = r.y AND l.name < r.name GROUP BY ALL)
SELECT 'object' AS kind, a, b, k, na.n AS n_a, nb.n AS n_b FROM cand JOIN k USING (a, b) JOIN n na ON na.name = a JOIN n nb ON nb.name = b"""


def _index_sql(test: str) -> str:
    return f"SELECT kind, x, y, count(*) AS n_holders, CASE WHEN count(*) {test} THEN string_agg(name, '|' ORDER BY name) END AS holders FROM ({FEATS}) GROUP BY kind, x, y"


def _capped_sql(feats: str, cap: int) -> str:
    return f"SELECT kind, count(*) AS features, count(*) FILTER (n > {cap}) AS capped, count(*) FILTER (n > {cap}) / count(*) AS share FROM (SELECT kind, x, y, count(*) AS n FROM ({feats}) GROUP BY ALL) GROUP BY kind"


def _cost_sql(feats: str, assertions: str) -> str:
    return f"SELECT kind, sum(CASE WHEN n <= 50 THEN n * (n - 1) // 2 ELSE 0 END)::BIGINT AS comparisons, 24.5 * (SELECT count(*) FROM ({assertions})) * CASE kind WHEN 'object' THEN 2 ELSE 1 END AS bound FROM (SELECT kind, x, y, count(*) AS n FROM ({feats}) GROUP BY ALL) GROUP BY kind"


_TERNARY = "SELECT DISTINCT 'bought from' AS rel, printf('customer %d', o_custkey) AS a, printf('part %d', l_partkey) AS b, printf('supplier %d', l_suppkey) AS c FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
_FEW = "'Customer No 2', 'Cust 2', 'Customer#000000002', 'Customer No 5', 'Cust 5', 'Customer No 11', 'Cust 11'"
_UNDER12 = pairs_sql(FEATS, 12)
ORACLES = {
    "object_properties": features_sql(STAR_SET, "object"),
    "object_properties_positional": f"SELECT 'object' AS kind, arg1 AS name, rel || '/1' AS x, arg2 AS y FROM ({STAR_SET}) UNION SELECT 'object', arg2, rel || '/2', arg1 FROM ({STAR_SET})",
    "relation_instances": f"SELECT DISTINCT 'relation' AS kind, rel AS name, arg1 AS x, arg2 AS y FROM ({STAR_SET})",
    "ternary_features": f"WITH t AS ({_TERNARY}) SELECT 'object' AS kind, a AS name, rel || '|' || b || '|' || c AS feature FROM t UNION SELECT 'object', b, rel || '|' || a || '|' || c FROM t UNION SELECT 'object', c, rel || '|' || a || '|' || b FROM t UNION SELECT 'relation', rel, a || '|' || b || '|' || c FROM t",
    "collapse_once": COLLAPSED,
    "holder_counts": COUNTS,
    "feature_index": _index_sql("<= 50"),
    "feature_index_strict": _index_sql("< 20"),
    "capped_share": _capped_sql(FEATS, 20),
    "capped_share_actors": _capped_sql(features_sql(f"SELECT DISTINCT * FROM ({W.SQL['actors']})", "object"), 50),
    "log_cap_actors": f"WITH k AS (SELECT greatest(50, floor(50 * ln(greatest(count(*), 2)) / ln(1000000)))::INT AS cap FROM ({W.SQL['actors']})), f AS (SELECT kind, x, y, count(*) AS n FROM ({features_sql('SELECT DISTINCT * FROM (' + W.SQL['actors'] + ')', 'object')}) GROUP BY ALL) SELECT kind, count(*) AS features, count(*) FILTER (n > cap) AS capped, count(*) FILTER (n > cap) / count(*) AS share, cap FROM f, k GROUP BY kind, cap",
    "capped_share_tokens": _capped_sql(features_sql(f"SELECT DISTINCT * FROM ({W.SQL['tokens']})", "object"), 50),
    "candidate_pairs": pairs_sql(FEATS, 50),
    "candidate_pairs_join": pairs_sql(FEATS, 50),
    "candidate_pairs_under_cap_15": pairs_sql(FEATS, 15),
    "eligible_pairs": pairs_sql(FEATS, 50, f"SELECT kind, name FROM ({NAMES}) WHERE freq >= 25"),
    "second_round_pairs": PAIRS,
    "shared_counts_under_cap": _UNDER12,
    "shared_counts_all": f"WITH f AS ({FEATS}), p AS ({_UNDER12}) SELECT p.kind, p.a, p.b, count(*) AS k FROM p JOIN f l ON l.kind = p.kind AND l.name = p.a JOIN f r ON r.kind = p.kind AND r.name = p.b AND l.x = r.x AND l.y = r.y GROUP BY ALL",
    "feature_sizes": f"SELECT kind, name, count(*) AS n FROM ({FEATS}) GROUP BY kind, name",
    "comparison_cost": _cost_sql(FEATS, STAR_SET),
    "comparison_cost_plain": _cost_sql(features_sql(W.SQL["plain"], "object"), W.SQL["plain"]),
    "has_feature": f"SELECT DISTINCT kind, name FROM ({FEATS}) WHERE kind = 'object' AND y = 'part 7' AND x IN ('bought', 'acquired')",
    "share_feature": f"WITH f AS ({FEATS}) SELECT DISTINCT l.kind, l.name AS a, r.name AS b FROM f l JOIN f r ON l.kind = r.kind AND l.x = r.x AND l.y = r.y WHERE (l.name, r.name) IN (('acquired', 'bought'), ('bought', 'purchased'), ('Cust 2', 'Customer No 2'))",
    "shared_profile": f"WITH f AS (SELECT * FROM ({COLLAPSED_FEATS}) WHERE name IN ({_FEW})) SELECT 'object' AS kind, l.name AS a, r.name AS b, count(*) AS k FROM f l JOIN f r ON l.x = r.x AND l.y = r.y AND l.name < r.name GROUP BY ALL",
}
