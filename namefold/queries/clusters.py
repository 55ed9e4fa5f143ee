"""Queries that cluster: one round, whole runs of all models and variants, experiments and measures on them."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.functions.urn import UrnReach
from namefold.operators.assertions import build_names, dedup_assertions
from namefold.operators.blocking import canopy_pairs, token_overlap
from namefold.operators.cluster import canonical_names, cluster_table, collapse, connected_names, fold
from namefold.operators.evaluate import chi_square, error_report, metrics, pairwise_scores, precision, recall, restricted_recall
from namefold.operators.filters import cluster_coordination_filter, cluster_function_filter
from namefold.operators.matching import greedy_matching, greedy_matching_local
from namefold.operators.score import score_urn
from namefold.plans.lineage import materialize
from namefold.queries.index import collapsed_object_pairs
from namefold.queries.models import _URN_ALL, _near_sql
from namefold.queries.workloads import GOLD, NAMES, STAR_SET, TOP
from namefold.sources import workloads as W

#: Ratios at which each model merges on W1 and W1r, set by hand.
THRESHOLDS = {"urn": {"object": 5.5, "relation": 3.0}, "string": {"object": 3.0, "relation": 3.0}, "joint": {"object": 8.0, "relation": 3.0}, "cosine": {"object": 0.3, "relation": 0.05}}


def _edges(spark, sf_dir) -> DataFrame:
    """Pairs of collapsed W1 by the urn model; those that can't reach ratio 5, at which all rounds here merge, end where they are counted."""
    pairs = materialize(collapsed_object_pairs(spark, sf_dir, UrnReach(math.log(5.0))))
    return score_urn(pairs, memo=True).select("kind", F.col("a").alias("c1"), F.col("b").alias("c2"), F.col("urn_ratio").alias("log_ratio"))


def _round_of(spark, sf_dir) -> DataFrame:
    """The first round on collapsed W1 at ratio 5."""
    return greedy_matching(_edges(spark, sf_dir), math.log(5.0)).select("c1", "c2", F.round(F.exp("log_ratio"), 6).alias("ratio"))


def _parallel(spark, sf_dir) -> DataFrame:
    """The same round by dominant edges alone, in parallel down to the last hundred edges."""
    return greedy_matching(_edges(spark, sf_dir), math.log(5.0), local_edges=100).select("c1", "c2", F.round(F.exp("log_ratio"), 6).alias("ratio"))


def _local(spark, sf_dir) -> DataFrame:
    edges = _edges(spark, sf_dir).withColumn("log_ratio", F.round("log_ratio", 9)).where(F.col("log_ratio") >= math.log(5.0))
    return greedy_matching_local(edges).select("c1", "c2", F.round(F.exp("log_ratio"), 6).alias("ratio"))


def _matched_clusters(spark, sf_dir) -> DataFrame:
    """Clusters of that round, with all other names alone."""
    m = greedy_matching(_edges(spark, sf_dir), math.log(5.0)).select("c1", "c2")
    names = W.customer_gold(spark, sf_dir).where("kind = 'object'").select("kind", "name")
    return names.join(m.select(F.col("c2").alias("name"), F.col("c1").alias("cluster")), "name", "left").select("kind", "name", F.coalesce("cluster", "name").alias("cluster"))


def _objects_gold(spark, sf_dir):
    return W.customer_gold(spark, sf_dir).where("kind = 'object'")


#: Rounds of the registered runs over objects. They had not settled by then, and the tables say how many merges were open;
#: fold() itself goes on until none is, as rounds_to_fixpoint does.
ROUNDS = 3

_runs: dict[tuple, tuple] = {}


def run_model(spark, sf_dir, model: str, workload=W.alias_star, **options) -> tuple[DataFrame, object]:
    """A run of one model on a workload with its registered thresholds."""
    return fold(workload(spark, sf_dir), model=model, threshold=THRESHOLDS[model], **({"min_count": 10, "mode": "bayes_factor"} | options))


def _run_once(spark, sf_dir, model: str, **options) -> tuple[DataFrame, object]:
    """``run_model`` on W1 for ROUNDS rounds; tables and queries of a session share what is still on disk."""
    key = (spark.sparkContext.applicationId, sf_dir, model, repr(sorted(options.items())))
    if key in _runs:
        labels, stats = _runs[key]
        try:
            labels.limit(1).collect()
            return labels, stats
        except Exception:  # noqa: BLE001  # its files are gone: run it again
            _runs.pop(key)
    _runs[key] = run_model(spark, sf_dir, model, **({"max_rounds": ROUNDS} | options))
    return _runs[key]


def _clusters(spark, sf_dir, model: str, **options) -> DataFrame:
    labels, _ = _run_once(spark, sf_dir, model, **options)
    return cluster_table(labels).select("kind", "cluster", F.array_join("names", " | ").alias("names"))


def _report(spark, sf_dir, runs: dict[str, dict]) -> DataFrame:
    """(model, kind, prec, rec, f1, rounds, open_merges) of several runs on W1."""
    out = None
    for name, o in runs.items():
        o = dict(o)
        labels, stats = _run_once(spark, sf_dir, o.pop("model"), **o)
        m = metrics(labels, W.customer_gold(spark, sf_dir)).select(F.lit(name).alias("model"), "kind", *[F.round(c, 4).alias(c) for c in ("prec", "rec", "f1")], F.lit(stats.rounds).alias("rounds"), F.lit(stats.open_merges).alias("open_merges"))
        out = m if out is None else out.unionByName(m)
    return out


def _filters(spark, sf_dir) -> DataFrame:
    """(filters, kind, prec, rec, f1, open_merges): no filter, functions, coordination, both, on geography with purchases."""
    functions = spark.createDataFrame([("is located in", "functional", 1)], "rel string, kind string, key_side int")
    corpus = coordination_corpus(spark, sf_dir)
    ff, cf = cluster_function_filter(functions), cluster_coordination_filter(corpus, 1e-4, longest=7)
    out = None
    for name, veto in (("none", ()), ("function", (ff,)), ("coordination", (cf,)), ("both", (ff, cf))):
        labels, stats = fold(W.geography(spark, sf_dir), model="joint", threshold=THRESHOLDS["joint"], mode="bayes_factor", min_count=25, filters=veto, max_rounds=ROUNDS)
        m = metrics(labels, W.customer_gold(spark, sf_dir).where("kind = 'object'")).select(F.lit(name).alias("filters"), "kind", *[F.round(c, 4).alias(c) for c in ("prec", "rec", "f1")], F.lit(stats.open_merges).alias("open_merges"))
        out = m if out is None else out.unionByName(m)
    return out


def coordination_corpus(spark, sf_dir, every: int = 3) -> DataFrame:
    """(doc_id, text): sentences that name neighbouring customers together, as lists do; never two names of one customer."""
    names = W.customer_gold(spark, sf_dir).where("kind = 'object'")
    one = names.select(F.col("entity_id").alias("e"), F.col("name").alias("x"))
    two = names.select((F.col("entity_id") - 1).alias("e"), F.col("name").alias("y"))
    both = one.join(two, "e").where(F.col("e") % every != 0)
    return both.select(F.xxhash64("x", "y").alias("doc_id"), F.concat_ws(" ", F.lit("orders came from"), F.concat_ws(" and ", "x", "y")).alias("text"))


def _significance(spark, sf_dir) -> DataFrame:
    """(kind, statistic): right and wrong names of the urn run against the cosine run."""
    a, b = (metrics(_run_once(spark, sf_dir, m, mutual=False, kinds=("object",))[0], _objects_gold(spark, sf_dir)).select("kind", F.col("n_found").alias(f"f_{m}"), F.col("n_gold").alias(f"g_{m}")) for m in ("urn", "cosine"))
    j = a.join(b, "kind")
    return j.select("kind", F.round(chi_square(F.col("f_urn"), F.col("g_urn") - F.col("f_urn"), F.col("f_cosine"), F.col("g_cosine") - F.col("f_cosine")), 4).alias("statistic"))


def _chi(spark, sf_dir):
    """Of each user: clicks and purchases of a value of 50 or more and of less, and whether the shares differ."""
    big, of = F.col("value") >= 50, lambda kind: F.col("event_type") == kind
    cells = {"a": of("click") & big, "b": of("click") & ~big, "c": of("purchase") & big, "d": of("purchase") & ~big}
    rows = W.table(spark, sf_dir, "events").groupBy("user_id").agg(*[F.count_if(x).alias(c) for c, x in cells.items()])
    rows = rows.where("a + b > 0 and c + d > 0 and a + c > 0 and b + d > 0")
    return rows.withColumn("statistic", F.round(chi_square(F.col("a"), F.col("b"), F.col("c"), F.col("d")), 6))


def _tokens_fold(spark, sf_dir, model):
    """Runs on natural text (W3), relations and objects by string evidence first, until no pair that shares a feature, rare or common, is left."""
    a = W.tokens(spark, sf_dir)
    labels, _ = fold(a, model=model, threshold=1.7, cap=None, min_count=25, mode="bayes_factor")
    gold = W.token_gold(dedup_assertions(a))
    return metrics(labels, gold).select("kind", *[F.round(c, 4).alias(c) for c in ("prec", "rec", "f1")])


def _relation_fold(spark, sf_dir):
    """W1r: relations of many groups, by each model, until nothing merges."""
    out = None
    for model, bar in (("string", 2.5), ("urn", 3.0), ("joint", 6.0), ("cosine", 0.05)):
        labels, stats = fold(W.alias_star_relations(spark, sf_dir), model=model, threshold={"relation": bar}, min_count=25, kinds=("relation",), mode="bayes_factor")
        m = metrics(labels, W.relation_gold(spark, sf_dir)).select(F.lit(model).alias("model"), "kind", *[F.round(c, 4).alias(c) for c in ("prec", "rec", "f1")], F.lit(stats.rounds).alias("rounds"), F.lit(stats.open_merges).alias("open_merges"))
        out = m if out is None else out.unionByName(m)
    return out


QUERIES = {
    "greedy_round": _round_of,
    "greedy_round_parallel": _parallel,
    "greedy_round_local": _local,
    "precision_recall": lambda s, d: metrics(_matched_clusters(s, d), _objects_gold(s, d)).select("kind", "n_correct", "n_total", "n_found", "n_gold", F.round("prec", 6).alias("prec"), F.round("rec", 6).alias("rec"), F.round("f1", 6).alias("f1")),
    "precision": lambda s, d: precision(_matched_clusters(s, d), _objects_gold(s, d)),
    "recall": lambda s, d: recall(_matched_clusters(s, d), _objects_gold(s, d)),
    "top200_recall": lambda s, d: restricted_recall(_matched_clusters(s, d), _objects_gold(s, d), build_names(dedup_assertions(W.alias_star(s, d)))),
    "pairwise_scores": lambda s, d: pairwise_scores(_matched_clusters(s, d), _objects_gold(s, d)),
    "error_report": lambda s, d: error_report(_matched_clusters(s, d), _objects_gold(s, d)),
    "canonical_names": lambda s, d: canonical_names(_matched_clusters(s, d), build_names(dedup_assertions(W.alias_star(s, d)))),
    "cluster_table": lambda s, d: cluster_table(_matched_clusters(s, d)).select("kind", "cluster", F.array_join("names", "|").alias("names")),
    "collapse_objects": lambda s, d: collapse(dedup_assertions(W.alias_star(s, d)), _matched_clusters(s, d)),
    "connected_names": lambda s, d: connected_names(token_overlap(_objects_gold(s, d).select("name")).select(F.lit("object").alias("kind"), "a", "b")),
    "connected_pairs": lambda s, d: connected_names(_edges(s, d).where(F.col("log_ratio") >= math.log(5.0)).select("kind", F.col("c1").alias("a"), F.col("c2").alias("b"))),
    "canopies": lambda s, d: canopy_pairs(_objects_gold(s, d).select("name")),
    "chi_square": _chi,
    "fold_joint": lambda s, d: _clusters(s, d, "joint"),
    "fold_urn": lambda s, d: _clusters(s, d, "urn", mutual=False),
    "fold_string": lambda s, d: _clusters(s, d, "string", mutual=False),
    "fold_cosine": lambda s, d: _clusters(s, d, "cosine", mutual=False),
    "fold_no_mutual": lambda s, d: _clusters(s, d, "joint", mutual=False),
    "fold_union_linkage": lambda s, d: _clusters(s, d, "joint", linkage="union"),
    "fold_delta": lambda s, d: _clusters(s, d, "joint", delta=True),
    "fold_alternate": lambda s, d: _clusters(s, d, "joint", alternate=True),
    "fold_objects_only": lambda s, d: _clusters(s, d, "urn", kinds=("object",)),
    "fold_tokens_string": lambda s, d: _tokens_fold(s, d, "string"),
    "fold_tokens_joint": lambda s, d: _tokens_fold(s, d, "joint"),
    "fold_relations": lambda s, d: cluster_table(run_model(s, d, "joint", workload=W.alias_star_relations, kinds=("relation",), min_count=25)[0]).select("kind", "cluster", F.array_join("names", " | ").alias("names")),
    "relation_models": _relation_fold,
    "rounds_to_fixpoint": lambda s, d: _relation_fold(s, d).select("model", "rounds", "open_merges"),
    "table_mutual": lambda s, d: _report(s, d, {"joint, no mutual recursion": {"model": "joint", "mutual": False}, "joint": {"model": "joint"}}),
    "table_models": lambda s, d: _report(s, d, {"cosine": {"model": "cosine", "mutual": False}, "urn": {"model": "urn", "mutual": False}, "string": {"model": "string", "mutual": False}, "joint, no mutual recursion": {"model": "joint", "mutual": False}, "joint": {"model": "joint"}}),
    "table_filters": _filters,
    "significance": _significance,
}

_EDGES = f"SELECT a AS c1, b AS c2, round(ln(urn_ratio), 9) AS s FROM ({_URN_ALL}) WHERE round(ln(urn_ratio), 9) >= ln(5.0)"
#: Greedy scan over ranked edges, carrying the used names.
_GREEDY = f"""WITH RECURSIVE e AS (SELECT *, row_number() OVER (ORDER BY s DESC, c1, c2) AS r FROM ({_EDGES})),
go AS (SELECT 0::BIGINT AS r, MAP {{}}::MAP(VARCHAR, BOOLEAN) AS used, false AS ok
UNION ALL SELECT e.r, CASE WHEN map_contains(go.used, e.c1) OR map_contains(go.used, e.c2) THEN go.used ELSE map_concat(go.used, MAP {{e.c1: true, e.c2: true}}) END, NOT (map_contains(go.used, e.c1) OR map_contains(go.used, e.c2)) FROM go JOIN e ON e.r = go.r + 1)
SELECT c1, c2, round(exp(s), 6) AS ratio FROM go JOIN e ON e.r = go.r WHERE go.ok"""
_CLUSTERS = f"SELECT g.kind, g.name, coalesce(m.c1, g.name) AS cluster, g.entity_id FROM ({GOLD}) g LEFT JOIN ({_GREEDY}) m ON m.c2 = g.name WHERE g.kind = 'object'"
_SIZED = f"SELECT * FROM (SELECT *, count(*) OVER (PARTITION BY cluster) AS n FROM ({_CLUSTERS})) WHERE n > 1"
_PREC = "SELECT sum(best)::BIGINT AS n_correct, sum(al)::BIGINT AS n_total FROM (SELECT cluster, max(n) AS best, sum(n) AS al FROM (SELECT cluster, entity_id, count(*) AS n FROM sized GROUP BY ALL) GROUP BY cluster)"
_REC = f"SELECT sum(coalesce(n, 0))::BIGINT AS n_found, sum(size)::BIGINT AS n_gold FROM (SELECT entity_id, count(*) AS size FROM ({GOLD}) WHERE kind = 'object' GROUP BY entity_id HAVING count(*) > 1) LEFT JOIN (SELECT entity_id, max(n) AS n FROM (SELECT entity_id, cluster, count(*) AS n FROM sized GROUP BY ALL) GROUP BY entity_id) USING (entity_id)"
ORACLES = {
    "greedy_round": _GREEDY,
    "greedy_round_parallel": _GREEDY,
    "greedy_round_local": _GREEDY,
    "precision_recall": f"WITH sized AS ({_SIZED}), p AS ({_PREC}), r AS ({_REC}) SELECT 'object' AS kind, n_correct, n_total, n_found, n_gold, round(n_correct / n_total, 6) AS prec, round(n_found / n_gold, 6) AS rec, round(2 * (n_correct / n_total) * (n_found / n_gold) / (n_correct / n_total + n_found / n_gold), 6) AS f1 FROM p, r",
    "precision": f"WITH sized AS ({_SIZED}), p AS ({_PREC}) SELECT 'object' AS kind, n_correct, n_total, n_correct / n_total AS prec FROM p",
    "recall": f"WITH sized AS ({_SIZED}), r AS ({_REC}) SELECT 'object' AS kind, n_found, n_gold, n_found / n_gold AS rec FROM r",
    "top200_recall": f"""WITH top AS (SELECT name FROM ({TOP}) WHERE kind = 'object'), c AS MATERIALIZED ({_CLUSTERS}), few AS (SELECT DISTINCT entity_id FROM c SEMI JOIN top ON c.name = top.name), gold AS MATERIALIZED (SELECT name, entity_id FROM c WHERE entity_id IN (FROM few)),
here AS (SELECT gold.name, gold.entity_id, c.cluster, count(*) OVER (PARTITION BY c.cluster) AS n FROM c JOIN gold ON gold.name = c.name WHERE c.cluster IN (SELECT cluster FROM c SEMI JOIN top ON c.name = top.name)),
part AS (SELECT entity_id, max(n) AS n FROM (SELECT entity_id, cluster, count(*) AS n FROM here WHERE n > 1 GROUP BY ALL) GROUP BY entity_id), size AS (SELECT entity_id, count(*) AS size FROM gold GROUP BY entity_id HAVING count(*) > 1)
SELECT 'object' AS kind, sum(coalesce(n, 0))::BIGINT AS n_found, sum(size)::BIGINT AS n_gold, sum(coalesce(n, 0)) / sum(size) AS rec FROM size LEFT JOIN part USING (entity_id)""",
    "collapse_objects": f"WITH c AS MATERIALIZED (SELECT name, cluster FROM ({_CLUSTERS})) SELECT DISTINCT rel, coalesce(x.cluster, arg1) AS arg1, coalesce(y.cluster, arg2) AS arg2 FROM ({STAR_SET}) LEFT JOIN c x ON x.name = arg1 LEFT JOIN c y ON y.name = arg2",
    "error_report": f"""WITH c AS MATERIALIZED ({_CLUSTERS}), m AS (SELECT name, count(DISTINCT entity_id) AS meanings FROM c GROUP BY name), h AS (SELECT entity_id, count(DISTINCT cluster) AS homes FROM c GROUP BY entity_id),
p AS (SELECT cluster, count(DISTINCT name) AS n, count(DISTINCT entity_id) AS e, max(meanings) AS meanings, min(homes) AS homes FROM c JOIN m USING (name) JOIN h USING (entity_id) GROUP BY cluster)
SELECT 'object' AS kind, CASE WHEN meanings > 1 AND e > 1 THEN 'homonym' WHEN e = 1 THEN 'pure' WHEN homes > 1 THEN 'split' ELSE 'mixed' END AS class, count(*) AS clusters, sum(n)::BIGINT AS names FROM p WHERE n > 1 GROUP BY ALL""",
    "canonical_names": f"SELECT kind, cluster, name FROM (SELECT c.kind, c.cluster, c.name, row_number() OVER (PARTITION BY c.cluster ORDER BY freq DESC, c.name) AS r FROM ({_CLUSTERS}) c JOIN ({NAMES}) n ON n.kind = c.kind AND n.name = c.name) WHERE r = 1",
    "pairwise_scores": f"WITH c AS ({_CLUSTERS}), f AS (SELECT (SELECT sum(n * (n - 1)) // 2 FROM (SELECT count(*) AS n FROM c GROUP BY cluster, entity_id)) AS tp, (SELECT sum(n * (n - 1)) // 2 FROM (SELECT count(*) AS n FROM c GROUP BY cluster)) AS predicted, (SELECT sum(n * (n - 1)) // 2 FROM (SELECT count(*) AS n FROM c GROUP BY entity_id)) AS actual) SELECT 'object' AS kind, tp::BIGINT AS tp, predicted::BIGINT AS predicted, actual::BIGINT AS actual, tp / predicted AS prec, tp / actual AS rec FROM f",
    "cluster_table": f"SELECT kind, cluster, string_agg(name, '|' ORDER BY name) AS names FROM ({_CLUSTERS}) GROUP BY kind, cluster HAVING count(*) > 1",
    "connected_names": f"WITH RECURSIVE p AS ({_near_sql("SELECT name FROM (" + GOLD + ") WHERE kind = 'object'")}), e AS (SELECT a, b FROM p UNION SELECT b, a FROM p), r AS (SELECT DISTINCT a AS name, a AS z FROM e UNION SELECT r.name, e.b FROM r JOIN e ON r.z = e.a) SELECT 'object' AS kind, name, min(z) AS cluster FROM r GROUP BY name",
    "chi_square": "SELECT user_id, a, b, c, d, round((a + b + c + d) * power(a * d - b * c, 2) / ((a + b) * (c + d) * (a + c) * (b + d)), 6) AS statistic FROM (SELECT user_id, count(*) FILTER (event_type = 'click' AND value >= 50) AS a, count(*) FILTER (event_type = 'click' AND value < 50) AS b, count(*) FILTER (event_type = 'purchase' AND value >= 50) AS c, count(*) FILTER (event_type = 'purchase' AND value < 50) AS d FROM events GROUP BY user_id) WHERE a + b > 0 AND c + d > 0 AND a + c > 0 AND b + d > 0",
}
