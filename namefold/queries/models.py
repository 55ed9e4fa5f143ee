"""Queries over the probability models, baselines, filters and measures of pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.functions import strings as S
from namefold.functions.combine import combine_posterior
from namefold.functions.urn import URN_THRESHOLD, potential, urn_posterior, urn_posterior_arrow, urn_prior, urn_table
from namefold.operators.assertions import build_names, dedup_assertions
from namefold.operators.blocking import all_pairs, length_band_pairs, sorted_neighbourhood_pairs, token_overlap
from namefold.operators.cosine import cosine_pairs, dense_cosine
from namefold.operators.features import object_features
from namefold.operators.filters import boosted_pairs, coordination_filter, coordination_scores, function_filter, function_values, function_vetoes, functionality_score, phrase_hits, veto_overlap
from namefold.operators.index import candidate_pairs, feature_index, feature_sizes, with_sizes
from namefold.operators.score import cluster_ratios, clustering_log_likelihood, score_joint, score_strings, score_urn
from namefold.operators.evaluate import threshold_sweep
from namefold.plans.lineage import materialize
from namefold.queries.index import COLLAPSED, PAIRS, collapsed_object_pairs, features_sql
from namefold.queries.index import star_collapsed as _collapsed
from namefold.queries.workloads import GOLD
from namefold.sources import workloads as W

FUNCTIONS = [("is located in", "functional", 1)]


def _functions(spark):
    return spark.createDataFrame(FUNCTIONS, "rel string, kind string, key_side int")


def _round(df: DataFrame, *cols: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in cols})


def _suppliers(spark, sf_dir) -> DataFrame:
    return W.table(spark, sf_dir, "supplier").select(F.col("s_name").alias("name"))


def _line_relations(spark, sf_dir) -> DataFrame:
    """Pairs of W1r's relation names."""
    names = build_names(dedup_assertions(W.alias_star_relations(spark, sf_dir))).where("kind = 'relation'").select("name")
    return all_pairs(names).select(F.lit("relation").alias("kind"), "a", "b")


def urn_pairs(spark, sf_dir) -> DataFrame:
    """The flagship: all pairs of W1 that share a feature, with posterior and ratio of the urn model."""
    return _round(score_urn(collapsed_object_pairs(spark, sf_dir), memo=True).withColumn("urn_ratio", F.exp("urn_ratio")), "p_urn", "prior", "urn_ratio", digits=9)


def _near_names(spark, sf_dir) -> DataFrame:
    """All pairs that share a feature under the cap: what a filter would be asked about."""
    return collapsed_object_pairs(spark, sf_dir).select("a", "b")


def _object_strings(spark, sf_dir) -> DataFrame:
    return collapsed_object_pairs(spark, sf_dir).select("kind", "a", "b")


def _said_together(spark, sf_dir) -> DataFrame:
    """(a, b): all pairs of words of four letters or more that English documents join by "and", in either order."""
    words = F.filter(F.split(F.regexp_replace(F.lower("text"), r"[^\p{L}\p{N}#]+", " "), " "), lambda x: x != "")
    docs = _english(spark, sf_dir).select(words.alias("w")).where("size(w) > 2")
    at = F.filter(F.sequence(F.lit(2), F.size("w") - 1), lambda i: F.element_at("w", i) == "and")
    said = docs.select(F.explode(F.transform(at, lambda i: F.struct(F.element_at("w", i - 1).alias("x"), F.element_at("w", i + 1).alias("y")))).alias("p"))
    said = said.select(F.least("p.x", "p.y").alias("a"), F.greatest("p.x", "p.y").alias("b"))
    return materialize(said.where("a < b and length(a) >= 4 and length(b) >= 4").distinct())


def _english(spark, sf_dir):
    return W.table(spark, sf_dir, "documents").where("lang = 'en'")


def _coordination(spark, sf_dir, **o):
    return _round(coordination_scores(_said_together(spark, sf_dir), _english(spark, sf_dir), longest=3, **o), "score", digits=9)


def _coordination_kept(spark, sf_dir):
    pairs = _said_together(spark, sf_dir)
    return coordination_filter(pairs, coordination_scores(pairs, _english(spark, sf_dir), longest=3), 1e-3)


def purchase_notes(spark, sf_dir) -> DataFrame:
    """(doc_id, text): for each part, its buyers' names two by two in a made-up order, as lists do. Who is who plays no part."""
    bought = _collapsed(spark, sf_dir).select("arg1", "arg2")
    following = F.lead("arg1").over(Window.partitionBy("arg2").orderBy(F.md5(F.col("arg1").cast("binary")), "arg1"))
    notes = bought.withColumn("next", following).where("next is not null")
    return notes.select(F.xxhash64("arg1", "arg2").alias("doc_id"), F.concat_ws(" ", F.lit("orders came from"), F.concat_ws(" and ", "arg1", "next")).alias("text"))


def _overlap_of_vetoes(spark, sf_dir):
    """Pairs that the function filter vetoes, that the coordination filter vetoes, and that both do."""
    pairs = materialize(_near_names(spark, sf_dir))
    said = coordination_scores(pairs, purchase_notes(spark, sf_dir), symmetric=True, longest=7).where(F.col("score") > 1e-3)
    return veto_overlap(function_vetoes(pairs, function_values(W.geography(spark, sf_dir), _functions(spark))), said.select("a", "b"))


def _languages(spark, sf_dir):
    """Hits of each language's conjunction in its own documents."""
    from namefold.operators.filters import CONJUNCTIONS

    docs = W.table(spark, sf_dir, "documents")
    parts = [phrase_hits(docs.where(F.col("lang") == lang), spark.createDataFrame([(word,)], "phrase string"), unit="occurrence", longest=1).withColumn("lang", F.lit(lang)) for lang, word in CONJUNCTIONS.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _ratio_of_clusters(spark, sf_dir):
    """Log urn ratio of customers 2 and 5 (three names each) against each other and against one more name."""
    f = object_features(_collapsed(spark, sf_dir))
    names = [("Customer#000000002", "A"), ("Cust 2", "A"), ("Customer No 2", "A"), ("Customer#000000005", "B"), ("Cust 5", "B"), ("Customer No 5", "B"), ("Customer#000000008", "C")]
    clusters = spark.createDataFrame([("object", n, c) for n, c in names], "kind string, name string, cluster string")
    members = clusters.join(feature_sizes(f), ["kind", "name"])
    scored = score_urn(with_sizes(candidate_pairs(feature_index(f)), feature_sizes(f)).where(F.col("a").isin(*[n for n, _ in names]) & F.col("b").isin(*[n for n, _ in names]))).withColumnRenamed("urn_ratio", "log_ratio")
    cand = spark.createDataFrame([("object", "A", "B"), ("object", "A", "C"), ("object", "B", "C")], "kind string, c1 string, c2 string")
    from namefold.functions.urn import urn_log_ratio

    return _round(cluster_ratios(cand, members, scored, urn_log_ratio(F.lit(0).cast("long"), "n_a", "n_b")), "log_ratio")


def _likelihood(spark, sf_dir):
    scored = score_urn(collapsed_object_pairs(spark, sf_dir), memo=True).withColumnRenamed("p_urn", "p")
    gold = W.customer_gold(spark, sf_dir).where("kind = 'object'").select("kind", "name", F.col("entity_id").alias("cluster"))
    return _round(clustering_log_likelihood(scored, gold), "log_likelihood", digits=4)


def _tried(spark, sf_dir):
    return boosted_pairs(object_features(_collapsed(spark, sf_dir)), W.geography(spark, sf_dir), _functions(spark)).select("a", "b", "k", "k_weighted")


def _sims(df):
    return df.select("a", "b", F.round(S.levenshtein_sim("a", "b"), 6).alias("lev"), S.is_substring("a", "b").alias("substring"), S.is_acronym("a", "b").alias("acronym"), S.is_abbrev("a", "b").alias("abbrev"))


def _arrow(s, d):
    return collapsed_object_pairs(s, d).withColumn("p_urn", F.round(urn_posterior_arrow("k", "n_a", "n_b"), 9))


QUERIES = {
    "urn_pairs": urn_pairs,
    "urn_posterior": lambda s, d: _round(collapsed_object_pairs(s, d).select("k", "n_a", "n_b").distinct().withColumn("p_urn", urn_posterior("k", "n_a", "n_b")), "p_urn", digits=9),
    "urn_posterior_arrow": _arrow,
    "urn_table": lambda s, d: _round(urn_table(collapsed_object_pairs(s, d)), "p_urn", digits=9),
    "urn_scale_10": lambda s, d: _round(urn_table(collapsed_object_pairs(s, d), 10), "p_urn", digits=9),
    "urn_prior_uniform": lambda s, d: _round(score_urn(collapsed_object_pairs(s, d), prior="uniform", memo=True), "p_urn", "prior", "urn_ratio"),
    "urn_potential": lambda s, d: collapsed_object_pairs(s, d).select("a", "b", potential(F.col("n_a")).alias("p_a"), potential(F.col("n_b")).alias("p_b"), F.round(urn_prior("n_a", "n_b"), 9).alias("prior")),
    "urn_pairs_merged": lambda s, d: urn_pairs(s, d).where(F.col("urn_ratio") >= URN_THRESHOLD),
    "string_relations": lambda s, d: _round(score_strings(_line_relations(s, d)), "sim", "p_string", "string_ratio"),
    "string_objects_tokens": lambda s, d: _round(score_strings(_object_strings(s, d)), "sim", "p_string", "string_ratio"),
    "string_objects_tokens_max": lambda s, d: _object_strings(s, d).select("a", "b", F.round(S.monge_elkan_tokens("a", "b", "max"), 6).alias("sim")),
    "string_objects_affine": lambda s, d: _object_strings(s, d).select("a", "b", F.round(S.monge_elkan_affine("a", "b"), 6).alias("sim")),
    "jaro_winkler_pairs": lambda s, d: _object_strings(s, d).select("a", "b", F.round(S.jaro_winkler("a", "b"), 6).alias("sim")),
    "string_evidence": lambda s, d: _sims(_object_strings(s, d)),
    "joint_posterior": lambda s, d: _round(score_joint(score_strings(score_urn(collapsed_object_pairs(s, d), memo=True))), "sim", "p_string", "string_ratio", "p_urn", "prior", "urn_ratio", "joint_ratio"),
    "joint_bayes_factor": lambda s, d: _round(score_joint(score_strings(score_urn(collapsed_object_pairs(s, d), memo=True)), "bayes_factor"), "joint_ratio").select("a", "b", "joint_ratio"),
    "combined_evidence": lambda s, d: score_strings(score_urn(collapsed_object_pairs(s, d), memo=True)).select("a", "b", F.round(combine_posterior(F.col("p_string"), F.col("p_urn"), F.col("prior")), 6).alias("p_joint")),
    "cluster_ratio": _ratio_of_clusters,
    "clustering_likelihood": _likelihood,
    "cosine_pairs": lambda s, d: _round(cosine_pairs(object_features(_collapsed(s, d))), "cosine"),
    "cosine_idf": lambda s, d: _round(cosine_pairs(object_features(_collapsed(s, d)), "idf", None), "cosine"),
    "cosine_binary": lambda s, d: _round(cosine_pairs(object_features(_collapsed(s, d)), "binary", None), "cosine"),
    "dense_cosine": lambda s, d: _round(dense_cosine(W.table(s, d, "embeddings"), W.table(s, d, "embeddings").where("vec_id % 25 = 0"), 5), "cosine"),
    "sorted_neighbourhood": lambda s, d: sorted_neighbourhood_pairs(W.customer_gold(s, d).where("kind = 'object'").select("name"), window=4),
    "token_overlap": lambda s, d: _round(token_overlap(W.customer_gold(s, d).where("kind = 'object'").select("name")), "overlap"),
    "all_pairs_small": lambda s, d: all_pairs(_suppliers(s, d)),
    "length_band": lambda s, d: length_band_pairs(_suppliers(s, d), 1, 5),
    "function_values": lambda s, d: function_values(W.geography(s, d), _functions(s)),
    "function_filter": lambda s, d: function_filter(_near_names(s, d), W.geography(s, d), _functions(s)),
    "one_to_one_filter": lambda s, d: function_filter(_near_names(s, d), W.geography(s, d), s.createDataFrame([("is located in", "one_to_one", 1)], "rel string, kind string, key_side int")),
    "functionality_score": lambda s, d: _round(functionality_score(dedup_assertions(W.geography(s, d))), "score"),
    "feature_boost": _tried,
    "phrase_hits": lambda s, d: phrase_hits(_english(s, d), _said_together(s, d).select(F.explode(F.array(F.concat_ws(" and ", "a", "b"), F.col("a"))).alias("phrase")), longest=3),
    "phrase_hits_occurrences": lambda s, d: phrase_hits(W.table(s, d, "conversations"), _said_together(s, d).select(F.col("a").alias("phrase")), unit="occurrence", longest=1, key="conv_id"),
    "conjunction_hits": _languages,
    "coordination_score": _coordination,
    "coordination_symmetric": lambda s, d: _coordination(s, d, symmetric=True),
    "coordination_filter": _coordination_kept,
    "veto_overlap": _overlap_of_vetoes,
    "threshold_sweep": lambda s, d: _round(threshold_sweep(score_urn(collapsed_object_pairs(s, d), memo=True).withColumn("ratio", F.round(F.exp("urn_ratio"), 9)), W.customer_gold(s, d).where("kind = 'object'"), "ratio", [1, 2, 3, 4, 5, 6, 8]), "prec", "rec"),
    "cosine_threshold_sweep": lambda s, d: _round(threshold_sweep(_round(cosine_pairs(object_features(_collapsed(s, d))), "cosine"), W.customer_gold(s, d).where("kind = 'object'"), "cosine", [0.01, 0.05, 0.1, 0.2, 0.3, 0.5, 0.8]), "prec", "rec"),
}

def urn_sql(pairs: str, scale: int = 50) -> str:
    """(all columns of pairs, p_urn): the folded sum as a running sum of log ratios over unnested u."""
    return f"""WITH pr AS ({pairs}), t AS (SELECT DISTINCT k, least(n_a, n_b) AS p, greatest(n_a, n_b) AS q FROM pr),
u AS (SELECT k, p, q, unnest(range(p, k, -1)) AS u FROM t),
w AS (SELECT k, p, q, exp(sum(ln((u - k) / u) + ln(({scale} * q - u + 1) / ({scale} * q - u + 1 - (q - k)))) OVER (PARTITION BY k, p, q ORDER BY u DESC)) AS w FROM u),
s AS (SELECT t.k, t.p, t.q, (t.p + 1) / ({scale} * t.p + 1) / (1 + coalesce(sum(w.w), 0)) AS post FROM t LEFT JOIN w ON t.k = w.k AND t.p = w.p AND t.q = w.q GROUP BY t.k, t.p, t.q)
SELECT pr.*, s.post AS p_urn FROM pr JOIN s ON s.k = pr.k AND s.p = least(n_a, n_b) AND s.q = greatest(n_a, n_b)"""


SCORED = f"SELECT *, 1 / (50.0 * least(n_a, n_b)) AS prior FROM ({urn_sql(PAIRS)})"
_OBJECTS = f"SELECT a, b FROM ({PAIRS})"
_SUPPLIERS = "SELECT l.s_name AS a, r.s_name AS b FROM supplier l JOIN supplier r ON l.s_name < r.s_name"
_LEV = "CASE WHEN greatest(length({x}), length({y})) = 0 THEN 1 ELSE 1 - levenshtein({x}, {y}) / greatest(length({x}), length({y})) END"


def _best(x: str, y: str) -> str:
    inner = "1 - levenshtein(s, t) / greatest(length(s), length(t), 1)"
    return f"list_avg(list_transform(string_split({x}, ' '), lambda s: list_max(list_transform(string_split({y}, ' '), lambda t: {inner}))))"


def _initials(x: str) -> str:
    return f"upper(array_to_string(list_transform(list_filter(string_split({x}, ' '), lambda t: t <> ''), lambda t: t[1]), ''))"


def _abbrev(x: str, y: str) -> str:
    part = "string_split(replace(lower({}), '.', ''), ' ')"
    s, t = part.format(x), part.format(y)
    return f"(len({s}) = len({t}) AND list_bool_and(list_transform(list_zip({s}, {t}), lambda z: starts_with(z[2], z[1]))))"


_TOKENS = f"({_best('a', 'b')} + {_best('b', 'a')}) / 2"


def _strings_sql(pairs: str, sim: str, kind: str) -> str:
    return f"SELECT '{kind}' AS kind, a, b, round(sim, 6) AS sim, round((20 * sim + 1) / 25, 6) AS p_string, round(ln(((20 * sim + 1) / 25) / (1 - (20 * sim + 1) / 25)), 6) AS string_ratio FROM (SELECT a, b, {sim} AS sim FROM ({pairs}))"


_RELATIONS = f"WITH n AS (SELECT DISTINCT rel AS name FROM ({W.SQL['alias_relations']})) SELECT l.name AS a, r.name AS b FROM n l JOIN n r ON l.name < r.name"
_CFEATS = features_sql("SELECT DISTINCT 'acquired' AS rel, arg1, arg2 FROM (" + W.SQL["alias_star"] + ")", "object")


def _cosine_sql(weight: str, cap: int | None = 50) -> str:
    low = "" if cap is None else f" WHERE l.h <= {cap}"
    return f"""WITH f AS ({_CFEATS}), m AS (SELECT count(DISTINCT name) AS m FROM f), c AS (SELECT x, y, count(*) AS h FROM f GROUP BY x, y), w AS (SELECT f.name, f.x, f.y, h, {weight} AS w FROM f JOIN c ON f.x = c.x AND f.y = c.y CROSS JOIN m),
n AS (SELECT name, sqrt(sum(w * w)) AS n FROM w GROUP BY name), d AS (SELECT l.name AS a, r.name AS b, sum(l.w * r.w) AS dot FROM w l JOIN w r ON l.x = r.x AND l.y = r.y AND l.name < r.name{low} GROUP BY ALL)
SELECT 'object' AS kind, a, b, round(dot / (na.n * nb.n), 6) AS cosine FROM d JOIN n na ON na.name = a JOIN n nb ON nb.name = b"""


def _near_sql(names: str) -> str:
    return f"""SELECT a, b, overlap FROM (WITH s AS (SELECT name, list_distinct(list_filter(string_split(lower(name), ' '), lambda x: x <> '')) AS t FROM ({names})), e AS (SELECT name, unnest(t) AS token FROM s),
r AS (SELECT token FROM e GROUP BY token HAVING count(*) BETWEEN 2 AND 50), low AS (SELECT e.* FROM e JOIN r USING (token)), p AS (SELECT DISTINCT l.name AS a, r.name AS b FROM low l JOIN low r ON l.token = r.token AND l.name < r.name)
SELECT a, b, len(list_intersect(x.t, y.t)) / len(list_distinct(list_concat(x.t, y.t))) AS overlap FROM p JOIN s x ON x.name = a JOIN s y ON y.name = b)"""


_NEAR = f"SELECT a, b FROM ({PAIRS})"
_ALL_OBJECTS = f"SELECT name FROM ({GOLD}) WHERE kind = 'object'"
_VALUES = f"SELECT DISTINCT arg1 AS name, rel, 1 AS side, arg2 AS value FROM ({W.SQL['geography']}) WHERE rel = 'is located in'"


def _veto_sql(values: str) -> str:
    sim = _TOKENS.replace("(a,", "(x.value,").replace("string_split(a", "string_split(x.value").replace("string_split(b", "string_split(y.value")
    return f"SELECT DISTINCT a, b FROM (SELECT p.a, p.b, x.rel, x.side, max({sim}) AS best FROM ({_NEAR}) p JOIN ({values}) x ON x.name = p.a JOIN ({values}) y ON y.name = p.b AND y.rel = x.rel AND y.side = x.side GROUP BY ALL) WHERE best < 0.9"


_BOTH_WAYS = f"{_VALUES} UNION SELECT DISTINCT arg2, rel, 2, arg1 FROM ({W.SQL['geography']}) WHERE rel = 'is located in'"
_PLAIN = r"list_filter(string_split(regexp_replace(lower(text), '[^\p{L}\p{N}#]+', ' ', 'g'), ' '), lambda x: x <> '')"
#: Words of English documents by place, the runs "x and z", and the pairs of words said so.
_ENGLISH = f"""t AS MATERIALIZED (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS i FROM (SELECT doc_id, {_PLAIN} AS w FROM documents WHERE lang = 'en')),
r AS MATERIALIZED (SELECT * FROM (SELECT doc_id, x, lead(x) OVER (PARTITION BY doc_id ORDER BY i) AS y, lead(x, 2) OVER (PARTITION BY doc_id ORDER BY i) AS z FROM t) WHERE y = 'and' AND z IS NOT NULL),
p AS MATERIALIZED (SELECT DISTINCT least(x, z) AS a, greatest(x, z) AS b FROM r WHERE x <> z AND length(x) >= 4 AND length(z) >= 4),
one AS MATERIALIZED (SELECT x, count(DISTINCT doc_id) AS n FROM t GROUP BY x), two AS MATERIALIZED (SELECT x, z, count(DISTINCT doc_id) AS n FROM r GROUP BY x, z)"""


def _coordination_sql(symmetric: bool) -> str:
    both = "coalesce(f.n, 0) + coalesce(g.n, 0)" if symmetric else "coalesce(f.n, 0)"
    return f"""WITH {_ENGLISH} SELECT a, b, {both} AS both, oa.n AS first, ob.n AS second, round(({both}) * ({both}) / (oa.n * ob.n), 9) AS score
FROM p JOIN one oa ON oa.x = a JOIN one ob ON ob.x = b LEFT JOIN two f ON f.x = a AND f.z = b LEFT JOIN two g ON g.x = b AND g.z = a"""


def _sweep_sql(pairs: str, bars: str) -> str:
    return f"""WITH g AS (SELECT * FROM ({GOLD}) WHERE kind = 'object'), total AS (SELECT sum(n * (n - 1)) / 2 AS t FROM (SELECT count(*) AS n FROM g GROUP BY entity_id)),
j AS (SELECT s, ga.entity_id = gb.entity_id AS same FROM ({pairs}) p JOIN g ga ON ga.name = a JOIN g gb ON gb.name = b), bar AS (SELECT unnest([{bars}])::DOUBLE AS threshold)
SELECT threshold, count(s) AS pairs, count(*) FILTER (same) AS true_pairs, round(count(*) FILTER (same) / nullif(count(s), 0), 6) AS prec, round(count(*) FILTER (same) / (SELECT t FROM total), 6) AS rec FROM bar LEFT JOIN j ON s >= threshold GROUP BY threshold"""


_URN_ALL = f"SELECT *, 1 / (50.0 * least(n_a, n_b)) AS prior, p_urn / (1 - p_urn) * (50.0 * least(n_a, n_b) - 1) AS urn_ratio FROM ({urn_sql(PAIRS)})"
_URN_OUT = f"SELECT kind, a, b, k, n_a, n_b, round(p_urn, 9) AS p_urn, round(prior, 9) AS prior, round(urn_ratio, 9) AS urn_ratio FROM ({_URN_ALL})"
_J = f"SELECT *, (20 * sim + 1) / 25 AS p_string FROM (SELECT *, {_TOKENS} AS sim FROM ({SCORED}))"
_LO = lambda x: f"ln(({x}) / (1 - ({x})))"
ORACLES = {
    "urn_pairs": _URN_OUT,
    "urn_posterior": f"SELECT DISTINCT k, n_a, n_b, round(p_urn, 9) AS p_urn FROM ({urn_sql(PAIRS)})",
    "urn_posterior_arrow": f"SELECT * REPLACE (round(p_urn, 9) AS p_urn) FROM ({urn_sql(PAIRS)})",
    "urn_table": f"SELECT * REPLACE (round(p_urn, 9) AS p_urn) FROM ({urn_sql(PAIRS)})",
    "urn_scale_10": f"SELECT * REPLACE (round(p_urn, 9) AS p_urn) FROM ({urn_sql(PAIRS, 10)})",
    "urn_prior_uniform": f"SELECT kind, a, b, k, n_a, n_b, round(p_urn, 6) AS p_urn, round(1 / (50.0 * least(n_a, n_b) + 1), 6) AS prior, round({_LO('p_urn')} + ln(50.0 * least(n_a, n_b)), 6) AS urn_ratio FROM ({urn_sql(PAIRS)})",
    "urn_potential": f"SELECT a, b, 50 * n_a AS p_a, 50 * n_b AS p_b, round(1 / (50.0 * least(n_a, n_b)), 9) AS prior FROM ({PAIRS})",
    "urn_pairs_merged": f"SELECT * FROM ({_URN_OUT}) WHERE urn_ratio >= 3",
    "string_relations": _strings_sql(_RELATIONS, _LEV.format(x="a", y="b"), "relation"),
    "string_objects_tokens": _strings_sql(_OBJECTS, _TOKENS, "object"),
    "string_objects_tokens_max": f"SELECT a, b, round(greatest({_best('a', 'b')}, {_best('b', 'a')}), 6) AS sim FROM ({_OBJECTS})",
    "jaro_winkler_pairs": f"SELECT a, b, round(jaro_winkler_similarity(a, b), 6) AS sim FROM ({_OBJECTS})",
    "string_evidence": f"SELECT a, b, round({_LEV.format(x='a', y='b')}, 6) AS lev, contains(lower(a), lower(b)) OR contains(lower(b), lower(a)) AS substring, (regexp_replace(upper(a), '[. ]', '', 'g') = {_initials('b')} AND length({_initials('b')}) > 1) OR (regexp_replace(upper(b), '[. ]', '', 'g') = {_initials('a')} AND length({_initials('a')}) > 1) AS acronym, {_abbrev('a', 'b')} OR {_abbrev('b', 'a')} AS abbrev FROM ({_OBJECTS})",
    "joint_posterior": f"SELECT kind, a, b, k, n_a, n_b, round(p_urn, 6) AS p_urn, round(prior, 6) AS prior, round({_LO('p_urn')} - {_LO('prior')}, 6) AS urn_ratio, round(sim, 6) AS sim, round(p_string, 6) AS p_string, round({_LO('p_string')}, 6) AS string_ratio, round({_LO('p_string')} + {_LO('p_urn')} - 2 * {_LO('prior')}, 6) AS joint_ratio FROM ({_J})",
    "joint_bayes_factor": f"SELECT a, b, round({_LO('p_string')} + {_LO('p_urn')} - {_LO('prior')}, 6) AS joint_ratio FROM ({_J})",
    "combined_evidence": f"SELECT a, b, round(p_string * p_urn * (1 - prior) / (p_string * p_urn * (1 - prior) + (1 - p_string) * (1 - p_urn) * prior), 6) AS p_joint FROM ({_J})",
    "clustering_likelihood": f"WITH g AS (SELECT name, entity_id FROM ({GOLD}) WHERE kind = 'object') SELECT 'object' AS kind, round(sum(CASE WHEN x.entity_id = y.entity_id THEN ln(p_urn) ELSE ln(1 - p_urn) END), 4) AS log_likelihood FROM ({urn_sql(PAIRS)}) p LEFT JOIN g x ON x.name = a LEFT JOIN g y ON y.name = b",
    "cosine_pairs": _cosine_sql("1.0 / h"),
    "cosine_idf": _cosine_sql("ln(m / h)", None),
    "cosine_binary": _cosine_sql("1.0", None),
    "dense_cosine": "WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings), p AS (SELECT q.vec_id AS query_id, e.vec_id, list_cosine_similarity(q.v, e.v) AS c FROM e q JOIN e ON q.vec_id <> e.vec_id WHERE q.vec_id % 25 = 0), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY c DESC, vec_id)::INT AS rank FROM p) SELECT query_id, rank, vec_id, round(c, 6) AS cosine FROM r WHERE rank <= 5",
    "sorted_neighbourhood": f"WITH n AS (SELECT name, row_number() OVER (ORDER BY name) AS r FROM ({_ALL_OBJECTS})) SELECT least(x.name, y.name) AS a, greatest(x.name, y.name) AS b, (y.r - x.r)::INT AS distance FROM n x JOIN n y ON y.r - x.r BETWEEN 1 AND 3",
    "token_overlap": f"SELECT a, b, round(overlap, 6) AS overlap FROM ({_near_sql(_ALL_OBJECTS)})",
    "all_pairs_small": _SUPPLIERS,
    "length_band": f"SELECT a, b, levenshtein(a, b)::INT AS d FROM ({_SUPPLIERS}) WHERE substr(a, 1, 5) = substr(b, 1, 5) AND levenshtein(a, b) <= 1",
    "function_values": _VALUES,
    "function_filter": f"SELECT * FROM ({_NEAR}) p ANTI JOIN ({_veto_sql(_VALUES)}) v ON p.a = v.a AND p.b = v.b",
    "one_to_one_filter": f"SELECT * FROM ({_NEAR}) p ANTI JOIN ({_veto_sql(_BOTH_WAYS)}) v ON p.a = v.a AND p.b = v.b",
    "functionality_score": f"WITH s AS (SELECT DISTINCT * FROM ({W.SQL['geography']})), v AS (SELECT rel, 1 AS side, arg1 AS name, count(DISTINCT arg2) AS n FROM s GROUP BY ALL UNION ALL SELECT rel, 2, arg2, count(DISTINCT arg1) FROM s GROUP BY ALL) SELECT rel, side, count(*) AS names, count(*) FILTER (n = 1) AS single, round(count(*) FILTER (n = 1) / count(*), 6) AS score FROM v GROUP BY rel, side",
    "feature_boost": f"WITH v AS ({_VALUES}), p AS ({PAIRS}) SELECT p.a, p.b, k, k + (2.0 - 1) * count(y.name) AS k_weighted FROM p LEFT JOIN v x ON x.name = p.a LEFT JOIN v y ON y.name = p.b AND x.value = y.value GROUP BY p.a, p.b, k",
    "phrase_hits": f"WITH {_ENGLISH} SELECT a || ' and ' || b AS phrase, coalesce(n, 0) AS n FROM p LEFT JOIN two ON x = a AND z = b UNION ALL SELECT DISTINCT a, n FROM p JOIN one ON x = a",
    "phrase_hits_occurrences": f"WITH {_ENGLISH}, h AS (SELECT phrase, count(*) AS n FROM (SELECT unnest({_PLAIN}) AS phrase FROM conversations) GROUP BY phrase) SELECT q.phrase, coalesce(n, 0) AS n FROM (SELECT DISTINCT a AS phrase FROM p) q LEFT JOIN h USING (phrase)",
    "conjunction_hits": f"SELECT lang, w AS phrase, count(*) AS n FROM (SELECT lang, unnest({_PLAIN}) AS w FROM documents) WHERE (lang, w) IN (('en', 'and'), ('de', 'und'), ('fr', 'et'), ('es', 'y')) GROUP BY ALL",
    "coordination_score": _coordination_sql(False),
    "coordination_symmetric": _coordination_sql(True),
    "coordination_filter": f"SELECT a, b FROM ({_coordination_sql(False)}) WHERE score <= 1e-3",
    "veto_overlap": f"WITH f AS MATERIALIZED ({_veto_sql(_VALUES)}), s AS MATERIALIZED (SELECT * FROM (SELECT arg1 AS x, lead(arg1) OVER (PARTITION BY arg2 ORDER BY md5(arg1), arg1) AS y FROM ({COLLAPSED})) WHERE y IS NOT NULL), h AS MATERIALIZED (SELECT name, count(*) AS n FROM (SELECT x AS name FROM s UNION ALL SELECT y FROM s) GROUP BY name), t AS (SELECT least(x, y) AS a, greatest(x, y) AS b, count(*) AS n FROM s GROUP BY ALL), g AS MATERIALIZED (SELECT p.a, p.b FROM ({_NEAR}) p JOIN t ON t.a = p.a AND t.b = p.b JOIN h x ON x.name = p.a JOIN h y ON y.name = p.b WHERE t.n * t.n / (x.n * y.n) > 1e-3) SELECT (SELECT count(*) FROM f) AS first, (SELECT count(*) FROM g) AS second, (SELECT count(*) FROM f SEMI JOIN g ON f.a = g.a AND f.b = g.b) AS both",
    "threshold_sweep": _sweep_sql(f"SELECT a, b, round(urn_ratio, 9) AS s FROM ({_URN_ALL})", "1, 2, 3, 4, 5, 6, 8"),
    "cosine_threshold_sweep": _sweep_sql(f"SELECT a, b, cosine AS s FROM ({_cosine_sql('1.0 / h')})", "0.01, 0.05, 0.1, 0.2, 0.3, 0.5, 0.8"),
}
