"""Queries over the assertion workloads themselves."""

from __future__ import annotations

from pyspark.sql import functions as F

from namefold.operators.assertions import build_names, comparable_names, dedup_assertions
from namefold.operators.evaluate import data_profile, growth_curve, synonym_stats, top_names, zipf_exponent
from namefold.sources import workloads as W

QUERIES = {f"assertions_{k}": f for k, f in W.WORKLOADS.items()}
ORACLES = {f"assertions_{k}": sql for k, sql in W.SQL.items()}

STAR = W.SQL["alias_star"]
#: The set of W1's assertions, and its names with their frequencies, as SQL.
STAR_SET = f"SELECT rel, arg1, arg2, count(*) AS cnt FROM ({STAR}) GROUP BY rel, arg1, arg2"


def names_sql(assertions: str) -> str:
    """SQL of ``build_names``."""
    return f"SELECT kind, name, count(*) AS freq FROM (SELECT DISTINCT kind, name, rel, arg1, arg2 FROM (SELECT 'object' AS kind, unnest([arg1, arg2]) AS name, rel, arg1, arg2 FROM ({assertions}) UNION ALL SELECT 'relation', rel, rel, arg1, arg2 FROM ({assertions}))) GROUP BY kind, name"


def _set(spark, sf_dir):
    return dedup_assertions(W.alias_star(spark, sf_dir))


QUERIES |= {
    "assertion_set": _set,
    "assertion_set_tokens": lambda s, d: dedup_assertions(W.tokens(s, d)),
    "names_profile": lambda s, d: build_names(_set(s, d)),
    "comparable_names": lambda s, d: comparable_names(build_names(_set(s, d)), 25),
    "data_profile": lambda s, d: data_profile(_set(s, d), build_names(_set(s, d))),
    "top_names": lambda s, d: top_names(build_names(_set(s, d)), 200),
    "synonym_stats": lambda s, d: synonym_stats(W.customer_gold(s, d), build_names(_set(s, d))),
    "zipf_slope": lambda s, d: zipf_exponent(build_names(dedup_assertions(W.tokens(s, d)))).withColumn("exponent", F.round("exponent", 6)),
    "growth_curve": lambda s, d: growth_curve(build_names(_set(s, d)), _set(s, d)),
}
NAMES = names_sql(STAR_SET)
GOLD = """SELECT 'object' AS kind, CASE i WHEN 0 THEN printf('Customer#%09d', c_custkey) WHEN 1 THEN printf('Cust %d', c_custkey) ELSE printf('Customer No %d', c_custkey) END AS name, c_custkey AS entity_id
FROM (SELECT c_custkey, unnest(range(0, c_custkey % 3 + 1)) AS i FROM customer) UNION ALL SELECT 'relation', unnest(['bought', 'purchased', 'acquired']), 0"""
TOP = f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY kind ORDER BY freq DESC, name) AS rank FROM ({NAMES})) WHERE rank <= 200"
ORACLES |= {
    "assertion_set": STAR_SET,
    "assertion_set_tokens": f"SELECT rel, arg1, arg2, count(*) AS cnt FROM ({W.SQL['tokens']}) GROUP BY ALL",
    "names_profile": NAMES,
    "comparable_names": f"SELECT * FROM ({NAMES}) WHERE freq >= 25",
    "data_profile": f"SELECT kind, count(*) AS names, count(*) FILTER (freq >= 25) AS comparable, (SELECT count(*) FROM ({STAR_SET})) AS assertions FROM ({NAMES}) GROUP BY kind",
    "top_names": TOP,
    "synonym_stats": f"""WITH g AS ({GOLD}), n AS ({NAMES}), few AS (SELECT DISTINCT g.kind, entity_id FROM g JOIN ({TOP}) t ON g.kind = t.kind AND g.name = t.name),
per AS (SELECT g.kind, g.entity_id, count(*) AS n FROM g JOIN n ON g.kind = n.kind AND g.name = n.name JOIN few ON few.kind = g.kind AND few.entity_id = g.entity_id GROUP BY ALL)
SELECT kind, count(*) AS entities, avg(n) AS mean_names, max(n) AS most_names FROM per GROUP BY kind""",
    "zipf_slope": f"""WITH n AS ({names_sql("SELECT DISTINCT * FROM (" + W.SQL["tokens"] + ")")}), r AS (SELECT kind, ln(freq) AS y, ln(avg(rk) OVER (PARTITION BY kind, freq)) AS x FROM (SELECT *, row_number() OVER (PARTITION BY kind ORDER BY freq DESC, name) AS rk FROM n))
SELECT kind, round(-regr_slope(y, x), 6) AS exponent FROM r GROUP BY kind""",
}
