"""The models as SQL functions of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "levenshtein_sim": ("a STRING, b STRING", "DOUBLE", "CASE WHEN greatest(length(a), length(b)) = 0 THEN 1D ELSE 1D - levenshtein(a, b) / greatest(length(a), length(b)) END"),
    "string_posterior": ("sim DOUBLE", "DOUBLE", "(20 * sim + 1) / 25"),
    "coordination_score": ("h BIGINT, x BIGINT, y BIGINT", "DOUBLE", "CASE WHEN x > 0 AND y > 0 THEN double(h) * h / (double(x) * y) END"),
    "urn_posterior": (
        "k BIGINT, p BIGINT, q BIGINT",
        "DOUBLE",
        "(least(p, q) + 1D) / (50 * least(p, q) + 1D) / aggregate(CASE WHEN least(p, q) > k THEN sequence(least(p, q), k + 1, -1L) ELSE array() END, named_struct('w', 1D, 's', 1D), "
        "(a, u) -> named_struct('w', a.w * ((u - k) / double(u)) * ((50 * greatest(p, q) - u + 1) / double(50 * greatest(p, q) - u + 1 - (greatest(p, q) - k))), "
        "'s', a.s + a.w * ((u - k) / double(u)) * ((50 * greatest(p, q) - u + 1) / double(50 * greatest(p, q) - u + 1 - (greatest(p, q) - k)))), a -> a.s)",
    ),
    "combine_posterior": ("ps DOUBLE, pu DOUBLE, prior DOUBLE", "DOUBLE", "ps * pu * (1 - prior) / (ps * pu * (1 - prior) + (1 - ps) * (1 - pu) * prior)"),
}


def register_functions(spark: SparkSession) -> None:
    """Create the functions as temporary ones; existing ones are replaced."""
    for name, (takes, gives, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({takes}) RETURNS {gives} RETURN {body}")
