"""Scores of pairs of names and of pairs of clusters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from namefold.functions.combine import joint_log_ratio
from namefold.functions.strings import STRING_PRIOR, levenshtein_sim, monge_elkan_tokens, string_posterior
from namefold.functions.urn import URN_SCALE, log_odds, log_ratio, urn_posterior, urn_prior, urn_table

MODELS = ("string", "urn", "joint", "cosine")


def name_similarity(kind: Column, a: Column, b: Column) -> Column:
    """Edit distance for relations, best tokens for objects."""
    return F.when(kind == "relation", levenshtein_sim(a, b)).otherwise(monge_elkan_tokens(a, b))


def score_strings(pairs: DataFrame, alpha: float = 20.0, beta: float = 5.0) -> DataFrame:
    """``pairs`` (kind, a, b as strings) with sim, p_string, string_ratio (log)."""
    out = pairs.withColumn("sim", name_similarity(F.col("kind"), F.col("a"), F.col("b")))
    out = out.withColumn("p_string", string_posterior("sim", alpha, beta))
    return out.withColumn("string_ratio", log_ratio(F.col("p_string"), F.lit(STRING_PRIOR)))


def score_urn(pairs: DataFrame, scale: int = URN_SCALE, prior: str = "published", memo: bool = False) -> DataFrame:
    """``pairs`` (k, n_a, n_b) with p_urn, prior, urn_ratio (log); ``memo`` evaluates distinct triples once."""
    out = urn_table(pairs, scale) if memo else pairs.withColumn("p_urn", urn_posterior("k", "n_a", "n_b", scale))
    out = out.withColumn("prior", urn_prior("n_a", "n_b", scale, prior))
    return out.withColumn("urn_ratio", log_ratio(F.col("p_urn"), F.col("prior")))


def score_joint(pairs: DataFrame, mode: str = "literal") -> DataFrame:
    """``pairs`` with p_string, p_urn, prior: adds joint_ratio (log)."""
    return pairs.withColumn("joint_ratio", joint_log_ratio(F.col("p_string"), F.col("p_urn"), F.col("prior"), mode))


def cluster_ratios(candidates: DataFrame, members: DataFrame, scored: DataFrame, otherwise: Column) -> DataFrame:
    """Log ratio of merging each candidate cluster pair: the sum over all cross pairs of names.

    ``candidates``: (kind, c1, c2); ``members``: (kind, name, cluster, n); ``scored``: (kind, a, b, log_ratio) of pairs
    that share features. Cross pairs that share none are evidence too and get ``otherwise``, a column over n_a and n_b.
    """
    one = members.select("kind", F.col("name").alias("m1"), F.col("cluster").alias("c1"), F.col("n").alias("n_a"))
    two = members.select("kind", F.col("name").alias("m2"), F.col("cluster").alias("c2"), F.col("n").alias("n_b"))
    cross = candidates.join(one, ["kind", "c1"]).join(two, ["kind", "c2"]).withColumns({"a": F.least("m1", "m2"), "b": F.greatest("m1", "m2")})
    cross = cross.join(scored.select("kind", "a", "b", F.col("log_ratio").alias("seen")), ["kind", "a", "b"], "left")
    return cross.groupBy("kind", "c1", "c2").agg(F.sum(F.coalesce(F.col("seen"), otherwise)).alias("log_ratio"))


def clustering_log_likelihood(scored: DataFrame, clusters: DataFrame) -> DataFrame:
    """One row: log probability of the pair decisions a clustering implies; only differences between clusterings mean something.

    ``scored``: (kind, a, b, p); ``clusters``: (kind, name, cluster) of names that aren't alone.
    """
    ca = clusters.select("kind", F.col("name").alias("a"), F.col("cluster").alias("ca"))
    cb = clusters.select("kind", F.col("name").alias("b"), F.col("cluster").alias("cb"))
    out = scored.join(ca, ["kind", "a"], "left").join(cb, ["kind", "b"], "left")
    same = F.coalesce(F.col("ca") == F.col("cb"), F.lit(False))
    return out.groupBy("kind").agg(F.sum(F.when(same, F.log("p")).otherwise(F.log(1 - F.col("p")))).alias("log_likelihood"))


__all__ = ["cluster_ratios", "clustering_log_likelihood", "log_odds", "name_similarity", "score_joint", "score_strings", "score_urn"]
