"""The cosine baseline: inverse-frequency feature vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.operators.index import HOLDER_CAP, under_cap, with_holders
from namefold.operators.pairblocks import counted_pairs


def feature_weights(features: DataFrame, weight: str = "inverse") -> DataFrame:
    """(kind, feature, n_holders, w): ``inverse`` 1 / holders, ``idf`` ln(names / holders), ``binary`` 1."""
    counts = features.groupBy("kind", "feature").agg(F.count_distinct("name").alias("n_holders"))
    if weight == "inverse":
        return counts.withColumn("w", 1.0 / F.col("n_holders"))
    if weight == "binary":
        return counts.withColumn("w", F.lit(1.0))
    m = features.groupBy("kind").agg(F.count_distinct("name").alias("m"))
    return counts.join(m, "kind").withColumn("w", F.log(F.col("m") / F.col("n_holders"))).drop("m")


def cosine_pairs(features: DataFrame, weight: str = "inverse", cap: int | None = HOLDER_CAP, names: DataFrame | None = None) -> DataFrame:
    """(kind, a, b, cosine) of names that share a feature under the cap, any feature where it is None; norms are over all features. ``names`` (kind, name) limits both sides."""
    rows, n = with_holders(features), F.col("n_holders")
    if weight == "idf":
        m = features.groupBy("kind").agg(F.count_distinct("name").alias("m"))
        rows = rows.join(F.broadcast(m), "kind").withColumn("w", F.log(F.col("m") / n))
    else:
        rows = rows.withColumn("w", 1.0 / n if weight == "inverse" else F.lit(1.0))
    norms = rows.groupBy("kind", "name").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("n"))
    low = rows.where(under_cap(n, cap) & (n > 1))
    if names is not None:
        low, norms = (x.join(names.select("kind", "name"), ["kind", "name"], "left_semi") for x in (low, norms))
    lists = low.groupBy("kind", "feature").agg(F.collect_set("name").alias("holders"), F.first(F.col("w") * F.col("w")).alias("w"))
    dots = counted_pairs(lists.select("kind", "holders", "w"), norms)
    size = F.col("n_a") * F.col("n_b")
    return dots.select("kind", "a", "b", F.when(size > 0, F.col("dot") / size).otherwise(0.0).alias("cosine"))


def dense_cosine(vectors: DataFrame, queries: DataFrame, top_k: int = 10, block: int = 1_000) -> DataFrame:
    """(query_id, rank, vec_id, cosine): exact nearest vectors by cosine of a stated query set, the queries in broadcast blocks.

    Vectors are (vec_id, embedding); each block of at most ``block`` queries meets every vector once, and a task keeps
    its own best before they are merged.
    """
    from pyspark.sql.window import Window

    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    n = queries.count()
    blocks = n // block + 1
    base = vectors.select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v")).withColumn("nv", norm(F.col("v")))
    asked = queries.select(F.col("vec_id").alias("query_id"), F.transform("embedding", lambda x: x.cast("double")).alias("q")).withColumn("nq", norm(F.col("q"))).withColumn("block", F.pmod(F.xxhash64("query_id"), F.lit(blocks)))
    out = None
    for i in range(blocks):
        dot = F.aggregate(F.zip_with("q", "v", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
        part = base.join(F.broadcast(asked.where(F.col("block") == i)), F.col("vec_id") != F.col("query_id")).select("query_id", "vec_id", (dot / (F.col("nq") * F.col("nv"))).alias("cosine"))
        out = part if out is None else out.unionByName(part)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("cosine"), "vec_id"))
    return out.withColumn("rank", rank).where(F.col("rank") <= top_k).select("query_id", "rank", "vec_id", "cosine")
