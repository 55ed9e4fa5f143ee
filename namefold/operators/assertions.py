"""Assertions as a set, their names, and dense ids for them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def dedup_assertions(df: DataFrame, keep_count: bool = True) -> DataFrame:
    """The set of assertions; ``cnt`` says how often each was extracted."""
    out = df.groupBy("rel", "arg1", "arg2").agg(F.count("*").alias("cnt"))
    return out if keep_count else out.drop("cnt")


def build_names(df: DataFrame) -> DataFrame:
    """(kind, name, freq): in how many assertions of the set each name stands; a name on both sides counts once."""
    both = F.array_distinct(F.array("arg1", "arg2"))
    each = F.explode(F.concat(F.transform(both, lambda x: F.struct(F.lit("object").alias("kind"), x.alias("name"))), F.array(F.struct(F.lit("relation").alias("kind"), F.col("rel").alias("name")))))
    return df.select(each.alias("n")).groupBy("n.kind", "n.name").agg(F.count("*").alias("freq"))


def comparable_names(names: DataFrame, min_count: int = 25) -> DataFrame:
    """Names frequent enough to be compared; the others stay as features."""
    return names.where(F.col("freq") >= min_count)


def encode(df: DataFrame, salt: int = 0) -> tuple[DataFrame, DataFrame]:
    """Assertions over 64-bit ids, and the dictionary (kind, name_id, name)."""
    h = lambda kind, c: F.xxhash64(F.lit(salt), F.lit(kind), F.col(c))
    coded = df.select(h("relation", "rel").alias("rel"), h("object", "arg1").alias("arg1"), h("object", "arg2").alias("arg2"))
    names = build_names(df).select("kind", F.xxhash64(F.lit(salt), "kind", "name").alias("name_id"), "name", "freq")
    return coded, names


def id_collisions(names: DataFrame) -> DataFrame:
    """Ids that stand for more than one name; must be empty, else encode with another salt."""
    return names.groupBy("name_id").agg(F.count_distinct("kind", "name").alias("n")).where("n > 1")


def assertions_with(df: DataFrame, names: DataFrame) -> DataFrame:
    """Assertions that contain one of ``names`` (column name) as an argument or relation."""
    held = F.array("rel", "arg1", "arg2")
    return df.withColumn("_n", F.explode(F.array_distinct(held))).join(names.select(F.col("name").alias("_n")).distinct(), "_n", "left_semi").drop("_n").dropDuplicates(["rel", "arg1", "arg2"])
