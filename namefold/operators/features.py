"""Features of names: properties of objects, instances of relations. One scan emits all of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _pair(x: Column, y: Column) -> Column:
    return F.struct(x.alias("x"), y.alias("y"))


def _set(features: DataFrame) -> DataFrame:
    """Distinct rows, dealt by feature, so that an index over them needs no exchange of its own."""
    return features.repartition("feature").distinct()


def object_features(df: DataFrame, positional: bool = False) -> DataFrame:
    """(kind, name, feature): relation and other argument; ``positional`` keeps the side the name stands on."""
    return _set(_object_rows(df, positional))


def _object_rows(df: DataFrame, positional: bool = False) -> DataFrame:
    rel1 = F.concat_ws("\x01", "rel", F.lit("1")) if positional else F.col("rel")
    rel2 = F.concat_ws("\x01", "rel", F.lit("2")) if positional else F.col("rel")
    each = F.explode(F.array(F.struct(F.col("arg1").alias("name"), _pair(rel1, F.col("arg2")).alias("feature")), F.struct(F.col("arg2").alias("name"), _pair(rel2, F.col("arg1")).alias("feature"))))
    return df.select(each.alias("f")).select(F.lit("object").alias("kind"), "f.name", "f.feature")


def relation_features(df: DataFrame) -> DataFrame:
    """(kind, name, feature): first and second argument."""
    return _set(_relation_rows(df))


def _relation_rows(df: DataFrame) -> DataFrame:
    return df.select(F.lit("relation").alias("kind"), F.col("rel").alias("name"), _pair(F.col("arg1"), F.col("arg2")).alias("feature"))


def all_features(df: DataFrame) -> DataFrame:
    """Features of both kinds."""
    return _set(_object_rows(df).unionByName(_relation_rows(df)))


def nary_features(df: DataFrame) -> DataFrame:
    """Features of n-ary assertions (rel, args): relation and the other arguments in order, side ignored; whole argument list for relations."""
    n = F.size("args")
    others = lambda i: F.filter(F.transform(F.sequence(F.lit(1), n), lambda j: F.when(j != i, F.element_at("args", j))), lambda x: x.isNotNull())
    arg = df.withColumn("i", F.explode(F.sequence(F.lit(1), n)))
    objects = arg.select(F.lit("object").alias("kind"), F.element_at("args", F.col("i")).alias("name"), F.concat_ws("\x1f", F.col("rel"), F.array_join(others(F.col("i")), "\x1f")).alias("feature"))
    relations = df.select(F.lit("relation").alias("kind"), F.col("rel").alias("name"), F.array_join("args", "\x1f").alias("feature"))
    return objects.union(relations).distinct()


def collapsed_features(df: DataFrame, labels: DataFrame | None, kinds: tuple[str, ...] = ("object", "relation"), mutual: bool = True) -> DataFrame:
    """Features of raw names in which everything else is written by its cluster.

    ``labels``: (kind, name, cluster) of names that changed. The holder stays raw, so that strings can still be scored
    one by one. Without ``mutual`` each kind sees clusters of its own kind only. A feature also carries ``home``, the
    holder's cluster.
    """
    if labels is None:
        out = object_features(df) if "object" in kinds else None
        if "relation" in kinds:
            out = relation_features(df) if out is None else out.unionByName(relation_features(df))
        return out.withColumn("home", F.col("name"))
    objects = labels.where("kind = 'object'").select(F.col("name"), "cluster")
    relations = labels.where("kind = 'relation'").select(F.col("name"), "cluster")

    def labelled(d: DataFrame, c: str, by: DataFrame) -> DataFrame:
        return d.join(by.select(F.col("name").alias(c), F.col("cluster").alias(f"_{c}")), c, "left").withColumn(f"_{c}", F.coalesce(f"_{c}", c))

    df = labelled(labelled(labelled(df, "rel", relations), "arg1", objects), "arg2", objects)
    other_rel = F.col("_rel") if mutual else F.col("rel")
    other_args = [F.col("_arg1"), F.col("_arg2")] if mutual else [F.col("arg1"), F.col("arg2")]
    parts = []
    if "object" in kinds:
        parts += [
            F.struct(F.lit("object").alias("kind"), F.col("arg1").alias("name"), _pair(other_rel, F.col("_arg2")).alias("feature"), F.col("_arg1").alias("home")),
            F.struct(F.lit("object").alias("kind"), F.col("arg2").alias("name"), _pair(other_rel, F.col("_arg1")).alias("feature"), F.col("_arg2").alias("home")),
        ]
    if "relation" in kinds:
        parts.append(F.struct(F.lit("relation").alias("kind"), F.col("rel").alias("name"), _pair(*other_args).alias("feature"), F.col("_rel").alias("home")))
    return df.select(F.explode(F.array(*parts)).alias("f")).select("f.*").distinct()


def has_feature(features: DataFrame, wanted: DataFrame) -> DataFrame:
    """Names that have one of the ``wanted`` features (kind, feature)."""
    return features.join(wanted, ["kind", "feature"], "left_semi").select("kind", "name").distinct()


def share_feature(features: DataFrame, pairs: DataFrame) -> DataFrame:
    """``pairs`` (kind, a, b) that have a feature in common."""
    a = pairs.join(features.withColumnRenamed("name", "a"), ["kind", "a"])
    return a.join(features.withColumnRenamed("name", "b"), ["kind", "b", "feature"], "left_semi").select("kind", "a", "b").distinct()
