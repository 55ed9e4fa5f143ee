"""Joins by time: the version valid at an event."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def as_of_join(events: DataFrame, versions: DataFrame, key: str, at: str, valid_from: str) -> DataFrame:
    """Each event with the latest version of its key that began no later; events before any version get nulls.

    Both sides go into one ordering per key and the last version seen is carried along: one shuffle, and no pairs of
    events and versions. Of versions that begin together the largest counts.
    """
    extra = [c for c in versions.columns if c not in (key, valid_from)]
    e = events.withColumns({"_t": F.col(at), "_v": F.lit(None).cast(versions.select(F.struct(*extra)).schema[0].dataType), "_side": F.lit(1)})
    v = versions.select(F.col(key), F.col(valid_from).alias("_t"), F.struct(*extra).alias("_v"), F.lit(0).alias("_side"))
    both = e.unionByName(v, allowMissingColumns=True)
    seen = Window.partitionBy(key).orderBy("_t", "_side", "_v").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("_v", F.last("_v", ignorenulls=True).over(seen)).where("_side = 1")
    return out.select(*events.columns, *[F.col(f"_v.{c}").alias(c) for c in extra])


def interval_join(events: DataFrame, spans: DataFrame, key: str, at: str, begin: str, end: str) -> DataFrame:
    """Events with every span of their key that holds them (begin included, end not)."""
    s = spans.select(F.col(key).alias("_k"), *[c for c in spans.columns if c != key])
    return events.join(s, (events[key] == F.col("_k")) & (F.col(at) >= F.col(begin)) & (F.col(at) < F.col(end))).drop("_k")
