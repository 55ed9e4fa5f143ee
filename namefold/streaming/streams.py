"""Streaming forms: windows, deduplication, a bounded stateful index, and incremental clustering.

Sources are files replayed in order; every query runs with the available-now trigger and a checkpoint folder of its own,
so it ends when the input does and can be resumed.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import IntegerType, StructType

from namefold.plans.lineage import checkpoint_folder


def event_files(spark: SparkSession, sf_dir: str, parts: int = 4, late: bool = False) -> str:
    """Events as a folder of ``parts`` files in order of time (``late``: the first of them once more at the end), for replay."""
    path = f"{checkpoint_folder(spark)}/events-{uuid.uuid4().hex}"
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    edge = e.agg(F.min("ts").alias("lo"), F.max("ts").alias("hi"))
    width = (F.unix_micros("hi") - F.unix_micros("lo")) / parts + 1
    dealt = e.crossJoin(F.broadcast(edge)).withColumn("part", F.floor((F.unix_micros("ts") - F.unix_micros("lo")) / width).cast("int")).drop("lo", "hi")
    for i in range(parts):
        dealt.where(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(path)
    if late:
        dealt.where("part = 0").drop("part").coalesce(1).write.mode("append").parquet(path)
    return path


def read_events(spark: SparkSession, path: str) -> DataFrame:
    """The replayed events, one file a batch."""
    return spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string, value double, props string").option("maxFilesPerTrigger", 1).parquet(path)


def run_to_end(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a streaming query over all available input and return what it wrote."""
    spark = df.sparkSession
    out = f"{checkpoint_folder(spark)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("append").parquet(f"{out}/data")

    query = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{out}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(StructType(df.schema.fields).add("_batch", IntegerType())).parquet(f"{out}/data")


def stream_dedup(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each event once within the horizon, however often it arrives."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def tumbling_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """(start, event_type, n) per window; rows later than the watermark are left out."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", delay: str = "1 day") -> DataFrame:
    """(user_id, start, end, n): bursts of a user."""
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


PAIR_SCHEMA = "feature string, a string, b string, change int"


def _index_step(cap: int):
    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held, over = (list(state.get[0]), state.get[1]) if state.exists else ([], False)
        out: list[tuple] = []
        for pdf in batches:
            for name in pdf["name"].drop_duplicates():
                if over or name in held:
                    continue
                if len(held) == cap:
                    over = True
                    out += [(key[0], min(x, y), max(x, y), -1) for i, x in enumerate(held) for y in held[i + 1 :]]
                    held = []
                    continue
                out += [(key[0], min(x, name), max(x, name), 1) for x in held]
                held.append(name)
        state.update((held, over))
        yield pd.DataFrame(out, columns=["feature", "a", "b", "change"])

    return step


def stream_pairs(features: DataFrame, cap: int = 50) -> DataFrame:
    """(feature, a, b, change) from streamed (feature, name): +1 when a new holder meets one, -1 for all when the cap is passed.

    The state of a feature is at most ``cap`` names; beyond that only the fact is kept.
    """
    return features.groupBy("feature").applyInPandasWithState(_index_step(cap), PAIR_SCHEMA, "held array<string>, over boolean", "append", GroupStateTimeout.NoTimeout)


def event_features(events: DataFrame) -> DataFrame:
    """(feature, name) of the event workload's objects."""
    return events.select(F.concat_ws("|", "event_type", F.get_json_object("props", "$.k")).alias("feature"), F.format_string("user %d/%d", F.col("user_id"), F.col("event_id") % 2).alias("name"))


def label_stream(events: DataFrame, clusters: DataFrame) -> DataFrame:
    """Streamed names with their present cluster (a static table); new names are their own."""
    named = events.select("event_id", F.format_string("user %d/%d", F.col("user_id"), F.col("event_id") % 2).alias("name"))
    return named.join(clusters, "name", "left").select("event_id", "name", F.coalesce("cluster", "name").alias("cluster"))


def corrected(events: DataFrame, corrections: DataFrame, within: str = "2 hours") -> DataFrame:
    """Events with a correction of theirs that comes within the interval: a stream-stream join with bounded state."""
    e = events.select("event_id", "ts", "value").withWatermark("ts", "1 day")
    c = corrections.select(F.col("event_id").alias("of"), F.col("ts").alias("at"), F.col("value").alias("new_value")).withWatermark("at", "1 day")
    return e.join(c, F.expr(f"of = event_id AND at >= ts AND at <= ts + INTERVAL {within}")).select("event_id", "value", "new_value")


def incremental_fold(assertions: DataFrame, folder: str, **options) -> DataFrame:
    """Cluster a stream of assertions: each batch joins the set, the clustering is run again over it, and its version published.

    Returns the last version's labels; all are in ``folder`` by batch.
    """
    from namefold.operators.cluster import fold

    spark = assertions.sparkSession

    def publish(batch: DataFrame, number: int) -> None:
        batch.select("rel", "arg1", "arg2").write.mode("overwrite").parquet(f"{folder}/assertions/batch={number}")
        everything = spark.read.parquet(f"{folder}/assertions").select("rel", "arg1", "arg2")
        labels, _ = fold(everything, **options)
        labels.write.mode("overwrite").parquet(f"{folder}/labels/version={number}")

    query = assertions.writeStream.foreachBatch(publish).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    labels = spark.read.parquet(f"{folder}/labels")
    return labels.where(F.col("version") == labels.agg(F.max("version")).first()[0]).drop("version")
