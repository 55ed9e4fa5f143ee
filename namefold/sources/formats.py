"""Reading and writing assertions in the usual formats."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from namefold.plans.lineage import checkpoint_folder

ASSERTION_SCHEMA = "rel string, arg1 string, arg2 string"


def read_assertions(spark: SparkSession, path: str, kind: str = "parquet", schema: str = ASSERTION_SCHEMA) -> DataFrame:
    """Assertions of csv, tsv, json lines, ORC, Parquet, or text (one a line, parts between tabs); the schema is given, never guessed."""
    if kind == "text":
        parts = F.split("value", "\t")
        names = [c.strip().split()[0] for c in schema.split(",")]
        return spark.read.text(path).select(*[F.element_at(parts, i + 1).alias(n) for i, n in enumerate(names)])
    reader = spark.read.schema(schema)
    if kind in ("csv", "tsv"):
        return reader.option("sep", "\t" if kind == "tsv" else ",").option("escape", '"').option("multiLine", True).csv(path)
    return reader.format(kind).load(path)


def write_assertions(df: DataFrame, path: str, kind: str = "parquet", partitions: tuple[str, ...] = ()) -> None:
    """Write in the same formats."""
    if kind == "text":
        df.select(F.concat_ws("\t", *df.columns).alias("value")).write.text(path)
        return
    writer = df.write.partitionBy(*partitions) if partitions else df.write
    if kind in ("csv", "tsv"):
        writer.option("sep", "\t" if kind == "tsv" else ",").option("escape", '"').csv(path)
    else:
        writer.format(kind).save(path)


def round_trip(df: DataFrame, kind: str, partitions: tuple[str, ...] = ()) -> DataFrame:
    """``df`` written into the checkpoint folder and read back."""
    path = f"{checkpoint_folder(df.sparkSession)}/{kind}-{uuid.uuid4().hex}"
    write_assertions(df, path, kind, partitions)
    return read_assertions(df.sparkSession, path, kind, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields)).select(*df.columns)


def write_bucketed(df: DataFrame, key: str, buckets: int, table: str) -> DataFrame:
    """``df`` as a table bucketed and sorted by ``key``, so that later joins on it need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)
    return df.sparkSession.table(table)
