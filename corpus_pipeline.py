"""A corpus pipeline: language, repeated lines, near duplicates, benchmark leaks, mix.

Each stage takes (spark, docs, sf_dir), works on all documents its predecessor kept, and returns a DataFrame that is
written as Parquet and read again as the next one's documents. All but the last return the columns of the documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from namefold.llm.decontaminate import decontaminate
from namefold.llm.langid import UNDETERMINED, fit, predict
from namefold.llm.linealign import dedup_lines
from namefold.llm.mixing import mix_sources
from namefold.llm.neardup import near_duplicates
from namefold.llm.shared import cut, quoted, unused

MIN_LANGUAGE_SCORE = 0.5


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the documents whose language can be told: not ``und``, and a posterior of at least MIN_LANGUAGE_SCORE.

    Null and empty texts and texts without letters go. Where no row has a language nothing can be learned; then all stay.
    """
    model = fit(docs.select("doc_id", "text", "lang"))
    if not model.langs:
        return docs
    told, sure = unused(docs.columns, "_told", "_sure")
    out = predict(docs, model, docs.columns, (told, sure))
    return out.where((F.col(told) != UNDETERMINED) & (F.col(sure) >= MIN_LANGUAGE_SCORE)).drop(told, sure)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut blocks of lines that an earlier document has; documents that nothing is left of go. n_chars follows the text."""
    total, removed = unused(docs.columns, "_n_lines", "_n_removed")
    out = dedup_lines(docs, names=(total, removed))
    left = (F.col(removed) == 0) | F.regexp_like("text", F.lit(r"[^\x20\x09-\x0D]"))
    out = out.where(F.coalesce(left, F.lit(True)))
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        out = out.withColumn("n_chars", F.when(F.col(removed) > 0, F.length("text").cast(kind)).otherwise(F.col("n_chars")))
    return out.select(*map(quoted, docs.columns))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the first document of each group of near copies (five words, 0.8); rows without id stay.

    Where ids repeat, each text under an id counts as a document of its own, ordered by id and a hash of the text, and of
    exact repeats the least row stays.
    """
    n, distinct = docs.agg(F.count("doc_id"), F.count_distinct("doc_id")).first()
    at, kept = unused(docs.columns, "_at", "_kept")
    if n == distinct:
        given = docs.withColumn(at, F.col("doc_id").cast("long"))
        keep = near_duplicates(given.select(F.col(at).alias("doc_id"), "text"), k=5, percent=80).where("kept").select(F.col("doc_id").alias(kept))
    else:
        some = docs.where(F.col("doc_id").isNotNull()).withColumn(at, F.xxhash64("doc_id", "text"))
        some = cut(some.groupBy(at).agg(F.min(F.struct(*map(quoted, docs.columns))).alias("least")).select("least.*", at))
        given = some.unionByName(docs.where(F.col("doc_id").isNull()).withColumn(at, F.lit(None).cast("long")))
        groups = near_duplicates(some.select(F.col(at).alias("doc_id"), "text"), k=5, percent=80).select(F.col("doc_id").alias(at), "component_id")
        first = F.min(F.struct(F.col("doc_id"), F.col(at)))[at]
        keep = some.select("doc_id", at).join(groups, at).groupBy("component_id").agg(first.alias(kept)).select(kept)
    keep = cut(keep.where(F.col(kept).isNotNull()))
    out = given.join(keep, F.col(at) == F.col(kept), "left").where(F.col(kept).isNotNull() | F.col("doc_id").isNull())
    return out.select(*map(quoted, docs.columns))


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the documents that hold no benchmark item."""
    return decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words to take of each document: doc_id, source, size, source_size, target, taken."""
    return mix_sources(docs)


STAGES = [("language", language), ("lines", lines), ("near_copies", near_copies), ("leaks", leaks), ("mix", mix)]

#: SQL can express neither the language model nor the alignment; tests hold each stage against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, from the documents of ``sf_dir`` to the mix."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
