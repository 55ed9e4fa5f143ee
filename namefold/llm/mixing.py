"""Mixing sources to target weights by Sainte-Lague apportionment, in DataFrame operations only.

The corpus is dealt into shards of bounded size within each source. Blocks of ``block`` words are apportioned to
sources by highest quotients (divisors 1, 3, 5, ...) and then to the shards of a source the same way. A shard reads
its documents in a seeded order as a ring of words, for at most two rounds, and takes its quota from a seeded block on.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.llm.shared import cut

WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    """Number of words of a text; null has 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def sainte_lague(df: DataFrame, group: list[str], order: list[str], weight: str, seats: str, out: str) -> DataFrame:
    """Add ``out``, each row's integer share of the ``seats`` of its group in proportion to ``weight``.

    Rounding every quota ``q = weight * seats / total`` misses the seat count by at most half a seat a row, so the
    true divisor lies within a factor ``1 +- n / (2 seats)`` of the mean one. Only the quotients inside that band are
    ranked (about two a row); all larger ones win outright. Equal quotients go by ``order``. Rows of no weight get none.
    """
    w = Window.partitionBy(*group)
    df = (
        df.withColumn("_total", F.sum(weight).over(w))
        .withColumn("_n", F.sum(F.when(F.col(weight) > 0, 1).otherwise(0)).over(w))
        .withColumn("_q", F.when((F.col("_total") > 0) & (F.col(weight) > 0), F.col(weight) * F.col(seats) / F.col("_total")).otherwise(0.0))
    )
    slack = F.col("_q") * F.col("_n") / (2.0 * F.greatest(F.col(seats), F.lit(1)))
    df = df.withColumn("_sure", F.greatest(F.lit(0), F.floor(F.col("_q") - slack - 0.5)).cast("long"))
    df = df.withColumn("_most", F.when(F.col("_q") > 0, F.ceil(F.col("_q") + slack + 0.5)).otherwise(0).cast("long"))
    left = F.col(seats) - F.sum("_sure").over(w)
    ranked = (
        df.withColumn("_left", left)
        .withColumn("_seat", F.explode_outer(F.when(F.col("_most") > F.col("_sure"), F.sequence(F.col("_sure") + 1, F.col("_most")))))
        .withColumn("_quotient", F.col(weight) / (2 * F.col("_seat") - 1))
    )
    rank = F.row_number().over(w.orderBy(F.col("_quotient").desc_nulls_last(), *order, "_seat"))
    won = F.sum(F.when(F.col("_seat").isNotNull() & (F.col("_rank") <= F.col("_left")), 1).otherwise(0))
    keys = list(dict.fromkeys([*group, *order]))
    rest = [c for c in df.columns if c not in keys and not c.startswith("_")]
    return (
        ranked.withColumn("_rank", rank)
        .groupBy(*keys)
        .agg(*[F.first(c).alias(c) for c in rest], (F.first("_sure") + won).cast("long").alias(out))
    )


def source_targets(sizes: DataFrame, weights: tuple[float, ...], share: float, most: float) -> DataFrame:
    """(rank, source, n_docs, source_size, weight, target) from one row per document with ``source`` and ``size``.

    Sources by code point, null last, take ``weights`` in turn and divide ``share`` of all words; nobody gets over
    ``most`` times its size. Sharing the excess again and again ends at one water level, found here in one sorted pass.
    """
    by = sizes.groupBy("source").agg(F.count("*").alias("n_docs"), F.sum("size").alias("source_size"))
    alone = Window.orderBy(F.col("source").isNull(), "source")
    by = by.withColumn("rank", F.row_number().over(alone))
    by = by.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.col("rank") - 1, F.lit(len(weights))) + 1).cast("int")).cast("double"))
    everyone = Window.partitionBy()
    full = Window.orderBy(F.col("_cap") / F.col("weight"), "rank").rowsBetween(Window.unboundedPreceding, -1)
    by = by.withColumn("_cap", most * F.col("source_size"))
    by = by.withColumn("_level", (share * F.sum("source_size").over(everyone) - F.coalesce(F.sum("_cap").over(full), F.lit(0.0))) / (F.sum("weight").over(everyone) - F.coalesce(F.sum("weight").over(full), F.lit(0.0))))
    level = F.min(F.when(F.col("_level") * F.col("weight") <= F.col("_cap"), F.struct(F.col("_cap") / F.col("weight"), "rank", "_level"))).over(everyone)["_level"]
    by = by.withColumn("target", F.when(F.col("source_size") > 0, F.least(F.col("_cap"), F.coalesce(level, F.lit(most)) * F.col("weight"))).otherwise(0.0))
    return by.select("rank", "source", "n_docs", "source_size", "weight", "target")


def mix_sources(
    docs: DataFrame,
    *,
    weights: tuple[float, ...] = (3.0, 1.0, 2.0),
    share: float = 1.5,
    most: float = 2.0,
    block: int = 32,
    shard_docs: int = 4096,
    seed: int = 17,
) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, taken.

    ``taken`` counts the words that the mix takes of the document, repeats included, and is at most ``most`` times its
    size; the same input and seed give the same mix. Null or blank text has size 0 and gives nothing; a null source is
    a source of its own, after all others; rows that repeat an id are documents of their own; an empty table gives no
    rows. Extra columns of the input are ignored.
    """
    sizes = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), F.xxhash64(F.lit(seed), "doc_id", "text").alias("_key")))
    by = cut(source_targets(sizes, weights, share, most))
    whole = Window.partitionBy()
    quotas = sainte_lague(
        by.withColumn("_g", F.lit(0)).withColumnRenamed("_g", "g").withColumn("blocks", F.round(F.sum("target").over(whole) / block).cast("long")), ["g"], ["rank"], "target", "blocks", "source_blocks"
    ).select("rank", "source", "n_docs", "source_size", "target", "source_blocks")
    dealt = sizes.join(quotas, sizes["source"].eqNullSafe(quotas["source"])).drop(quotas["source"])
    dealt = dealt.withColumn("shard", F.pmod(F.xxhash64("_key", F.lit("shard")), F.ceil(F.col("n_docs") / shard_docs)))
    shards = dealt.groupBy("rank", "shard").agg(F.sum("size").alias("shard_size"), F.first("source_blocks").alias("source_blocks"))
    shards = sainte_lague(shards, ["rank"], ["shard"], "shard_size", "source_blocks", "shard_blocks").select("rank", "shard", "shard_size", "shard_blocks")
    inside = Window.partitionBy("rank", "shard").orderBy("_key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = dealt.withColumn("_from", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(shards, ["rank", "shard"])
    ring = F.greatest(F.col("shard_size"), F.lit(1))
    want = F.least(F.col("shard_blocks") * block, F.floor(most * F.col("shard_size"))).cast("long")
    placed = placed.withColumn("_want", want).withColumn("_rounds", F.floor(F.col("_want") / ring)).withColumn("_rest", F.pmod("_want", ring))
    placed = placed.withColumn("_start", F.pmod(F.xxhash64(F.lit(seed), "rank", "shard"), F.greatest(F.floor(ring / block), F.lit(1))) * block)
    end, stop = F.col("_from") + F.col("size"), F.col("_start") + F.col("_rest")
    overlap = lambda lo, hi: F.greatest(F.lit(0), F.least(end, hi) - F.greatest(F.col("_from"), lo))
    taken = F.col("_rounds") * F.col("size") + overlap(F.col("_start"), stop) + overlap(F.lit(0), stop - F.col("shard_size"))
    return placed.select("doc_id", "source", "size", "source_size", "target", taken.cast("long").alias("taken"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: the mix of all documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix_sources(docs).select("doc_id", "size", "source_size", "target", "taken")
