"""Accuracy and cost measures."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def _sized(clusters: DataFrame, gold: DataFrame) -> DataFrame:
    """(kind, cluster, entity_id, name) of names with gold in clusters of two such names or more."""
    joined = clusters.select("kind", "name", "cluster").join(gold.select("kind", "name", "entity_id"), ["kind", "name"])
    n = F.count("*").over(Window.partitionBy("kind", "cluster"))
    return joined.withColumn("_n", n).where("_n > 1").drop("_n")


def precision(clusters: DataFrame, gold: DataFrame) -> DataFrame:
    """(kind, n_correct, n_total, prec): in clusters of two or more, names of the cluster's most common entity."""
    per = _sized(clusters, gold).groupBy("kind", "cluster", "entity_id").agg(F.count("*").alias("n"))
    best = per.groupBy("kind", "cluster").agg(F.max("n").alias("best"), F.sum("n").alias("all"))
    return best.groupBy("kind").agg(F.sum("best").alias("n_correct"), F.sum("all").alias("n_total")).withColumn("prec", F.col("n_correct") / F.col("n_total"))


def recall(clusters: DataFrame, gold: DataFrame) -> DataFrame:
    """(kind, n_found, n_gold, rec): of each gold cluster of two or more, the largest part that one cluster (two or more) holds."""
    sizes = gold.groupBy("kind", "entity_id").agg(F.count("*").alias("size")).where("size > 1")
    parts = _sized(clusters, gold).groupBy("kind", "entity_id", "cluster").agg(F.count("*").alias("n")).groupBy("kind", "entity_id").agg(F.max("n").alias("n"))
    out = sizes.join(parts, ["kind", "entity_id"], "left").groupBy("kind").agg(F.sum(F.coalesce("n", F.lit(0))).alias("n_found"), F.sum("size").alias("n_gold"))
    return out.withColumn("rec", F.col("n_found") / F.col("n_gold"))


def f1(p: Column, r: Column) -> Column:
    """Harmonic mean; 0 where both are."""
    return F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0)


def f1_gain(new: float, old: float) -> float:
    """Relative gain."""
    return new / old - 1


def metrics(clusters: DataFrame, gold: DataFrame) -> DataFrame:
    """(kind, prec, rec, f1, n_correct, n_total, n_found, n_gold); a kind without clusters of two has no precision."""
    both = recall(clusters, gold).join(precision(clusters, gold), "kind", "left")
    return both.withColumn("f1", f1(F.coalesce("prec", F.lit(0.0)), F.col("rec"))).select("kind", "prec", "rec", "f1", "n_correct", "n_total", "n_found", "n_gold")


def top_names(names: DataFrame, n: int = 200) -> DataFrame:
    """The ``n`` most frequent names of each kind; ties by name."""
    rank = F.row_number().over(Window.partitionBy("kind").orderBy(F.desc("freq"), "name"))
    return names.withColumn("rank", rank).where(F.col("rank") <= n)


def restricted_recall(clusters: DataFrame, gold: DataFrame, names: DataFrame, n: int = 200) -> DataFrame:
    """Recall on the entities of the ``n`` most frequent names, all their names included, over clusters that hold one of these."""
    top = top_names(names, n).select("kind", "name")
    homes = clusters.join(top, ["kind", "name"], "left_semi").select("kind", "cluster").distinct()
    few = gold.join(top, ["kind", "name"], "left_semi").select("kind", "entity_id").distinct()
    return recall(clusters.join(homes, ["kind", "cluster"], "left_semi"), gold.join(few, ["kind", "entity_id"], "left_semi"))


def pairwise_scores(clusters: DataFrame, gold: DataFrame) -> DataFrame:
    """(kind, tp, predicted, actual, prec, rec): pairs of names, counted from group sizes without making the pairs."""
    joined = clusters.select("kind", "name", "cluster").join(gold.select("kind", "name", "entity_id"), ["kind", "name"])
    pairs = lambda n: (F.sum(n * (n - 1)) / 2).cast("long")
    count = lambda *by: joined.groupBy("kind", *by).agg(F.count("*").alias("n")).groupBy("kind").agg(pairs(F.col("n")).alias("_".join(by)))
    out = count("cluster").join(count("entity_id"), "kind").join(count("cluster", "entity_id"), "kind")
    out = out.select("kind", F.col("cluster_entity_id").alias("tp"), F.col("cluster").alias("predicted"), F.col("entity_id").alias("actual"))
    ratio = lambda c: F.when(F.col(c) > 0, F.col("tp") / F.col(c)).otherwise(0.0)
    return out.withColumns({"prec": ratio("predicted"), "rec": ratio("actual")})


CHI_SQUARE_BOUND = 3.841  # one degree of freedom, p < 0.05


def chi_square_2x2(a: float, b: float, c: float, d: float) -> tuple[float, float, bool]:
    """Statistic, p value and significance of right/wrong counts [[a, b], [c, d]] of two models."""
    n, margins = a + b + c + d, (a + b) * (c + d) * (a + c) * (b + d)
    x = n * (a * d - b * c) ** 2 / margins if margins else 0.0
    return x, math.erfc(math.sqrt(x / 2)), x > CHI_SQUARE_BOUND


def chi_square(a: Column, b: Column, c: Column, d: Column) -> Column:
    """The statistic as a column."""
    a, b, c, d = (x.cast("double") for x in (a, b, c, d))
    margins = (a + b) * (c + d) * (a + c) * (b + d)
    return F.when(margins > 0, (a + b + c + d) * F.pow(a * d - b * c, F.lit(2.0)) / margins).otherwise(0.0)


def synonym_stats(gold: DataFrame, names: DataFrame, top: int = 200) -> DataFrame:
    """(kind, entities, mean_names, most_names): names an entity has, over entities of the ``top`` most frequent names."""
    few = gold.join(top_names(names, top).select("kind", "name"), ["kind", "name"], "left_semi").select("kind", "entity_id").distinct()
    all_names = gold.join(names.select("kind", "name"), ["kind", "name"], "left_semi").join(few, ["kind", "entity_id"], "left_semi")
    per = all_names.groupBy("kind", "entity_id").agg(F.count("*").alias("n"))
    return per.groupBy("kind").agg(F.count("*").alias("entities"), F.avg("n").alias("mean_names"), F.max("n").alias("most_names"))


def zipf_exponent(names: DataFrame) -> DataFrame:
    """(kind, exponent): slope of log frequency against log rank, sign turned.

    Ranks come from the table of distinct frequencies: names of one frequency share the middle of their ranks, so no task
    orders all names.
    """
    by = names.groupBy("kind", "freq").agg(F.count("*").alias("m"))
    above = F.coalesce(F.sum("m").over(Window.partitionBy("kind").orderBy(F.desc("freq")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    by = by.withColumn("rank", above + (F.col("m") + 1) / 2).withColumns({"x": F.log("rank"), "y": F.log("freq")})
    m, x, y = F.col("m"), F.col("x"), F.col("y")
    out = by.groupBy("kind").agg(F.sum(m).alias("n"), F.sum(m * x).alias("sx"), F.sum(m * y).alias("sy"), F.sum(m * x * y).alias("sxy"), F.sum(m * x * x).alias("sxx"))
    under = F.col("n") * F.col("sxx") - F.col("sx") * F.col("sx")
    return out.select("kind", F.when(under > 0, -(F.col("n") * F.col("sxy") - F.col("sx") * F.col("sy")) / under).alias("exponent"))


def data_profile(assertions: DataFrame, names: DataFrame, min_count: int = 25) -> DataFrame:
    """(kind, names, comparable, assertions)."""
    n = assertions.agg(F.count("*").alias("assertions"))
    per = names.groupBy("kind").agg(F.count("*").alias("names"), F.sum((F.col("freq") >= min_count).cast("long")).alias("comparable"))
    return per.crossJoin(F.broadcast(n))


def growth_curve(names: DataFrame, assertions: DataFrame, parts: int = 4) -> DataFrame:
    """(part, assertions, names): distinct object names in growing shares of the assertions, dealt by hash."""
    share = F.pmod(F.crc32(F.concat_ws("|", "rel", "arg1", "arg2").cast("binary")), F.lit(parts))
    first = assertions.select(share.alias("s"), F.explode(F.array("arg1", "arg2")).alias("name")).groupBy("name").agg(F.min("s").alias("s"))
    seen = first.groupBy("s").agg(F.count("*").alias("new")).join(assertions.groupBy(share.alias("s")).agg(F.count("*").alias("n")), "s")
    upto = Window.orderBy("s")
    return seen.select((F.col("s") + 1).cast("int").alias("part"), F.sum("n").over(upto).alias("assertions"), F.sum("new").over(upto).alias("names"))


def threshold_sweep(scored: DataFrame, gold: DataFrame, score: str, thresholds: list[float]) -> DataFrame:
    """(threshold, pairs, true_pairs, prec, rec) of a pair score at each threshold, from one pass over the scored pairs."""
    ea = gold.select("kind", F.col("name").alias("a"), F.col("entity_id").alias("ea"))
    eb = gold.select("kind", F.col("name").alias("b"), F.col("entity_id").alias("eb"))
    judged = scored.join(ea, ["kind", "a"]).join(eb, ["kind", "b"]).select(F.col(score).alias("s"), (F.col("ea") == F.col("eb")).cast("long").alias("t"))
    total = gold.groupBy("kind", "entity_id").agg(F.count("*").alias("n")).agg((F.sum(F.col("n") * (F.col("n") - 1)) / 2).alias("total"))
    bars = F.array(*[F.lit(float(t)) for t in thresholds])
    steps = judged.select(F.explode(F.filter(bars, lambda b: F.col("s") >= b)).alias("threshold"), "t").groupBy("threshold").agg(F.count("*").alias("pairs"), F.sum("t").alias("true_pairs"))
    every = scored.sparkSession.createDataFrame([(float(t),) for t in thresholds], "threshold double")
    out = every.join(steps, "threshold", "left").fillna(0, ["pairs", "true_pairs"]).crossJoin(F.broadcast(total))
    return out.select("threshold", "pairs", "true_pairs", F.when(F.col("pairs") > 0, F.col("true_pairs") / F.col("pairs")).alias("prec"), (F.col("true_pairs") / F.col("total")).alias("rec"))


def pick_threshold(sweep: DataFrame) -> float:
    """The threshold of the best F1 of a sweep; of equal ones the larger."""
    best = sweep.withColumn("f", f1(F.coalesce("prec", F.lit(0.0)), F.col("rec"))).orderBy(F.desc("f"), F.desc("threshold")).first()
    return best["threshold"]


def development_split(gold: DataFrame, tenths: int = 3) -> DataFrame:
    """Gold of the development entities: ids whose last digit is under ``tenths``."""
    return gold.where(F.pmod("entity_id", F.lit(10)) < tenths)


def error_report(clusters: DataFrame, gold: DataFrame, extracted: DataFrame | None = None) -> DataFrame:
    """(kind, class, clusters, names): clusters of two or more by what is wrong with them.

    ``pure``; ``homonym``: wrong, and a name in it belongs to several entities; ``split``: wrong, all its entities have
    names elsewhere too; ``mixed``: wrong otherwise. Wrong clusters of names out of ``extracted`` (kind, name), known
    errors of extraction, are ``extraction``.
    """
    meanings = gold.groupBy("kind", "name").agg(F.count_distinct("entity_id").alias("meanings"))
    joined = clusters.select("kind", "name", "cluster").join(gold.select("kind", "name", "entity_id"), ["kind", "name"]).join(meanings, ["kind", "name"])
    known = F.lit(False)
    if extracted is not None:
        joined = joined.join(extracted.select("kind", "name", F.lit(True).alias("_known")).distinct(), ["kind", "name"], "left")
        known = F.coalesce("_known", F.lit(False))
    per = joined.groupBy("kind", "cluster").agg(F.count_distinct("name").alias("n"), F.count_distinct("entity_id").alias("entities"), F.max("meanings").alias("meanings"), F.min(known).alias("known")).where("n > 1")
    spread = joined.groupBy("kind", "entity_id").agg(F.count_distinct("cluster").alias("homes"))
    apart = joined.join(spread, ["kind", "entity_id"]).groupBy("kind", "cluster").agg(F.min("homes").alias("homes"))
    what = F.when((F.col("meanings") > 1) & (F.col("entities") > 1), "homonym").when(F.col("entities") == 1, "pure").when(F.col("known"), "extraction").when(F.col("homes") > 1, "split").otherwise("mixed")
    return per.join(apart, ["kind", "cluster"]).groupBy("kind", what.alias("class")).agg(F.count("*").alias("clusters"), F.sum("n").alias("names"))
