"""The inverted index and the pairs it proposes."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.operators.pairblocks import counted_pairs

HOLDER_CAP = 50


def under_cap(n: Column, cap: int | None, inclusive: bool = True) -> Column:
    """Whether a feature with ``n`` holders still proposes pairs; without a cap all do."""
    if cap is None:
        return F.lit(True)
    return n <= cap if inclusive else n < cap


def log_cap(n: int, base: int = HOLDER_CAP, at: int = 1_000_000) -> int:
    """A cap that grows with the logarithm of the number of assertions, ``base`` at ``at`` of them and never less."""
    return max(base, int(base * math.log(max(n, 2)) / math.log(at)))


def holder_counts(features: DataFrame) -> DataFrame:
    """(kind, feature, n_holders): distinct holders, or distinct clusters of holders where ``home`` is given."""
    who = "home" if "home" in features.columns else "name"
    return features.select("kind", "feature", who).distinct().groupBy("kind", "feature").agg(F.count("*").alias("n_holders"))


def feature_index(features: DataFrame, cap: int = HOLDER_CAP, cap_inclusive: bool = True) -> DataFrame:
    """(kind, feature, n_holders, holders): holders only of features under the cap, sorted.

    Counting comes first, so a popular feature's holders are never gathered.
    """
    low = F.when(under_cap(F.col("n_holders"), cap, cap_inclusive), F.col("name"))
    lists = with_holders(features).groupBy("kind", "feature").agg(F.first("n_holders").alias("n_holders"), F.sort_array(F.collect_set(low)).alias("holders"))
    return lists.withColumn("holders", F.when(F.size("holders") > 0, F.col("holders")))


def with_holders(features: DataFrame) -> DataFrame:
    """``features`` with n_holders, all in one exchange by feature."""
    if "home" in features.columns:
        return features.join(holder_counts(features), ["kind", "feature"])
    return features.select("kind", "name", "feature", F.count("*").over(Window.partitionBy("kind", "feature")).alias("n_holders"))


def capped_share(features: DataFrame, cap: int = HOLDER_CAP, cap_inclusive: bool = True) -> DataFrame:
    """(kind, features, capped, share): how many features the cap keeps from proposing pairs."""
    over = ~under_cap(F.col("n_holders"), cap, cap_inclusive)
    return holder_counts(features).groupBy("kind").agg(F.count("*").alias("features"), F.sum(over.cast("long")).alias("capped")).withColumn("share", F.col("capped") / F.col("features"))


def candidate_pairs(index: DataFrame, names: DataFrame | None = None) -> DataFrame:
    """(kind, a, b, k) with a < b from the holder lists: each list expands in the blocks it touches, at most cap names long.

    ``names`` (kind, name) limits both sides to names that may be compared.
    """
    rows = index.where("size(holders) > 1")
    if names is None:
        return counted_pairs(rows)
    return counted_pairs(rows, names.select("kind", "name").distinct().withColumn("n", F.lit(1).cast("long")), known_only=True).drop("n_a", "n_b")


def sized_pairs(features: DataFrame, cap: int = HOLDER_CAP, cap_inclusive: bool = True, values: DataFrame | None = None, keep=None) -> DataFrame:
    """(kind, a, b, k, n_a, n_b) of names that share a feature under the cap; k counts all that they share.

    ``values`` (kind, name, values), arrays of distinct longs, adds f: how many values both names have. ``keep``: see ``counted_pairs``.
    Features over the cap are few: each name's own are one short array of 64-bit hashes, and a pair's are their intersection.
    """
    over = F.when(~under_cap(F.col("n_holders"), cap, cap_inclusive), F.xxhash64("feature"))
    facts = with_holders(features).groupBy("kind", "name").agg(F.count("*").alias("n"), F.collect_list(over).alias("heavy"))
    if values is not None:
        facts = facts.join(values, ["kind", "name"], "left")
    return counted_pairs(feature_index(features, cap, cap_inclusive).where("size(holders) > 1"), facts, keep=keep)


def candidate_pairs_join(features: DataFrame, cap: int = HOLDER_CAP, cap_inclusive: bool = True) -> DataFrame:
    """The same pairs as an equi self-join, one side gathered by feature, which the optimizer may split where keys are skewed."""
    low = with_holders(features).where(under_cap(F.col("n_holders"), cap, cap_inclusive) & (F.col("n_holders") > 1))
    b = low.groupBy("kind", "feature").agg(F.collect_set("name").alias("bs"))
    near = low.select("kind", "feature", F.col("name").alias("a")).join(b, ["kind", "feature"])
    tail = F.concat(F.array("a"), F.filter("bs", lambda x: x > F.col("a")))
    return counted_pairs(near.select("kind", tail.alias("holders")).where("size(holders) > 1"), star=True)


def cluster_pairs(features: DataFrame, cap: int | None = HOLDER_CAP, cap_inclusive: bool = True, names: DataFrame | None = None, scope: str = "all") -> DataFrame:
    """(kind, a, b, ca, cb, k, n_a, n_b): pairs of names of different clusters that share features held by at most ``cap`` clusters (None: any number); k as in ``shared_counts``.

    Names and their clusters (``home``) are numbers under 2**31. Pairs are counted in blocks, where a name's cluster and size
    travel as one number.
    """
    counts = holder_counts(features)
    low = features.join(counts.where(under_cap(F.col("n_holders"), cap, cap_inclusive) & (F.col("n_holders") > 1)).select("kind", "feature"), ["kind", "feature"])
    facts = features.groupBy("kind", "name").agg((F.shiftleft(F.count("*"), 32) + F.first("home")).alias("n"))
    if scope == "all":
        over = counts.where(~under_cap(F.col("n_holders"), cap, cap_inclusive)).select("kind", "feature")
        heavy = features.join(over, ["kind", "feature"], "left_semi").groupBy("kind", "name").agg(F.collect_list(F.xxhash64("feature")).alias("heavy"))
        facts = facts.join(heavy, ["kind", "name"], "left")
    if names is not None:
        wanted = names.select("kind", "name").distinct()
        low, facts = (x.join(wanted, ["kind", "name"], "left_semi") for x in (low, facts))
    lists = low.groupBy("kind", "feature").agg(F.collect_list(F.col("name").cast("string")).alias("holders")).where("size(holders) > 1")
    pairs = counted_pairs(lists.select("kind", "holders"), facts.withColumn("name", F.col("name").cast("string")))
    side = lambda x: F.struct(F.col(x).cast("long").alias("name"), F.col(f"n_{x}").bitwiseAND(F.lit((1 << 32) - 1)).alias("home"), F.shiftright(f"n_{x}", 32).alias("n"))
    both = pairs.select("kind", "k", F.least(side("a"), side("b")).alias("l"), F.greatest(side("a"), side("b")).alias("r")).where("l.home <> r.home")
    return both.select("kind", F.col("l.name").alias("a"), F.col("r.name").alias("b"), F.col("l.home").alias("ca"), F.col("r.home").alias("cb"), "k", F.col("l.n").alias("n_a"), F.col("r.n").alias("n_b"))


def feature_sizes(features: DataFrame) -> DataFrame:
    """(kind, name, n): distinct features of each name."""
    return features.groupBy("kind", "name").agg(F.count("*").alias("n"))


def shared_counts(pairs: DataFrame, features: DataFrame, scope: str = "all", cap: int = HOLDER_CAP, cap_inclusive: bool = True) -> DataFrame:
    """``pairs`` with k over all shared features (``all``) or as proposed (``under_cap``).

    Features over the cap are few: each name's own are one short array, and the pair's are their intersection.
    """
    if scope == "under_cap":
        return pairs
    counts = holder_counts(features).where(~under_cap(F.col("n_holders"), cap, cap_inclusive)).select("kind", "feature")
    heavy = features.join(counts, ["kind", "feature"], "left_semi").groupBy("kind", "name").agg(F.collect_set("feature").alias("h"))
    pairs = pairs.join(heavy.select("kind", F.col("name").alias("a"), F.col("h").alias("ha")), ["kind", "a"], "left").join(heavy.select("kind", F.col("name").alias("b"), F.col("h").alias("hb")), ["kind", "b"], "left")
    more = F.when(F.col("ha").isNotNull() & F.col("hb").isNotNull(), F.size(F.array_intersect("ha", "hb"))).otherwise(0)
    return pairs.withColumn("k", F.col("k") + more).drop("ha", "hb")


def with_sizes(pairs: DataFrame, sizes: DataFrame) -> DataFrame:
    """``pairs`` with n_a and n_b."""
    a = sizes.select("kind", F.col("name").alias("a"), F.col("n").alias("n_a"))
    b = sizes.select("kind", F.col("name").alias("b"), F.col("n").alias("n_b"))
    return pairs.join(a, ["kind", "a"]).join(b, ["kind", "b"])


def comparison_cost(features: DataFrame, n_assertions: int, cap: int = HOLDER_CAP, cap_inclusive: bool = True) -> DataFrame:
    """(kind, comparisons, bound): pairs that the index proposes, feature by feature, against the bound of half the cap an assertion and feature."""
    return holder_counts(features).groupBy("kind").agg(comparisons(cap, cap_inclusive)).withColumn("bound", cost_bound(n_assertions, cap))


def comparisons(cap: int = HOLDER_CAP, cap_inclusive: bool = True) -> Column:
    """The pairs that all features with ``n_holders`` propose."""
    n = F.col("n_holders")
    return F.sum(F.when(under_cap(n, cap, cap_inclusive), n * (n - 1) / 2).otherwise(0)).cast("long").alias("comparisons")


def cost_bound(n_assertions: int | Column, cap: int = HOLDER_CAP) -> Column:
    """Half the cap an assertion and feature, by ``kind``."""
    return (F.lit((cap - 1) / 2) * n_assertions * F.when(F.col("kind") == "object", 2).otherwise(1)).cast("double")


def shared_profile(features: DataFrame, names: DataFrame) -> DataFrame:
    """(kind, a, b, k) for all pairs of a few chosen ``names``: shows false friends that share more than true ones."""
    few = features.join(names, ["kind", "name"], "left_semi")
    a, b = few.withColumnRenamed("name", "a"), few.withColumnRenamed("name", "b")
    return a.join(b, ["kind", "feature"]).where("a < b").groupBy("kind", "a", "b").agg(F.count("*").alias("k"))
