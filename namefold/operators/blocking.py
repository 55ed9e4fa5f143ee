"""Other ways to propose pairs: sorted neighbourhood, canopies, all pairs, length bands."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def sorted_neighbourhood_pairs(names: DataFrame, key: str = "name", window: int = 5, run: int = 10_000) -> DataFrame:
    """(a, b, distance) of names at most ``window`` - 1 places apart in the order of ``key`` (then name).

    The order is cut into ranges, of which only the sizes come to the driver, and then into runs of places that also hold
    the last places of the run before; so no task sorts all names, and nothing is joined by name.
    """
    from namefold.operators.cluster import numbered

    run = max(window, run)
    last, place = F.lit(run - window + 1), F.col("id") - 1
    runs = F.when(place % run >= last, F.array(F.floor(place / run), F.floor(place / run) + 1)).otherwise(F.array(F.floor(place / run)))
    placed = numbered(names, key).select("name", place.alias("place"), F.explode(runs).alias("run"))
    within = Window.partitionBy("run").orderBy("place")
    placed = placed.withColumns({f"_{d}": F.lead("name", d).over(within) for d in range(1, window)})
    ahead = [F.struct(F.col(f"_{d}").alias("y"), F.lit(d).alias("distance")) for d in range(1, window)]
    near = placed.select("run", "place", F.col("name").alias("x"), F.explode(F.array(*ahead)).alias("n"))
    near = near.where(F.col("n.y").isNotNull() & ((F.floor(F.col("place") / run) == F.col("run")) | (F.col("place") + F.col("n.distance") >= F.col("run") * run)))
    return near.select(F.least("x", "n.y").alias("a"), F.greatest("x", "n.y").alias("b"), F.col("n.distance").cast("int").alias("distance"))


def token_overlap(names: DataFrame, cap: int = 50) -> DataFrame:
    """(a, b, overlap): Jaccard similarity of the lower-case token sets of names that share a token at most ``cap`` names have.

    Names that share only tokens of more names aren't compared, as features over the cap propose no pairs in the index.
    """
    sets = names.select("name", F.array_distinct(F.filter(F.split(F.lower("name"), " "), lambda x: x != "")).alias("t"))
    each = sets.select("name", F.size("t").alias("n"), F.explode("t").alias("token"))
    rare = each.groupBy("token").agg(F.count("*").alias("h")).where((F.col("h") > 1) & (F.col("h") <= cap)).select("token")
    low = each.join(rare, "token")
    near = low.select(F.col("name").alias("a"), "token").join(low.select(F.col("name").alias("b"), "token"), "token").where("a < b").select("a", "b").distinct()
    near = near.join(sets.select(F.col("name").alias("a"), F.col("t").alias("ta")), "a").join(sets.select(F.col("name").alias("b"), F.col("t").alias("tb")), "b")
    return near.select("a", "b", (F.size(F.array_intersect("ta", "tb")) / F.size(F.array_union("ta", "tb"))).alias("overlap"))


def canopy_pairs(names: DataFrame, loose: float = 0.3, tight: float = 0.6, cap: int = 50, max_rounds: int = 200) -> DataFrame:
    """(canopy, name): overlapping canopies by cheap token overlap.

    Among names not yet taken, every one that no smaller untaken name is tight to opens a canopy of all names loose to
    it, and names tight to it are taken. All such centers of a round open at once, as one after the other would.
    """
    from namefold.plans.lineage import materialize

    near = materialize(token_overlap(names, cap).where(F.col("overlap") >= loose))
    both = materialize(near.union(near.select(F.col("b").alias("a"), F.col("a").alias("b"), "overlap")))
    open_ = materialize(names.select("name").distinct())
    out = None
    for _ in range(max_rounds):
        tied = both.where(F.col("overlap") >= tight).join(open_.select(F.col("name").alias("a")), "a", "left_semi").join(open_.select(F.col("name").alias("b")), "b", "left_semi")
        beaten = tied.where("b < a").select(F.col("a").alias("name")).distinct()
        centers = materialize(open_.join(beaten, "name", "left_anti"))
        members = centers.select(F.col("name").alias("canopy"), "name").union(both.join(centers.select(F.col("name").alias("a")), "a", "left_semi").select(F.col("a").alias("canopy"), F.col("b").alias("name")))
        out = members if out is None else out.union(members)
        gone = tied.join(centers.select(F.col("name").alias("a")), "a", "left_semi").select(F.col("b").alias("name"))
        open_ = materialize(open_.join(centers, "name", "left_anti").join(gone.distinct(), "name", "left_anti"))
        if not open_.limit(1).count():
            return out.distinct()
    raise RuntimeError(f"names are left without a canopy after {max_rounds} rounds")


def all_pairs(names: DataFrame, limit: int = 20_000) -> DataFrame:
    """(a, b) of all names: the recall ceiling and the cost contrast, for at most ``limit`` names."""
    n = names.count()
    if n > limit:
        raise ValueError(f"all pairs of {n} names; the limit is {limit}")
    return names.select(F.col("name").alias("a")).join(names.select(F.col("name").alias("b")), F.col("a") < F.col("b"))


def length_band_pairs(names: DataFrame, distance: int = 2, prefix: int = 3) -> DataFrame:
    """(a, b, d): names with equal first letters whose lengths differ by at most ``distance`` and whose edit distance is no more.

    A band join: each name goes to the bins of its length and up to ``distance`` longer, an equi-join on bin and prefix.
    """
    base = names.select("name", F.substring("name", 1, prefix).alias("p"), F.length("name").alias("l"))
    wide = base.withColumn("bin", F.explode(F.sequence(F.col("l"), F.col("l") + distance)))
    a = wide.select(F.col("name").alias("a"), "p", "bin", F.col("l").alias("la"))
    b = base.select(F.col("name").alias("b"), "p", F.col("l").alias("bin"), F.col("l").alias("lb"))
    near = a.join(b, ["p", "bin"]).where("a <> b and (la < lb or a < b)")
    near = near.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), F.levenshtein("a", "b").alias("d")).where(F.col("d") <= distance)
    return near.distinct()
