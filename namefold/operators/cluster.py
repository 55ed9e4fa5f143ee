"""The clustering loop: index, compare, merge the best, rewrite, repeat until nothing merges."""

from __future__ import annotations

import itertools
import math
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.functions.strings import string_posterior
from namefold.functions.urn import URN_SCALE, log_odds
from namefold.operators.assertions import build_names, dedup_assertions
from namefold.operators.cosine import cosine_pairs
from namefold.operators.features import collapsed_features
from namefold.operators.index import HOLDER_CAP, cluster_pairs, feature_sizes
from namefold.operators.matching import greedy_matching
from namefold.operators.score import score_joint, score_strings, score_urn
from namefold.plans.lineage import materialize


@dataclass
class RunStats:
    """What a run did: rounds that merged; of each round the merges, the cluster pairs compared and the seconds.

    ``open_merges``: merges that a run stopped by ``max_rounds`` would have made next.
    """

    rounds: int = 0
    merges: list[int] = field(default_factory=list)
    pairs: list[int] = field(default_factory=list)
    seconds: list[float] = field(default_factory=list)
    open_merges: int = 0


def numbered(names: DataFrame, key: str = "name") -> DataFrame:
    """(id, name): ``name`` strings numbered in the order of ``key`` (then name), without one task that sorts them all."""
    spark, by = names.sparkSession, list(dict.fromkeys([key, "name"]))
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = materialize(names.select(*by).repartitionByRange(n, *by).withColumn("_range", F.spark_partition_id()))
    start, before = 0, []
    for r in sorted(dealt.groupBy("_range").count().collect()):
        before.append((r["_range"], start))
        start += r["count"]
    before = spark.createDataFrame(before, "_range int, _start long")
    inside = F.row_number().over(Window.partitionBy("_range").orderBy(*by))
    return materialize(dealt.join(F.broadcast(before), "_range").select((F.col("_start") + inside).alias("id"), "name"))


def spelled(df: DataFrame, ids: DataFrame, *columns: str) -> DataFrame:
    """``df`` with numbers in ``columns`` as names."""
    for c in columns:
        df = df.withColumnRenamed(c, "_id").join(ids.select(F.col("id").alias("_id"), F.col("name").alias(c)), "_id").drop("_id")
    return df


def numbers_of(df: DataFrame, ids: DataFrame, *columns: str) -> DataFrame:
    """``df`` with names in ``columns`` as numbers."""
    for c in columns:
        df = df.withColumnRenamed(c, "_name").join(ids.select(F.col("name").alias("_name"), F.col("id").alias(c)), "_name").drop("_name")
    return df


def initial_clusters(names: DataFrame) -> DataFrame:
    """Every name in a cluster of its own, called by itself."""
    return names.select("kind", "name", F.col("name").alias("cluster"))


def relabel(labels: DataFrame, merges: DataFrame) -> DataFrame:
    """Labels after merging c1 and c2: the smaller one names the cluster."""
    into = merges.select("kind", F.col("c2").alias("cluster"), F.col("c1").alias("_to"))
    return labels.join(into, ["kind", "cluster"], "left").select("kind", "name", F.coalesce("_to", "cluster").alias("cluster"))


def collapse(assertions: DataFrame, labels: DataFrame) -> DataFrame:
    """Assertions rewritten by cluster names, as a set: what was said of one name is now said of its cluster."""
    objects = labels.where("kind = 'object'").select("name", "cluster")
    relations = labels.where("kind = 'relation'").select("name", "cluster")
    out = assertions.select("rel", "arg1", "arg2")
    for c, by in (("rel", relations), ("arg1", objects), ("arg2", objects)):
        out = out.join(by.select(F.col("name").alias(c), F.col("cluster").alias("_c")), c, "left").withColumn(c, F.coalesce("_c", c)).drop("_c")
    return out.select("rel", "arg1", "arg2").distinct()




def _strings(pairs: DataFrame, names: DataFrame | None) -> DataFrame:
    """``pairs`` with p_string and string_ratio; a and b may be numbers that ``names`` (id, name) spells."""
    if names is None:
        return score_strings(pairs)
    kept = pairs.withColumnsRenamed({"a": "_a", "b": "_b"})
    written = spelled(kept.withColumns({"a": F.col("_a"), "b": F.col("_b")}), names, "a", "b")
    return score_strings(written).drop("a", "b").withColumnsRenamed({"_a": "a", "_b": "b"})


def _scored(pairs: DataFrame, names: DataFrame | None, model: str, scale: int, prior: str, mode: str) -> DataFrame:
    """(…, log_ratio) of pairs under a model."""
    if model == "string":
        return _strings(pairs, names).withColumnRenamed("string_ratio", "log_ratio")
    if model == "urn":
        return score_urn(pairs, scale, prior, memo=True).withColumnRenamed("urn_ratio", "log_ratio")
    return score_joint(_strings(score_urn(pairs, scale, prior, memo=True), names), mode).withColumnRenamed("joint_ratio", "log_ratio")


def _bar(bars: dict[str, float]):
    """The threshold of a row's kind, as a logarithm."""
    return F.coalesce(*[F.when(F.col("kind") == k, F.lit(v)) for k, v in bars.items()], F.lit(math.inf))


def _promising(pairs: DataFrame, clusters: DataFrame | None, scale: int, prior: str, mode: str, bars: dict[str, float]) -> tuple[DataFrame, int]:
    """(kind, c1, c2) of the cluster pairs in ``pairs`` that would reach their bar if all their names were equal, and the number of all.

    ``clusters`` (kind, cluster, members), None where each name is alone. Cross pairs that share nothing have urn evidence
    against them and can add no more than equal strings do. So most pairs need neither their cross pairs nor any strings.
    """
    equal = string_posterior(F.lit(1.0))
    best = score_joint(score_urn(pairs, scale, prior, memo=True).withColumn("p_string", equal), mode)
    groups = best.groupBy("kind", "c1", "c2").agg(F.sum("joint_ratio").alias("most"), F.count("*").alias("shared"))
    if clusters is not None:
        for c in ("c1", "c2"):
            groups = groups.join(clusters.select("kind", F.col("cluster").alias(c), F.col("members").alias(f"m_{c}")), ["kind", c])
        groups = groups.withColumn("most", F.col("most") + (F.col("m_c1") * F.col("m_c2") - F.col("shared")) * log_odds(equal) * F.lit(2 if mode == "literal" else 1))
    groups = materialize(groups.select("kind", "c1", "c2", "most"))
    return groups.where(F.col("most") >= _bar(bars) - 1e-6).select("kind", "c1", "c2"), groups.count()


def round_scores(
    assertions: DataFrame, labels: DataFrame, *, model: str = "joint", kinds: tuple[str, ...] = ("object", "relation"), mutual: bool = True, cap: int | None = HOLDER_CAP, cap_inclusive: bool = True, comparable: DataFrame | None = None,
    scale: int = URN_SCALE, prior: str = "published", mode: str = "literal", k_scope: str = "all", linkage: str = "pairwise", first: bool = False, touched: DataFrame | None = None, bars: dict[str, float] | None = None, names: DataFrame | None = None,
) -> tuple[DataFrame, int]:
    """(kind, c1, c2, log_ratio) of cluster pairs that share a feature under the cap, by the present labels, and how many pairs were compared.

    ``linkage="pairwise"`` multiplies the evidence of all cross pairs of names, those that share nothing included.
    ``"union"`` looks at a cluster as one name with all features, and takes its best string similarity. ``touched``
    (kind, cluster) limits the work to cluster pairs with a member in it. ``first`` marks labels still all alone. With
    ``bars`` (log threshold by kind) pairs that can't reach them may be left out. Names are numbers that ``names`` (id, name) spells.
    """
    features = materialize(collapsed_features(assertions, None if first else labels, kinds, mutual))
    if model == "cosine":
        scores = materialize(_cosine_scores(features, cap, comparable))
        return scores, scores.count()
    if linkage == "union":
        features = features.select("kind", F.col("home").alias("name"), "feature", "home").distinct()
    sizes = materialize(feature_sizes(features))
    allowed = comparable
    if linkage == "union" and comparable is not None:
        allowed = labels.join(comparable.select("kind", "name"), ["kind", "name"], "left_semi").select("kind", F.col("cluster").alias("name")).distinct()
    pairs = cluster_pairs(features, cap, cap_inclusive, allowed, k_scope)
    if touched is not None:
        hot = touched.select("kind", F.col("cluster").alias("_t"))
        near_a = pairs.join(hot, (pairs["kind"] == hot["kind"]) & (pairs["ca"] == hot["_t"]), "left_semi")
        near_b = pairs.join(hot, (pairs["kind"] == hot["kind"]) & (pairs["cb"] == hot["_t"]), "left_semi")
        pairs = near_a.unionByName(near_b).distinct()
    pairs = materialize(pairs)
    ends = [F.least("ca", "cb").alias("c1"), F.greatest("ca", "cb").alias("c2")]
    named = pairs.select(*[c for c in pairs.columns if c not in ("ca", "cb")], *(ends if linkage != "union" else [F.least("a", "b").alias("c1"), F.greatest("a", "b").alias("c2")]))
    prune = model == "joint" and bars is not None
    if linkage == "union" or first:
        n = None
        if prune:
            hopeful, n = _promising(named, None, scale, prior, mode, bars)
            named = named.join(hopeful, ["kind", "c1", "c2"], "left_semi")
        scored = _union_scored(named, labels, names, model, scale, prior, mode) if linkage == "union" else _scored(named, names, model, scale, prior, mode)
        return materialize(scored.select("kind", "c1", "c2", "log_ratio")), pairs.count() if n is None else n
    members = labels.join(sizes, ["kind", "name"])
    if comparable is not None:
        members = members.join(comparable.select("kind", "name"), ["kind", "name"], "left_semi")
    members, n = materialize(members), None
    if prune:
        candidates, n = _promising(named, members.groupBy("kind", "cluster").agg(F.count("*").alias("members")), scale, prior, mode, bars)
    else:
        candidates = named.select("kind", "c1", "c2").distinct()
    one = members.select("kind", F.col("name").alias("m1"), F.col("cluster").alias("c1"), F.col("n").alias("n1"))
    two = members.select("kind", F.col("name").alias("m2"), F.col("cluster").alias("c2"), F.col("n").alias("n2"))
    cross = candidates.join(one, ["kind", "c1"]).join(two, ["kind", "c2"])
    swap = F.col("m1") > F.col("m2")
    cross = cross.select("kind", "c1", "c2", F.least("m1", "m2").alias("a"), F.greatest("m1", "m2").alias("b"), F.when(swap, F.col("n2")).otherwise(F.col("n1")).alias("n_a"), F.when(swap, F.col("n1")).otherwise(F.col("n2")).alias("n_b"))
    cross = cross.join(pairs.select("kind", "a", "b", "k"), ["kind", "a", "b"], "left").withColumn("k", F.coalesce("k", F.lit(0).cast("long")))
    scores = materialize(_scored(cross, names, model, scale, prior, mode).groupBy("kind", "c1", "c2").agg(F.sum("log_ratio").alias("log_ratio")))
    return scores, scores.count() if n is None else n


def _union_scored(pairs: DataFrame, labels: DataFrame, names: DataFrame | None, model: str, scale: int, prior: str, mode: str) -> DataFrame:
    """Scores of cluster pairs taken as single names; the strings' similarity is the best of their members'."""
    if model == "urn":
        return _scored(pairs, names, model, scale, prior, mode)
    ma = labels.select("kind", F.col("cluster").alias("ca"), F.col("name").alias("a"))
    mb = labels.select("kind", F.col("cluster").alias("cb"), F.col("name").alias("b"))
    cross = pairs.select("kind", F.col("a").alias("ca"), F.col("b").alias("cb")).join(ma, ["kind", "ca"]).join(mb, ["kind", "cb"])
    best = _strings(cross, names).groupBy("kind", F.col("ca").alias("a"), F.col("cb").alias("b")).agg(F.max("p_string").alias("p_string"), F.max("string_ratio").alias("string_ratio"))
    out = pairs.join(best, ["kind", "a", "b"])
    if model == "string":
        return out.withColumnRenamed("string_ratio", "log_ratio")
    return score_joint(score_urn(out, scale, prior, memo=True), mode).withColumnRenamed("joint_ratio", "log_ratio")


def _cosine_scores(features: DataFrame, cap: int | None, comparable: DataFrame | None) -> DataFrame:
    """Cosine of clusters' union vectors, as (kind, c1, c2, log_ratio) with the cosine's logarithm."""
    union, homes = features.select("kind", F.col("home").cast("string").alias("name"), "feature").distinct(), None
    if comparable is not None:
        homes = features.join(comparable.select("kind", "name"), ["kind", "name"], "left_semi").select("kind", F.col("home").cast("string").alias("name")).distinct()
    a, b = F.col("a").cast("long"), F.col("b").cast("long")
    return cosine_pairs(union, cap=cap, names=homes).select("kind", F.least(a, b).alias("c1"), F.greatest(a, b).alias("c2"), F.log("cosine").alias("log_ratio"))


def fold(
    assertions: DataFrame, *, kinds: tuple[str, ...] = ("object", "relation"), model: str = "joint", threshold: float | dict[str, float] = 3.0, cap: int | None = HOLDER_CAP, cap_inclusive: bool = True, min_count: int = 25, mutual: bool = True,
    max_rounds: int | None = None, linkage: str = "pairwise", filters: tuple = (), scale: int = URN_SCALE, prior: str = "published", mode: str = "literal", k_scope: str = "all", delta: bool = False, alternate: bool = False,
) -> tuple[DataFrame, RunStats]:
    """Cluster the names of ``assertions`` (rel, arg1, arg2) until no pair scores ``threshold``; returns (kind, name, cluster) and RunStats.

    ``threshold`` is a ratio (a cosine for that model), one for all or one a kind. Only names with ``min_count``
    assertions are compared, where they share a feature of at most ``cap`` clusters (None: any). ``max_rounds`` stops after so many rounds that merge, and RunStats then says how many merges
    were open. ``filters`` are functions (scores, assertions, labels) -> scores that veto pairs.
    ``delta`` re-scores only pairs near a merge since their last scoring. ``alternate`` merges objects and relations in
    turn. Inside, names are numbers in the order of the strings, so rounds move and compare no strings but those of
    promising pairs. Each round starts from files in the checkpoint folder; only counts come to the driver.
    """
    written = materialize(dedup_assertions(assertions, keep_count=False))
    ids = numbered(written.select(F.explode(F.array("rel", "arg1", "arg2")).alias("name")).distinct())
    assertions = written
    for c in ("rel", "arg1", "arg2"):
        assertions = assertions.join(ids.select(F.col("name").alias(c), F.col("id").alias(f"_{c}")), c).drop(c)
    assertions = materialize(assertions.select(*[F.col(f"_{c}").alias(c) for c in ("rel", "arg1", "arg2")]))
    names = materialize(build_names(assertions))
    comparable = materialize(names.where(F.col("freq") >= min_count).select("kind", "name").where(F.col("kind").isin(*kinds)))
    labels = materialize(initial_clusters(names.where(F.col("kind").isin("object", "relation"))))
    stats = RunStats()
    bars = {k: math.log(threshold[k] if isinstance(threshold, dict) else threshold) for k in kinds}
    turns = [(k,) for k in kinds] if alternate else [kinds]
    known: dict[tuple[str, ...], DataFrame] = {}  # delta: what each turn scored last
    touched: dict[tuple[str, ...], DataFrame] = {}  # and what has been merged nearby since then
    idle = 0
    for number in itertools.count():
        began = time.time()
        now = turns[number % len(turns)]
        fresh = not delta or now not in known
        if fresh or now in touched:
            scores, compared = round_scores(
                assertions, labels, model=model, kinds=now, mutual=mutual, cap=cap, cap_inclusive=cap_inclusive, comparable=comparable, scale=scale, prior=prior, mode=mode, k_scope=k_scope, linkage=linkage,
                first=stats.rounds == 0, touched=None if fresh else touched[now], bars=bars, names=ids,
            )
            scores = scores.where(F.round("log_ratio", 9) >= _bar(bars))
            if not fresh:
                near = touched.pop(now).select("kind", "cluster")
                old = known[now].join(near.withColumnRenamed("cluster", "c1"), ["kind", "c1"], "left_anti").join(near.withColumnRenamed("cluster", "c2"), ["kind", "c2"], "left_anti")
                scores = scores.unionByName(old)
        else:
            scores, compared = known[now], 0
        if delta:
            known[now] = scores = materialize(scores)
        if filters:
            said, shown = spelled(scores, ids, "c1", "c2"), materialize(spelled(labels, ids, "name", "cluster"))
            for veto in filters:
                said = veto(said, written, shown)
            scores = numbers_of(said, ids, "c1", "c2")
        merges = materialize(greedy_matching(scores, min(bars.values())))
        n = merges.count()
        stats.pairs.append(compared)
        stats.merges.append(n)
        stats.seconds.append(time.time() - began)
        if n and max_rounds is not None and stats.rounds >= max_rounds:
            stats.open_merges = n
            break
        if n == 0:
            idle += 1
            if idle == len(turns):
                break
            continue
        idle = 0
        before = labels
        labels = materialize(relabel(labels, merges))
        stats.rounds += 1
        if delta:
            near = materialize(_touched(assertions, before, labels, merges, kinds, mutual))
            for turn in known:
                touched[turn] = touched[turn].unionByName(near).distinct() if turn in touched else near
    return materialize(spelled(labels, ids, "name", "cluster")), stats


def _touched(assertions: DataFrame, before: DataFrame, labels: DataFrame, merges: DataFrame, kinds: tuple[str, ...], mutual: bool) -> DataFrame:
    """Clusters whose features, sizes or holders' counts a merge has changed: the merged, and all holders of features that mention or have them."""
    merged = merges.select("kind", F.col("c1").alias("cluster")).distinct()
    now = collapsed_features(assertions, labels, kinds, mutual)
    then = collapsed_features(assertions, before, kinds, mutual)
    changed = now.select("kind", "feature", "home").exceptAll(then.select("kind", "feature", "home")).unionByName(then.select("kind", "feature", "home").exceptAll(now.select("kind", "feature", "home")))
    near = now.join(changed.select("kind", "feature").distinct(), ["kind", "feature"], "left_semi").select("kind", F.col("home").alias("cluster"))
    return merged.unionByName(near).unionByName(changed.select("kind", F.col("home").alias("cluster"))).distinct()


def cluster_table(labels: DataFrame) -> DataFrame:
    """(kind, cluster, names): clusters of two names or more, as sorted lists."""
    return labels.groupBy("kind", "cluster").agg(F.sort_array(F.collect_set("name")).alias("names")).where("size(names) > 1")


def canonical_names(labels: DataFrame, names: DataFrame) -> DataFrame:
    """(kind, cluster, name): each cluster's most frequent name; of equal ones the first."""
    best = F.min(F.struct((-F.col("freq")).alias("f"), "name"))["name"]
    return labels.join(names, ["kind", "name"]).groupBy("kind", "cluster").agg(best.alias("name"))


def connected_names(pairs: DataFrame, max_rounds: int = 100) -> DataFrame:
    """(kind, name, cluster): transitive closure of a pair list (kind, a, b), each named by its smallest member.

    Every node takes the smallest label around it and then its label's label, until nothing changes.
    """
    edges = materialize(pairs.select("kind", F.col("a").alias("u"), F.col("b").alias("v")).union(pairs.select("kind", F.col("b"), F.col("a"))).distinct())
    state = materialize(edges.select("kind", "u").distinct().withColumn("cluster", F.col("u")))
    for _ in range(max_rounds):
        heard = edges.join(state.select("kind", F.col("u").alias("v"), "cluster"), ["kind", "v"]).groupBy("kind", "u").agg(F.min("cluster").alias("m"))
        step = state.join(heard, ["kind", "u"]).select("kind", "u", F.least("cluster", "m").alias("cluster"), F.col("cluster").alias("old"))
        hop = step.select("kind", F.col("u").alias("cluster"), F.col("cluster").alias("jump"))
        new = materialize(step.join(hop, ["kind", "cluster"], "left").select("kind", "u", F.least("cluster", F.coalesce("jump", "cluster")).alias("cluster"), "old"))
        state = new.select("kind", "u", "cluster")
        if not new.where("cluster <> old").limit(1).count():
            return state.withColumnRenamed("u", "name")
    raise RuntimeError(f"names did not settle in {max_rounds} rounds")
