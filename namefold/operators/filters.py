"""Vetoes: pairs that look alike but can't be one thing."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.functions.combine import coordination_score
from namefold.operators.index import HOLDER_CAP, sized_pairs
from namefold.operators.score import name_similarity
from namefold.plans.choices import small_side


def function_values(assertions: DataFrame, functions: DataFrame) -> DataFrame:
    """(name, rel, side, value): values of names under functional relations.

    ``functions``: (rel, kind, key_side), kind ``functional`` or ``one_to_one``. The key side holds the name; a one-to-one
    relation is also read the other way.
    """
    f = small_side(functions, functions.count())
    held = assertions.select("rel", "arg1", "arg2").join(f, "rel")
    sides = F.when(F.col("kind") == "one_to_one", F.array(F.lit(1), F.lit(2))).otherwise(F.array(F.col("key_side").cast("int")))
    held = held.withColumn("side", F.explode(sides))
    return held.select(F.when(F.col("side") == 1, F.col("arg1")).otherwise(F.col("arg2")).alias("name"), "rel", "side", F.when(F.col("side") == 1, F.col("arg2")).otherwise(F.col("arg1")).alias("value")).distinct()


def function_vetoes(pairs: DataFrame, values: DataFrame, match_threshold: float = 0.9) -> DataFrame:
    """(a, b) of ``pairs`` (a, b) where under some relation both have values and none of one is like any of the other."""
    va = values.select(F.col("name").alias("a"), "rel", "side", F.col("value").alias("x"))
    vb = values.select(F.col("name").alias("b"), "rel", "side", F.col("value").alias("y"))
    both = pairs.select("a", "b").distinct().join(va, "a").join(vb, ["b", "rel", "side"])
    # values are few next to pairs of names: each two are compared once
    alike = both.select("x", "y").distinct().withColumn("sim", name_similarity(F.lit("object"), F.col("x"), F.col("y")))
    best = both.join(alike, ["x", "y"]).groupBy("a", "b", "rel", "side").agg(F.max("sim").alias("best"))
    return best.where(F.col("best") < match_threshold).select("a", "b").distinct()


def function_filter(pairs: DataFrame, assertions: DataFrame, functions: DataFrame, match_threshold: float = 0.9) -> DataFrame:
    """``pairs`` (a, b, ...) of objects without those that a functional relation tells apart."""
    return pairs.join(function_vetoes(pairs, function_values(assertions, functions), match_threshold), ["a", "b"], "left_anti")


def cluster_function_filter(functions: DataFrame, match_threshold: float = 0.9):
    """The function filter for ``fold``: a cluster's values are those of all its members, relations are read by cluster."""

    def veto(scores: DataFrame, assertions: DataFrame, labels: DataFrame) -> DataFrame:
        values = function_values(assertions, expand_functions(functions, labels))
        objects = labels.where("kind = 'object'").select("name", "cluster")
        values = values.join(objects, "name").select(F.col("cluster").alias("name"), F.lit("f").alias("r0"), "rel", "side", "value").drop("r0").distinct()
        pairs = scores.where("kind = 'object'").select(F.col("c1").alias("a"), F.col("c2").alias("b"))
        bad = function_vetoes(pairs, values, match_threshold).select(F.lit("object").alias("kind"), F.col("a").alias("c1"), F.col("b").alias("c2"))
        return scores.join(bad, ["kind", "c1", "c2"], "left_anti")

    return veto


def expand_functions(functions: DataFrame, labels: DataFrame) -> DataFrame:
    """The functions and all names merged with one of them."""
    rel = labels.where("kind = 'relation'")
    mine = functions.join(rel.select(F.col("name").alias("rel"), "cluster"), "rel")
    more = mine.drop("rel").join(rel.select(F.col("name").alias("rel"), "cluster"), "cluster").select("rel", "kind", "key_side")
    return functions.select("rel", "kind", "key_side").union(more).distinct()


def functionality_score(assertions: DataFrame) -> DataFrame:
    """(rel, side, names, single, score): share of names on a side that have one value; candidates for functions, never applied by itself."""
    both = assertions.select("rel", F.explode(F.array(F.struct(F.lit(1).alias("side"), F.col("arg1").alias("name"), F.col("arg2").alias("value")), F.struct(F.lit(2).alias("side"), F.col("arg2").alias("name"), F.col("arg1").alias("value")))).alias("s"))
    values = both.groupBy("rel", "s.side", "s.name").agg(F.count_distinct("s.value").alias("n"))
    out = values.groupBy("rel", "side").agg(F.count("*").alias("names"), F.sum(F.when(F.col("n") == 1, 1).otherwise(0)).alias("single"))
    return out.withColumn("score", F.col("single") / F.col("names"))


def feature_boost(pairs: DataFrame, assertions: DataFrame, functions: DataFrame, weight: float = 2.0) -> DataFrame:
    """``pairs`` with ``k`` raised by ``weight - 1`` for each shared value of a functional relation (off by default; evidence for, not against)."""
    values = function_values(assertions, functions)
    va, vb = values.withColumnRenamed("name", "a"), values.withColumnRenamed("name", "b")
    shared = pairs.select("a", "b").distinct().join(va, "a").join(vb, ["b", "rel", "side", "value"]).groupBy("a", "b").agg(F.count("*").alias("f"))
    return pairs.join(shared, ["a", "b"], "left").withColumn("k_weighted", F.col("k") + (weight - 1) * F.coalesce("f", F.lit(0))).drop("f")


def boosted_pairs(features: DataFrame, assertions: DataFrame, functions: DataFrame, weight: float = 2.0, cap: int = HOLDER_CAP) -> DataFrame:
    """``sized_pairs(features, cap)`` of objects with k_weighted as ``feature_boost`` adds it: a name's values travel with its size, so no pair is moved."""
    values = function_values(assertions, functions).groupBy("name").agg(F.collect_set(F.xxhash64("rel", "side", "value")).alias("values"))
    pairs = sized_pairs(features, cap, values=values.select(F.lit("object").alias("kind"), "name", "values"))
    return pairs.withColumn("k_weighted", F.col("k") + (weight - 1) * F.col("f")).drop("f")


def phrase_hits(corpus: DataFrame, phrases: DataFrame, unit: str = "document", longest: int = 5, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(phrase, n): hits of each phrase (lower-case words, single blanks) in a corpus, all in one scan.

    Every run of up to ``longest`` words that is a phrase counts, by document or by occurrence. Phrases that never occur
    have 0.
    """
    words = corpus.select(F.col(key).alias("_k"), F.filter(F.split(F.regexp_replace(F.lower(F.col(text)), r"[^\p{L}\p{N}#]+", " "), " "), lambda x: x != "").alias("w")).where("size(w) > 0")
    runs = F.flatten(F.transform(F.sequence(F.lit(1), F.size("w")), lambda i: F.transform(F.sequence(F.lit(1), F.least(F.lit(longest), F.size("w") - i + 1)), lambda m: F.array_join(F.slice(F.col("w"), i, m), " "))))
    wanted = phrases.select("phrase").distinct()
    found = words.select("_k", F.explode(runs).alias("phrase")).join(wanted, "phrase", "left_semi")
    counted = found.groupBy("phrase").agg((F.count_distinct("_k") if unit == "document" else F.count("*")).alias("n"))
    return wanted.join(counted, "phrase", "left").select("phrase", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


CONJUNCTIONS = {"en": "and", "de": "und", "fr": "et", "es": "y"}


def _plain(c):
    return F.trim(F.regexp_replace(F.lower(c), r"[^\p{L}\p{N}#]+", " "))


def coordination_scores(pairs: DataFrame, corpus: DataFrame, conj: str = "and", unit: str = "document", symmetric: bool = False, longest: int = 7) -> DataFrame:
    """``pairs`` (a, b) with both, first, second (hits of "a conj b" and of the single names) and score.

    Names that are said together, "a and b", are seldom one thing. ``symmetric`` adds the hits of "b conj a". Every phrase
    of all pairs is counted in one scan of the corpus; candidates come before, so the phrase list stays their size.
    """
    p = pairs.select("a", "b").distinct().withColumns({"pa": _plain(F.col("a")), "pb": _plain(F.col("b"))})
    p = p.withColumns({"pab": F.concat_ws(f" {conj} ", "pa", "pb"), "pba": F.concat_ws(f" {conj} ", "pb", "pa")})
    phrases = p.select(F.explode(F.array("pa", "pb", "pab", "pba")).alias("phrase")).distinct()
    hits = phrase_hits(corpus, phrases, unit, longest)
    for c in ("pa", "pb", "pab", "pba"):
        p = p.join(hits.select(F.col("phrase").alias(c), F.col("n").alias(f"n_{c}")), c)
    both = F.col("n_pab") + (F.col("n_pba") if symmetric else F.lit(0))
    return p.select("a", "b", both.alias("both"), F.col("n_pa").alias("first"), F.col("n_pb").alias("second")).withColumn("score", coordination_score(F.col("both"), F.col("first"), F.col("second")))


def coordination_filter(pairs: DataFrame, scores: DataFrame, threshold: float) -> DataFrame:
    """``pairs`` without those whose coordination score is above ``threshold``; unknown scores veto nothing."""
    return pairs.join(scores.where(F.col("score") > threshold).select("a", "b"), ["a", "b"], "left_anti")


def cluster_coordination_filter(corpus: DataFrame, threshold: float, conj: str = "and", unit: str = "document", longest: int = 7):
    """The coordination filter for ``fold``: a cluster pair goes if any pair of their names is coordinated above the threshold."""

    def veto(scores: DataFrame, assertions: DataFrame, labels: DataFrame) -> DataFrame:
        objects = labels.where("kind = 'object'").select("name", "cluster")
        m1 = objects.select(F.col("name").alias("a"), F.col("cluster").alias("c1"))
        m2 = objects.select(F.col("name").alias("b"), F.col("cluster").alias("c2"))
        pairs = scores.where("kind = 'object'").select("c1", "c2").join(m1, "c1").join(m2, "c2")
        found = coordination_scores(pairs, corpus, conj, unit, True, longest).where(F.col("score") > threshold)
        bad = pairs.join(found.select("a", "b"), ["a", "b"], "left_semi").select(F.lit("object").alias("kind"), "c1", "c2").distinct()
        return scores.join(bad, ["kind", "c1", "c2"], "left_anti")

    return veto


def veto_overlap(one: DataFrame, two: DataFrame) -> DataFrame:
    """One row: how many pairs (a, b) each filter vetoes and how many both do."""
    a, b = one.select("a", "b").distinct().withColumn("in_one", F.lit(1)), two.select("a", "b").distinct().withColumn("in_two", F.lit(1))
    return a.join(b, ["a", "b"], "full").agg(F.count("in_one").alias("first"), F.count("in_two").alias("second"), F.coalesce(F.sum(F.when(F.col("in_one").isNotNull() & F.col("in_two").isNotNull(), 1).otherwise(0)), F.lit(0)).alias("both"))
