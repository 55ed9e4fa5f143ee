"""One round of greedy merging: a matching over the scored pairs, best first, each cluster used once."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.plans.lineage import materialize

EDGE = "kind string, c1 {t}, c2 {t}, log_ratio double"
LOCAL_EDGES = 200_000


def greedy_matching_local(scores: DataFrame) -> DataFrame:
    """The sequential scan, one task per kind; for small tails and tests. Order: score down, then c1, c2 up."""

    def scan(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["log_ratio", "c1", "c2"], ascending=[False, True, True], kind="stable")
        used, keep = set(), []
        for a, b in zip(pdf["c1"], pdf["c2"], strict=True):
            ok = a not in used and b not in used
            keep.append(ok)
            if ok:
                used.update((a, b))
        return pdf[pd.Series(keep, index=pdf.index, dtype=bool)]

    return scores.groupBy("kind").applyInPandas(scan, scores.schema)


def greedy_matching(scores: DataFrame, log_threshold: float, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(kind, c1, c2, log_ratio): the pairs that a scan of the sorted list would merge, without sorting the list.

    An edge that is the best of both its ends is always taken by the scan. All such edges are taken at once, their ends
    removed, and the rest looked at again. When at most ``local_edges`` are left, one task per kind finishes them.
    Scores are rounded first, so that a sum's order can't turn a tie.
    """
    edges = materialize(scores.select("kind", F.least("c1", "c2").alias("c1"), F.greatest("c1", "c2").alias("c2"), F.round("log_ratio", 9).alias("log_ratio")).where(F.col("log_ratio") >= log_threshold))
    taken = None
    while True:
        left = edges.count()
        if left <= local_edges:
            last = greedy_matching_local(edges)
            return last if taken is None else taken.unionByName(last)
        ends = edges.select("kind", F.explode(F.array("c1", "c2")).alias("end"), "c1", "c2", "log_ratio")
        best = ends.groupBy("kind", "end").agg(F.min(F.struct(-F.col("log_ratio"), "c1", "c2")).alias("m")).select("kind", F.col("m.c1").alias("c1"), F.col("m.c2").alias("c2"))
        both = best.groupBy("kind", "c1", "c2").agg(F.count("*").alias("n")).where("n = 2").select("kind", "c1", "c2")
        now = materialize(edges.join(both, ["kind", "c1", "c2"], "left_semi"))
        taken = now if taken is None else taken.unionByName(now)
        used = now.select("kind", F.explode(F.array("c1", "c2")).alias("u"))
        rest = edges.join(used.withColumnRenamed("u", "c1"), ["kind", "c1"], "left_anti").join(used.withColumnRenamed("u", "c2"), ["kind", "c2"], "left_anti")
        edges = materialize(rest.select("kind", "c1", "c2", "log_ratio"))
