"""Union-find over link tables too large for one machine."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from namefold.llm.shared import cut, lean


def _contracted(whole: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Union-find over the links of a part: each of its nodes with the smallest one it reaches there. ``whole``: the part has all links; then smallest nodes have a row too."""
    names = ["node", "component"] if whole else ["u", "v"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        up: dict[int, int] = {}

        def root(x: int) -> int:
            while (p := up.setdefault(x, x)) != x:
                up[x] = up[p]
                x = p
            return x

        def flush() -> pa.RecordBatch:
            pairs = [(x, r) for x in up if (r := root(x)) != x or whole]
            return pa.RecordBatch.from_arrays([pa.array([p[i] for p in pairs], pa.int64()) for i in (0, 1)], names=names)

        for batch in batches:
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                a, b = root(a), root(b)
                if a != b:
                    up[max(a, b)] = min(a, b)
            if len(up) > 2_000_000 and not whole:
                yield flush()
                up.clear()
        yield flush()

    return run


def connected(links: DataFrame, max_rounds: int = 60, few: int = 1 << 18) -> DataFrame:
    """(node, component) of all nodes in ``links`` (columns u, v, long, not null); component is the smallest node reachable.

    Parts contract their own links first. Where they leave at most ``few`` links (4 MB), one task contracts these.
    Of more, every node hands its larger neighbours to its smallest one and its smaller neighbours among themselves (the
    two star operations), which ends after a few rounds. Each round is written to the shared folder. Self-links and
    repeated links do no harm; an empty table gives none.
    """
    e = cut(links.select(F.col("u").cast("long"), F.col("v").cast("long")).where("u <> v").mapInArrow(lean(_contracted(False)), "u long, v long"))
    if e.count() <= few:
        return cut(e.coalesce(1).mapInArrow(lean(_contracted(True)), "node long, component long"))
    e = cut(e.distinct())
    for _ in range(max_rounds):
        state = e.groupBy("u").agg(F.count("*").alias("n"), F.min("v").alias("v"))
        rough = state.where("n > 1").limit(1).count() or e.select(F.col("v").alias("w")).distinct().join(e.select(F.col("u").alias("w")), "w", "left_semi").limit(1).count()
        if not rough:
            return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(e.select(F.col("v").alias("node"), F.col("v").alias("component"))).distinct()
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        e = cut(small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v"))).distinct())
    raise RuntimeError("components did not settle")
