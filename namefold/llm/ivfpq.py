"""Approximate nearest neighbours: inverted lists of coarse centroids, product-quantised residuals, exact reranking.

Centroids and codebooks are fitted on a bounded sample. Every vector is indexed: its list, and a code of its residual.
There are more lists the more vectors there are. How many of them a query visits is measured on the sample: as many as
hold the wanted share of the sample's own true neighbours. Codes are ranked there by a table of partial distances of the
query's residual, the best ``per_list`` of each list and then ``shortlist`` of the query are kept, and those are ranked
again by exact distances.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.llm.shared import cut


def kmeans(points: np.ndarray, k: int, rounds: int, seed: int) -> np.ndarray:
    """Centroids of Lloyd's rounds from a random start; empty cells move to the points worst served."""
    draw = np.random.default_rng(seed)
    k = min(k, len(points))
    centers = points[draw.choice(len(points), k, replace=False)].copy()
    for _ in range(rounds):
        near, far = nearest(points, centers)
        n = np.bincount(near, minlength=k)
        total = np.zeros_like(centers)
        np.add.at(total, near, points)
        centers = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], centers)
        if (n == 0).any():
            centers[n == 0] = points[np.argsort(-far)[: int((n == 0).sum())]]
    return centers


def nearest(points: np.ndarray, centers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index and squared distance of each point's nearest center."""
    near, far = np.empty(len(points), np.int64), np.empty(len(points))
    norm = (centers**2).sum(1)
    for lo in range(0, len(points), 4096):
        x = points[lo : lo + 4096]
        d = norm - 2 * x @ centers.T
        near[lo : lo + 4096] = d.argmin(1)
        far[lo : lo + 4096] = d.min(1) + (x**2).sum(1)
    return near, far


class Quantizer:
    """Coarse centroids and, for each slice of the residuals, a codebook of up to 256 entries."""

    def __init__(self, sample: np.ndarray, lists: int, slices: int, rounds: int = 12, seed: int = 5):
        self.centers = kmeans(sample, lists, rounds, seed)
        near, _ = nearest(sample, self.centers)
        residual = sample - self.centers[near]
        self.parts = np.array_split(np.arange(sample.shape[1]), slices)
        self.books = [kmeans(np.ascontiguousarray(residual[:, p]), 256, rounds, seed + 1 + i) for i, p in enumerate(self.parts)]

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """List and code (a byte a slice) of each vector."""
        near, _ = nearest(x, self.centers)
        residual = x - self.centers[near]
        return near, np.stack([nearest(np.ascontiguousarray(residual[:, p]), b)[0] for p, b in zip(self.parts, self.books, strict=True)], 1).astype(np.uint8)

    def by_distance(self, x: np.ndarray) -> np.ndarray:
        """All lists, the nearest of each query first."""
        d = (self.centers**2).sum(1) - 2 * x @ self.centers.T
        return np.argsort(d, axis=1, kind="stable")

    def probes_for(self, sample: np.ndarray, share: float, top: int = 10, asked: int = 400, seed: int = 9) -> int:
        """The fewest nearest lists that hold ``share`` of the ``top`` true neighbours, within ``sample``, of some of its rows."""
        rows = np.random.default_rng(seed).choice(len(sample), min(asked, len(sample)), replace=False)
        x = sample[rows]
        d = (sample**2).sum(1) - 2 * x @ sample.T
        d[np.arange(len(rows)), rows] = np.inf
        top = min(top, len(sample) - 1)
        if top < 1:
            return 1
        true = np.argpartition(d, top - 1, axis=1)[:, :top]
        home = nearest(sample, self.centers)[0][true]
        place = np.argsort(self.by_distance(x), axis=1)
        needed = np.sort(np.take_along_axis(place, home, 1).ravel())
        return int(needed[min(len(needed) - 1, int(np.ceil(share * len(needed))) - 1)]) + 1

    def tables(self, x: np.ndarray, at: int) -> np.ndarray:
        """(slices, 256) partial squared distances of the query's residual in list ``at``."""
        residual = x - self.centers[at]
        out = np.zeros((len(self.parts), 256))
        for i, (p, b) in enumerate(zip(self.parts, self.books, strict=True)):
            out[i, : len(b)] = ((b - residual[p]) ** 2).sum(1)
        return out


def sound(vec: str = "embedding"):
    """Whether a vector takes part: not null, no null or non-finite component, not all zero."""
    bad = F.exists(vec, lambda v: v.isNull() | F.isnan(v.cast("double")) | (F.abs(v.cast("double")) == float("inf")))
    return F.col(vec).isNotNull() & F.coalesce(~bad & F.exists(vec, lambda v: v != 0), F.lit(False))


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim) if len(column) else np.zeros((0, dim))


def search(
    vectors: DataFrame, queries: DataFrame, *, top: int = 10, lists: int | None = None, slices: int = 32, probes: int | None = None, share: float = 0.95, shortlist: int = 300, per_list: int = 48, sample_rows: int = 20_000, block: int = 4_096, query_block: int = 256
) -> DataFrame:
    """query_id, rank, vec_id, score: the ``top`` nearest found of each query among all vectors but the query's own row.

    Score is the Euclidean distance in double precision on the original vectors; ties go to the smaller vec_id. Vectors
    that are null, zero, of another length than most, or hold null or non-finite components take no part; rows without
    vec_id neither. Repeated rows are candidates each, and a query's own id is never its neighbour; of a query id
    with several vectors the least is asked. Extra columns are ignored; an empty table gives no rows.

    ``sample_rows`` bounds what the index is fitted on. ``lists`` is twice the square root of the number of vectors, 32
    rows of the sample a list at least, where it is not given; ``probes`` is measured on the sample (``probes_for``) for
    ``share``. A query goes on to further lists until those it visits hold ``shortlist`` vectors besides itself, or all.
    """
    spark = vectors.sparkSession
    usable = vectors.where(sound() & F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    width = usable.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    schema = "query_id long, rank int, vec_id long, score double"
    if width is None:
        return spark.createDataFrame([], schema)
    dim, n = width["d"], width["count"]
    usable = usable.where(F.size("v") == dim)
    picked = usable.where(F.pmod(F.xxhash64(F.lit("fit"), "vec_id"), F.lit(1 << 30)) < int(min(1.0, sample_rows / n) * (1 << 30))) if n > sample_rows else usable
    sample = _matrix(picked.orderBy("vec_id").limit(2 * sample_rows).select("v").toArrow().column(0).combine_chunks(), dim)
    if len(sample) == 0:
        sample = _matrix(usable.limit(1000).select("v").toArrow().column(0).combine_chunks(), dim)
    sample = np.unique(sample, axis=0)
    index = Quantizer(sample, lists or max(1, min(int(2 * n**0.5), len(sample) // 32)), min(slices, dim))
    wide = probes or index.probes_for(sample, share, top)
    sent = spark.sparkContext.broadcast(index)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            near, code = sent.value.encode(_matrix(batch.column(1), dim))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(near, pa.int32()), pa.array([c.tobytes() for c in code], pa.binary())], names=["vec_id", "v", "list", "code"])

    base = cut(usable.mapInArrow(encode, "vec_id long, v array<double>, list int, code binary"))
    asked = queries.where(sound() & F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("long").alias("query_id"), F.col("embedding").cast("array<double>").alias("q")).where(F.size("q") == dim)
    asked = asked.groupBy("query_id").agg(F.min("q").alias("q"))
    sizes = base.groupBy("list").count().withColumn("parts", F.ceil(F.col("count") / block).cast("int"))
    held = np.zeros(len(index.centers), np.int64)
    for row in sizes.collect():  # a row a list
        held[row["list"]] = row["count"]

    def visit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            got = sent.value.by_distance(_matrix(batch.column(1), dim))
            before = np.cumsum(held[got], axis=1) - held[got]
            row, at = np.nonzero((np.arange(got.shape[1]) < wide) | (before <= shortlist))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), batch.column(1).take(pa.array(row)), pa.array(got[row, at], pa.int32())], names=["query_id", "q", "list"])

    visits = asked.mapInArrow(visit, "query_id long, q array<double>, list int").join(sizes.select("list", "parts"), "list")
    visits = visits.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("list", "part", "query_id", "q")
    stored = base.join(sizes.select("list", "parts"), "list").withColumn("part", F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int")).select("list", "part", "vec_id", "code")

    def scan(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        ids = right.column("vec_id").to_numpy()
        order = np.argsort(ids, kind="stable")
        ids = ids[order]
        out: list[tuple] = []
        if len(ids) and left.num_rows:
            code = np.frombuffer(b"".join(right.column("code").to_pylist()), np.uint8).reshape(len(ids), -1)[order].astype(np.int64)
            flat = code + np.arange(code.shape[1]) * 256
            q = _matrix(left.column("q").combine_chunks(), dim)
            for qid, x in zip(left.column("query_id").to_pylist(), q, strict=True):
                d = sent.value.tables(x, key[0].as_py()).ravel()[flat].sum(1)
                ok = np.flatnonzero(ids != qid)
                best = ok[np.argsort(d[ok], kind="stable")[: max(per_list, top)]]
                out.append((np.full(len(best), qid), ids[best], d[best]))
        cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        return pa.table({"query_id": pa.array(cols[0], pa.int64()), "vec_id": pa.array(cols[1], pa.int64()), "about": pa.array(cols[2], pa.float64())})

    found = visits.groupBy("list", "part").cogroup(stored.groupBy("list", "part")).applyInArrow(scan, "query_id long, vec_id long, about double")
    by = Window.partitionBy("query_id")
    short = found.withColumn("_r", F.row_number().over(by.orderBy("about", "vec_id"))).where(F.col("_r") <= shortlist).select("query_id", "vec_id").distinct()
    pairs = short.join(base.select("vec_id", "v"), "vec_id").join(asked, "query_id")

    @F.pandas_udf("double")
    def distance(a: pd.Series, b: pd.Series) -> pd.Series:
        if not len(a):
            return pd.Series([], dtype=float)
        return pd.Series(np.sqrt(((np.stack(a.to_numpy()) - np.stack(b.to_numpy())) ** 2).sum(1)))

    ranked = pairs.select("query_id", "vec_id", distance("v", "q").alias("score"))
    ranked = ranked.withColumn("rank", F.row_number().over(by.orderBy("score", "vec_id"))).where(F.col("rank") <= top)
    return ranked.select("query_id", "rank", "vec_id", "score")


def op8_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: ten nearest of every hundredth vector."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return search(vectors, vectors.where("vec_id % 100 = 0"))
