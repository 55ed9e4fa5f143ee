"""Near-duplicate groups: SuperMinHash bands propose, full shingle sets decide, union-find groups.

1. Each text becomes its set of word shingles, a signature and band keys. Equal sets collapse to one class.
2. In every bucket of a band all classes are compared with the bucket's smallest one: as many pairs as entries.
3. The smallest class of a bucket has met all the others. Buckets whose other classes are now one group are done, so those
   of two classes always are. What is left are buckets with several groups. There, classes whose
   shingles nobody else left over has can't reach the threshold and go; of buckets with the same classes one stays. The
   others are compared across groups, a block of the bucket against a block of the bucket at a time, as products of
   sparse 0/1 matrices. No pair is emitted unless it is a link, and no bucket is cut off.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from namefold.llm.components import connected
from namefold.llm.shared import cut, lean
from namefold.llm.superminhash import band_keys, signatures
from namefold.llm.textbytes import LOWER, buffers, mix64, shingle_sets, slices, word_hashes, word_spans

_WORDS = 1 << 17  # 64-bit words of the id filter, whose size is fixed


def _sets(column: pa.Array, k: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, shingle hashes, offsets) for slices of a text column."""
    data, at = buffers(column)
    for lo, hi in slices(at):
        body = LOWER[data[at[lo] : at[hi]]]
        starts, ends, first = word_spans(body, at[lo : hi + 1] - at[lo])
        yield lo, hi, *shingle_sets(word_hashes(body, starts, ends), first, k)


def _sum_by(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values, dtype=np.uint64)])
    return total[offsets[1:]] - total[offsets[:-1]]


def sketches(docs: DataFrame, k: int, m: int, rows: int) -> DataFrame:
    """(doc_id, n_shingles, key_a, key_b, bands) of each row; the two keys identify the set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0)
            for lo, hi, sets, at in _sets(batch.column(1), k):
                n = np.diff(at)
                keys = [_sum_by(mix64(sets + np.uint64(s)), at).view(np.int64) for s in (1, 2)]
                bands = band_keys(signatures(sets, at, m), rows).view(np.int64)
                per = np.where(n > 0, bands.shape[1], 0)
                flat = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(per)]), pa.int32()), pa.array(bands[n > 0].ravel()))
                yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo), pa.array(n), *map(pa.array, keys), flat], names=["doc_id", "n_shingles", "key_a", "key_b", "bands"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(lean(run), "doc_id long, n_shingles long, key_a long, key_b long, bands array<long>")


def _sets_of(docs: DataFrame, ids: DataFrame, k: int) -> DataFrame:
    """(doc_id, shingles) of the rows whose id is in ``ids`` (column doc_id, repeats do no harm), and of few others.

    A bit table of fixed size, 1 MB, goes to the executors; the joins that follow drop what it lets through by chance.
    """
    spark = docs.sparkSession
    spread = F.xxhash64("doc_id")
    bits = ids.select(F.pmod(F.shiftrightunsigned(spread, 6), F.lit(_WORDS)).alias("w"), F.expr("shiftleft(1L, cast(pmod(xxhash64(doc_id), 64) as int))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b")).collect()
    table = np.zeros(_WORDS, np.int64)
    for r in bits:
        table[r["w"]] = r["b"]
    sent = spark.sparkContext.broadcast(table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = batch.column(2).to_numpy(zero_copy_only=False).view(np.uint64)
            hit = sent.value[((h >> np.uint64(6)) % np.uint64(_WORDS)).astype(np.int64)].view(np.uint64) >> ((h & np.uint64(63))) & np.uint64(1)
            batch = batch.filter(pa.array(hit.astype(bool)))
            for lo, hi, sets, at in _sets(batch.column(1), k):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array([sets[a:b].tobytes() for a, b in zip(at, at[1:], strict=False)], pa.binary())], names=["doc_id", "shingles"])

    given = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return given.withColumn("h", spread).mapInArrow(lean(run), "doc_id long, shingles binary")


def _linked(percent: int):
    """Keep the pairs (u, v, a, b) whose sets reach the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = (np.frombuffer(s.as_buffer(), np.uint64) for s in (x, y))
                if percent * max(len(x), len(y)) > 100 * min(len(x), len(y)):
                    keep.append(False)
                    continue
                both = np.concatenate([x, y])
                both.sort()
                n = int((both[1:] == both[:-1]).sum())
                keep.append(100 * n >= percent * (len(both) - n))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["u", "v"]).filter(pa.array(keep, pa.bool_()))

    return run


def _forest(link: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each id of a table of links with the smallest id it reaches there: as many links as ids, however many the table has."""
    low_left, low_right = left.copy(), right.copy()
    top = np.iinfo(np.int64).max
    while True:
        new_right = np.minimum(low_right, np.where(link, low_left[:, None], top).min(axis=0, initial=top))
        new_left = np.minimum(low_left, np.where(link, new_right[None, :], top).min(axis=1, initial=top))
        if (new_right == low_right).all() and (new_left == low_left).all():
            break
        low_left, low_right = new_left, new_right
    node, low = np.concatenate([left, right]), np.concatenate([low_left, low_right])
    return node[node != low], low[node != low]


def _cross_links(percent: int):
    """Links between different groups among the entries of a block pair: rows (cell, side, doc_id, component, reach, shingles)."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        rows = table.to_pydict()
        sets = [np.frombuffer(s, np.uint64) for s in rows["shingles"]]
        size, reach = np.array([len(s) for s in sets]), np.array(rows["reach"])
        side, comp, ids = np.array(rows["side"]), np.array(rows["component"]), np.array(rows["doc_id"])
        left, right = np.flatnonzero(side != 1), np.flatnonzero(side != 0)
        most = np.minimum.outer(reach[left], reach[right])
        open_ = (100 * most >= percent * (np.add.outer(size[left], size[right]) - most)) & (comp[left][:, None] != comp[right][None, :])
        out_u, out_v = [], []
        if open_.any():
            left, right, open_ = left[open_.any(axis=1)], right[open_.any(axis=0)], open_[open_.any(axis=1)][:, open_.any(axis=0)]
            names, col = np.unique(np.concatenate([sets[i] for i in left]), return_inverse=True)
            row = np.repeat(np.arange(len(left)), size[left])
            overlap = np.zeros((len(left), len(right)), np.int64)
            order = np.argsort(col, kind="stable")
            col, row = col[order], row[order]
            first = np.searchsorted(col, np.arange(len(names) + 1))
            for j, i in enumerate(right):
                got = np.searchsorted(names, sets[i])
                ok = got < len(names)
                ok[ok] = names[got[ok]] == sets[i][ok]
                got = got[ok]
                n = first[got + 1] - first[got]
                where = np.repeat(first[got] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
                overlap[:, j] = np.bincount(row[where], minlength=len(left))
            link = open_ & (100 * overlap >= percent * (np.add.outer(size[left], size[right]) - overlap))
            out_u, out_v = _forest(link, ids[left], ids[right])
        return pa.table({"u": pa.array(out_u, pa.int64()), "v": pa.array(out_v, pa.int64())})

    return run


def _dealt(now: DataFrame, block: int) -> DataFrame:
    """(band, lo, hi, side, doc_id, component, reach): the entries of each bucket in cells of about ``block`` a side, where all pairs of different components meet once.

    The members of a bucket's largest component have nothing to look for among themselves. Where that makes fewer rows,
    they are parts of their own that meet the parts of the others only.
    """
    top = now.groupBy("band", "component").agg(F.count("*").alias("n")).groupBy("band").agg(F.max(F.struct("n", "component")).alias("top"), F.sum("n").alias("all"))
    parts = lambda n: F.ceil(n / block).cast("int")
    large, others = F.col("top.n"), F.col("all") - F.col("top.n")
    apart = large * parts(others) + others * (parts(others) + parts(large)) < F.col("all") * parts(F.col("all"))
    per = top.select("band", F.col("top.component").alias("main"), F.when(apart, parts(others)).otherwise(parts(F.col("all"))).alias("parts"), F.when(apart, parts(large)).otherwise(0).alias("more"))
    main = (F.col("more") > 0) & (F.col("component") == F.col("main"))
    spread = lambda n: F.pmod(F.xxhash64("doc_id"), n).cast("int")
    now = now.join(per, "band").withColumn("part", F.when(main, F.col("parts") + spread(F.greatest("more", F.lit(1)))).otherwise(spread(F.col("parts"))))
    meets = F.sequence(F.lit(0), F.when(main, F.col("parts")).otherwise(F.col("parts") + F.col("more")) - 1)
    cells = F.transform(meets, lambda p: F.struct(F.least(p, "part").alias("lo"), F.greatest(p, "part").alias("hi"), F.when(p == F.col("part"), 2).when(p > F.col("part"), 0).otherwise(1).alias("side")))
    return now.withColumn("cell", F.explode(cells)).select("band", "cell.lo", "cell.hi", "cell.side", "doc_id", "component", "reach")


def _residual(docs: DataFrame, entries: DataFrame, found: DataFrame, k: int, percent: int, block: int) -> DataFrame:
    """(node, component) after the comparisons that the first one left open. ``entries``: (no, band, doc_id), the smallest of each bucket aside; ``found``: (node, component).

    Where buckets are large, a few bands go first: the groups they make settle most buckets of the others.
    """

    def labelled(x: DataFrame) -> DataFrame:
        return x.join(found, x["doc_id"] == found["node"], "left").withColumn("component", F.coalesce("component", "doc_id")).drop("node")

    several = F.min("component") < F.max("component")
    given = labelled(entries)
    entries = cut(given.join(given.groupBy("band").agg(several.alias("open")).where("open").select("band"), "band", "left_semi").drop("component"))
    sets = cut(_sets_of(docs, entries.select("doc_id"), k))

    def tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                s = np.frombuffer(batch.column(1)[i].as_buffer(), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(s), batch.column(0).take(pa.array(np.full(len(s), i)))], names=["token", "doc_id"])

    alone = sets.mapInArrow(lean(tokens), "token long, doc_id long").groupBy("token").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("n")).where("n = 1").groupBy("doc_id").agg(F.count("*").alias("alone"))
    size = (F.octet_length("shingles") / 8).cast("long")
    reach = sets.select("doc_id", size.alias("size")).join(alone, "doc_id", "left").select("doc_id", "size", (F.col("size") - F.coalesce("alone", F.lit(0))).alias("reach"))
    reach = reach.where(100 * F.col("reach") >= percent * F.col("size")).groupBy("doc_id").agg(F.max("reach").alias("reach"), F.min("size").alias("size"))
    entries = cut(entries.join(reach, "doc_id"))  # used twice
    most = entries.groupBy("band").agg(F.max("reach").alias("most"), F.count("*").alias("held"))
    entries = cut(entries.join(most, "band").where(100 * F.least("reach", "most") >= percent * F.col("size")).drop("most", "size"))
    largest, bands = entries.agg(F.max("held"), F.max("no")).first()
    for lo, hi in ((0, 1), (2, 7), (8, bands)) if (largest or 0) > block // 4 else ((0, bands),):
        now = labelled(entries.where(F.col("no").between(lo, hi if hi is not None else -1)).drop("held"))
        members = [F.bit_xor(F.xxhash64("doc_id")).alias("x"), F.bit_xor(F.xxhash64("doc_id", F.lit(1))).alias("y"), F.count("*").alias("n"), F.min("doc_id").alias("first")]
        once = now.groupBy("band").agg(*members, several.alias("open")).where("open").groupBy("x", "y", "n", "first").agg(F.min("band").alias("band")).select("band")
        now = cut(now.join(once, "band", "left_semi"))
        rows = _dealt(now, block).join(sets, "doc_id")
        links = cut(rows.groupBy("band", "lo", "hi").applyInArrow(_cross_links(percent), "u long, v long"))
        if links.limit(1).count():
            found = connected(found.select(F.col("node").alias("u"), F.col("component").alias("v")).union(links))
    return found


def near_duplicates(docs: DataFrame, *, k: int = 5, percent: int = 80, m: int = 150, rows: int = 5, block: int = 512) -> DataFrame:
    """Per row doc_id, n_shingles, component_id, kept.

    Texts are linked if their sets of ``k``-word shingles (A-Z lower-cased) have ``100 * intersection >= percent *
    union``; a component is named by its smallest doc_id, and only that document is kept. A text of fewer than ``k``
    words has one shingle, of all its words; null, empty and blank texts have none and stand alone. Rows that repeat an
    id count as one document. A row without id is linked with nothing, has a null component and is kept. Extra columns
    are ignored; an empty table gives no rows.

    Bands of ``rows`` of ``m`` places miss a link with probability ``(1 - j ** rows) ** (m / rows)`` at similarity j:
    under 1e-5 at 0.8, 3e-8 at 0.85. Everything after the bands is exact.
    """
    sketch = cut(sketches(docs, k, m, rows))
    full = sketch.where("doc_id is not null and n_shingles > 0")
    classes = full.groupBy("key_a", "key_b").agg(F.min("doc_id").alias("rep"), F.min("n_shingles").alias("size"), F.min_by("bands", "doc_id").alias("bands"))
    classes = cut(classes)
    entries = classes.select(F.posexplode("bands").alias("no", "band"), F.col("rep").alias("doc_id"), F.col("size").cast("int").alias("size"))
    least = entries.groupBy("band").agg(F.min("doc_id").alias("pivot"), F.max("doc_id").alias("last"), F.min_by("size", "doc_id").alias("pivot_size")).where("pivot < last").select("band", "pivot", "pivot_size")
    least = cut(least)
    word = F.shiftrightunsigned("band", 48)
    shared = least.groupBy(word.alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(band & 63 as int))")).alias("b"))
    hit = F.expr("shiftrightunsigned(b, cast(band & 63 as int)) & 1") == 1
    entries = entries.withColumn("w", word).join(F.broadcast(shared), "w").where(hit).drop("w", "b")  # at most 65,536 rows: keeps the entries that are alone from the join
    entries = cut(entries.join(least, "band"))
    several = entries.where("doc_id = pivot and size <> pivot_size").limit(1).count()  # a repeated id with sets of several sizes in one bucket
    entries = entries.where("doc_id <> pivot")
    alike = 100 * F.least("size", "pivot_size").cast("long") >= percent * F.greatest("size", "pivot_size").cast("long")
    alike = F.lit(True) if several else alike  # others can't be links, so their sets stay where they are
    star = cut(entries.where(alike).select(F.col("pivot").alias("u"), F.col("doc_id").alias("v")).distinct())
    sets = cut(_sets_of(docs, star.select(F.col("u").alias("doc_id")).union(star.select(F.col("v").alias("doc_id"))), k))
    pairs = star.join(sets.select(F.col("doc_id").alias("v"), F.col("shingles").alias("b")), "v")  # like the next join, so that both can use one exchange
    pairs = pairs.join(sets.select(F.col("doc_id").alias("u"), F.col("shingles").alias("a")), "u").select("u", "v", "a", "b")
    links = cut(pairs.mapInArrow(lean(_linked(percent)), "u long, v long"))
    found = connected(links)
    found = _residual(docs, entries.select("no", "band", "doc_id"), found, k, percent, block)
    twice = full.join(classes.select("key_a", "key_b", "rep"), ["key_a", "key_b"]).where("doc_id <> rep").select(F.col("doc_id").alias("u"), F.col("rep").alias("v"))
    found = connected(found.select(F.col("node").alias("u"), F.col("component").alias("v")).union(twice))
    out = sketch.join(found, sketch["doc_id"] == found["node"], "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), (component.isNull() | component.eqNullSafe(F.col("doc_id"))).alias("kept"))


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: components of all documents at three words and 0.85."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), k=3, percent=85)


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
g AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [list_aggregate(ws, 'string_agg', ' ')]
    ELSE list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) END) AS s FROM w),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM g a JOIN g b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT u, v FROM p JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * c >= 85 * (x.n + y.n - c)),
e AS (SELECT u, v FROM l UNION SELECT v, u FROM l),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, e.v FROM r JOIN e ON r.b = e.u),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, component_id, d.doc_id = component_id AS kept
FROM documents d JOIN c ON c.a = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""
