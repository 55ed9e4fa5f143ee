"""Benchmark decontamination: pigeonhole pieces find where an item may occur with few errors, bit-parallel distances confirm it.

An item that occurs with at most ``e`` edits leaves one of its ``e + 1`` pieces unharmed, so exact hits of pieces (one
automaton for all pieces of a block of items) miss no occurrence. Each hit fixes a window of the text; Myers'
bit-parallel recurrence gives the least edit distance of the item to any substring of it.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from namefold.llm.shared import lean

SCHEMA = "doc_id long, item_id long, distance int, allowed int, item_chars int, start long, end long"


def normal(text: str | None) -> str:
    """Lower-cased, runs of blank characters as one space, none at the ends."""
    return b" ".join((text or "").lower().encode().split()).decode()


def budget(length: int, rate: float) -> int:
    """Allowed edits for an item of so many characters."""
    return int(length * rate)


def pieces(item: str, errors: int) -> list[tuple[int, str]]:
    """``errors`` + 1 pieces of even length with their places in the item."""
    cut = [len(item) * i // (errors + 1) for i in range(errors + 2)]
    return [(a, item[a:b]) for a, b in zip(cut, cut[1:], strict=False)]


def best_match(pattern: str, text: str, most: int) -> tuple[int, int] | None:
    """Least edit distance of ``pattern`` to a substring of ``text``, with the first end that has it; None beyond ``most``."""
    m = len(pattern)
    if m == 0:
        return 0, 0
    masks: dict[str, int] = defaultdict(int)
    for i, c in enumerate(pattern):
        masks[c] |= 1 << i
    full, top = (1 << m) - 1, 1 << (m - 1)
    plus, minus, score = full, 0, m
    best, end = (m, 0) if m <= most else (most + 1, -1)
    for j, c in enumerate(text):
        eq = masks.get(c, 0)
        diagonal = (((eq & plus) + plus) ^ plus) | eq | minus
        up = minus | (full & ~(diagonal | plus))
        down = plus & diagonal
        if up & top:
            score += 1
        elif down & top:
            score -= 1
        up, down = up << 1 & full, down << 1 & full
        plus, minus = down | (full & ~(diagonal | up)), up & diagonal
        if score < best:
            best, end = score, j + 1
    return (best, end) if end >= 0 and best <= most else None


class ItemIndex:
    """Automaton of the pieces of some items."""

    def __init__(self, items: list[tuple[int | None, str]], rate: float):
        self.items = [(i, t, budget(len(t), rate)) for i, t in items]
        self.machine = ahocorasick.Automaton()
        at: dict[str, list[tuple[int, int]]] = defaultdict(list)
        for k, (_, t, e) in enumerate(self.items):
            for a, piece in pieces(t, e):
                at[piece].append((k, a))
        for piece, places in at.items():
            self.machine.add_word(piece, (len(piece), places))
        if at:
            self.machine.make_automaton()
        self.any = bool(at)

    def search(self, text: str) -> list[tuple[int, int, int, int]]:
        """(index of item, distance, start, end) of the best occurrence of each item in ``text``."""
        if not self.any:
            return []
        spans: dict[int, set[int]] = defaultdict(set)
        for last, (size, places) in self.machine.iter(text):
            for k, a in places:
                spans[k].add(last + 1 - size - a)
        out = []
        for k, origins in spans.items():
            _, item, e = self.items[k]
            best, lo, hi = None, None, 0
            for origin in [*sorted(origins), None]:
                if lo is not None and (origin is None or origin - e > hi):
                    got = best_match(item, text[max(lo, 0) : hi], e)
                    if got and (best is None or got[0] < best[0]):
                        best = got[0], got[1] + max(lo, 0)
                    lo = None
                if origin is not None:
                    lo = origin - e if lo is None else lo
                    hi = origin + len(item) + e
            if best is not None:
                end = best[1]
                begin = best_match(item[::-1], text[max(0, end - len(item) - e) : end][::-1], e)
                out.append((k, best[0], end - (begin[1] if begin else len(item)), end))
        return out


def _scan(docs: DataFrame, items: list[tuple[int | None, str]], rate: float) -> DataFrame:
    """Rows of SCHEMA and _row, the hash of the document's text."""
    sent = docs.sparkSession.sparkContext.broadcast((items, rate))
    schema = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("distance", pa.int32()), ("allowed", pa.int32()), ("item_chars", pa.int32()), ("start", pa.int64()), ("end", pa.int64()), ("_row", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = ItemIndex(*sent.value)
        for batch in batches:
            rows = []
            for doc, text, row in zip(*batch.columns, strict=True):
                for k, distance, start, end in index.search(normal(text.as_py())):
                    item, body, allowed = index.items[k]
                    rows.append((doc.as_py(), item, distance, allowed, len(body), start, end, row.as_py()))
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * 8, schema, strict=True)], schema=schema)

    return docs.select(F.col("doc_id").cast("long"), "text", F.xxhash64("text")).mapInArrow(lean(run), f"{SCHEMA}, _row long")


def find_leaks(docs: DataFrame, items: DataFrame, *, rate: float = 0.06, min_chars: int = 30, block_bytes: int = 8 << 20) -> DataFrame:
    """Best occurrence of every item in every document that holds it within ``rate`` edits a character of the item.

    Both sides are compared as ``normal`` text; start and end count its characters. Items shorter than ``min_chars``,
    null or blank are no evidence and are left out; null or empty texts hold nothing. Of equal distances the first end
    counts. Rows that repeat an id are searched each; extra columns are ignored. Items go to the executors in blocks of
    about ``block_bytes``, one scan a block, so what is broadcast is bounded whatever their number.
    """
    return _find(docs, items, rate, min_chars, block_bytes).drop("_row")


def _find(docs: DataFrame, items: DataFrame, rate: float = 0.06, min_chars: int = 30, block_bytes: int = 8 << 20) -> DataFrame:
    spark = docs.sparkSession
    items = items.select(F.col("item_id").cast("long"), "text").where(F.length("text") >= min_chars)
    n, size = items.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    blocks = size // block_bytes + 1
    found = spark.createDataFrame([], f"{SCHEMA}, _row long")
    for b in range(blocks if n else 0):
        block = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).collect()
        held = sorted(((r["item_id"], normal(r["text"])) for r in block), key=lambda x: (x[0] is None, x[0] or 0, x[1]))
        found = found.unionByName(_scan(docs, [x for x in held if len(x[1]) >= min_chars], rate))
    return found


def decontaminate(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The documents (all columns) that hold no item. Each row is judged by its own text, also where ids are null or repeat."""
    leaks = _find(docs, items, **options).select(F.col("doc_id").alias("_leak"), "_row").distinct()
    same = docs["doc_id"].cast("long").eqNullSafe(leaks["_leak"]) & (F.xxhash64(docs["text"]) == leaks["_row"])
    return docs.join(leaks, same, "left_anti")


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: all occurrences of benchmark items in documents."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    return find_leaks(read("documents"), read("benchmark"))
