"""Language identification: words first, shorter and shorter character n-grams for words never seen.

Training counts words, and the n-grams of those words, by language. A known word scores its smoothed log frequency in
each language. An unknown word scores the mean of its known n-grams of the longest order that has any, from
``max_order`` letters (word ends marked) down to one. A text scores the sum over its words.
"""

from __future__ import annotations

import itertools
import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructType

from namefold.llm.shared import cut, lean, numbered, quoted

LETTERS = re.compile(r"[^\W\d_]+")
UNDETERMINED = "und"
_FLUSH = 100_000
_SCALE = 1 << 30


def grams(word: str, n: int) -> list[str]:
    """The n-grams of a word between end marks; single letters come without the marks."""
    if n == 1:
        return list(word)
    marked = f"\x02{word}\x03"
    return [marked[i : i + n] for i in range(len(marked) - n + 1)]


def item_hash(item: str) -> int:
    """Signed 64-bit hash of a word or n-gram."""
    return xxhash.xxh3_64_intdigest(item.encode("utf-8", "surrogatepass")) - (1 << 63)


def words_in(text: str, part: int = 1 << 20) -> Iterator[list[str]]:
    """Lower-cased words of a text, a part of about ``part`` characters at a time; no word is cut."""
    at = 0
    while at < len(text):
        end = min(len(text), at + part)
        while end < len(text) and text[end].isalnum():
            end += 1
        yield LETTERS.findall(text[at:end].lower())
        at = end


def _word_counter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(lang, item, n): words of each part of (text, lang)."""
    held: dict[str, Counter] = defaultdict(Counter)

    def pack() -> Iterator[pa.RecordBatch]:
        for lang, found in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(found), pa.string()), pa.array(list(found), pa.string()), pa.array(list(found.values()), pa.int64())], names=["lang", "item", "n"])
        held.clear()

    for batch in batches:
        for text, lang in zip(batch.column(0), batch.column(1), strict=True):
            for found in words_in(text.as_py()):
                held[lang.as_py()].update(found)
            if sum(map(len, held.values())) > _FLUSH:
                yield from pack()
    yield from pack()


def _gram_counter(max_order: int):
    """(lang, order, item, n): hashes of distinct words (order 0) and of their n-grams, from (lang, item, n)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held: Counter = Counter()
            for lang, word, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held[lang, 0, word] += n
                for k in range(1, max_order + 1):
                    for g in grams(word, k):
                        held[lang, k, g] += n
            keys = list(held)
            yield pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int32()), pa.array([item_hash(k[2]) for k in keys], pa.int64()), pa.array(list(held.values()), pa.int64())], names=["lang", "order", "item", "n"]
            )

    return run


class _Memo(dict):
    """Rows of words met so far, dealt out as they come."""

    def __missing__(self, word: str) -> int:
        self[word] = row = len(self)
        return row


class LanguageModel:
    """Log frequencies by language of words and of n-grams of each order: sorted hashes and a row of values for each."""

    def __init__(self, langs: list[str], tables: list[np.ndarray], values: list[np.ndarray]):
        self.langs, self.tables, self.values = langs, tables, values

    def _find(self, order: int, items: list[str]) -> tuple[np.ndarray, np.ndarray]:
        table = self.tables[order]
        h = np.fromiter(map(item_hash, items), np.int64, len(items))
        at = np.minimum(np.searchsorted(table, h), max(len(table) - 1, 0))
        return at, (table[at] == h) if len(table) else np.zeros(len(h), bool)

    def words(self, words: list[str]) -> np.ndarray:
        """Log frequencies of words, a row each: a known word's own, else the mean of its known n-grams of the longest order that has any, else 0."""
        out = np.zeros((len(words), len(self.langs)))
        at, known = self._find(0, words)
        out[known] = self.values[0][at[known]]
        left = np.flatnonzero(~known)
        for n in range(len(self.tables) - 1, 0, -1):
            if not len(left):
                break
            parts = [grams(words[i], n) for i in left]
            at, known = self._find(n, [g for p in parts for g in p])
            owner = np.repeat(np.arange(len(left)), [len(p) for p in parts])[known]
            count = np.bincount(owner, minlength=len(left))
            rows = self.values[n][at[known]]
            total = np.stack([np.bincount(owner, rows[:, c], len(left)) for c in range(len(self.langs))], 1) if len(rows) else np.zeros((len(left), len(self.langs)))
            hit = count > 0
            out[left[hit]] = total[hit] / count[hit, None]
            left = left[~hit]
        return out

    def score(self, texts: Iterator[str | None], most: int = 60_000) -> Iterator[tuple[str, float]]:
        """For each text the likeliest language (first in order, if tied) and its posterior; ``und`` and 0 for texts without letters."""
        memo, table = _Memo(), np.zeros((1024, len(self.langs)))
        done = 0
        for text in texts:
            total = None
            for found in words_in(text or ""):
                if not found:
                    continue
                rows = np.fromiter(map(memo.__getitem__, found), np.int64, len(found))
                if len(memo) > done:
                    if len(memo) > len(table):
                        table = np.concatenate([table, np.zeros((max(len(table), len(memo) - len(table)), len(self.langs)))])
                    table[done : len(memo)] = self.words(list(itertools.islice(reversed(memo), len(memo) - done))[::-1])
                    done = len(memo)
                part = table[rows].sum(axis=0)
                total = part if total is None else total + part
                if done > most:
                    memo.clear()
                    done = 0
            if total is None or not self.langs:
                yield UNDETERMINED, 0.0
                continue
            best = int(np.argmax(total))
            yield self.langs[best], float(1.0 / np.exp(total - total[best]).sum())


def shares(counts: dict[str, int], room: int) -> dict[str, int]:
    """How many of each to take, ``room`` in all: equal shares, and what small ones leave goes to the others."""
    out = {}
    for i, (k, n) in enumerate(sorted(counts.items(), key=lambda x: x[1])):
        out[k] = min(n, -(-room // (len(counts) - i)))
        room -= out[k]
    return out


def fit(labelled: DataFrame, *, max_order: int = 4, max_items: int = 150_000, sample_docs: int = 40_000, smooth: float = 0.5) -> LanguageModel:
    """Fit on (doc_id, text, lang), rows without text or lang aside.

    ``sample_docs`` bounds the labelled documents that are read: beyond it a hash of the row picks that many (in
    expectation), an equal share of each language or all that it has. Of each kind of item each language keeps its
    ``max_items`` most frequent (of equal counts a hash picks, in expectation), so the model's size is bounded by language
    and a common one takes no room from a rare one.
    """
    spark = labelled.sparkSession
    labelled = labelled.where(F.col("text").isNotNull() & F.col("lang").isNotNull())
    docs = {r["lang"]: r["count"] for r in labelled.groupBy("lang").count().collect()}
    if sum(docs.values()) > sample_docs:
        take = [(lang, _SCALE * k // docs[lang]) for lang, k in shares(docs, sample_docs).items()]
        taken = F.broadcast(spark.createDataFrame(take, "lang string, _taken long"))
        labelled = labelled.join(taken, "lang").where(F.pmod(F.xxhash64(F.lit("fit"), "doc_id", "lang"), F.lit(_SCALE)) < F.col("_taken"))
    words = labelled.select("text", "lang").mapInArrow(lean(_word_counter), "lang string, item string, n long").groupBy("lang", "item").agg(F.sum("n").alias("n"))
    counts = words.mapInArrow(lean(_gram_counter(max_order)), "lang string, order int, item long, n long")
    by = cut(counts.groupBy("order", "item", "lang").agg(F.sum("n").alias("n")))
    sizes: dict[tuple[int, str], list[tuple[int, int]]] = defaultdict(list)
    for r in by.groupBy("order", "lang", "n").count().collect():
        sizes[r["order"], r["lang"]].append((r["n"], r["count"]))
    size = {k: sum(n * items for n, items in found) for k, found in sizes.items()}
    langs = sorted({lang for _, lang in size}, key=lambda x: x.encode())
    limits = []
    for (order, lang), found in sizes.items():
        room, least, parts = max_items, 0, 0
        for n, items in sorted(found, reverse=True):
            if items > room:
                least, parts = n, _SCALE * room // items
                break
            room -= items
        limits.append((order, lang, least, parts))
    limits = F.broadcast(spark.createDataFrame(limits, "order int, lang string, least long, parts long"))
    keep = (F.col("n") > F.col("least")) | ((F.col("n") == F.col("least")) & (F.pmod(F.xxhash64("item"), F.lit(_SCALE)) < F.col("parts")))
    kept = by.join(limits, ["order", "lang"]).groupBy("order", "item").agg(F.max(keep).alias("keep"), F.collect_list(F.struct("lang", "n")).alias("by"))
    kept = cut(kept.where("keep").select("order", "item", F.explode("by").alias("x")).select("order", "item", "x.lang", "x.n"))
    tables, values = [], []
    for k in range(max_order + 1):
        rows = kept.where(F.col("order") == k).select("item", "lang", "n").toArrow()
        items, rank = np.unique(rows.column("item").to_numpy(), return_inverse=True)
        tables.append(items)
        n = np.zeros((len(items), len(langs)))
        place = {lang: i for i, lang in enumerate(langs)}
        n[rank, np.array([place[x] for x in rows.column("lang").to_pylist()], np.int64)] = rows.column("n").to_numpy()
        all_n = np.array([size.get((k, lang), 0) for lang in langs], float)
        values.append(np.log((n + smooth) / (all_n + smooth * (len(n) + 1))).astype(np.float32))
    return LanguageModel(langs, tables, values)


def predict(docs: DataFrame, model: LanguageModel, keep: list[str], names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """``keep`` columns of docs, then language and score of every whole text under ``names``."""
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = list(sent.value.score(t.as_py() for t in batch.column(0)))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], names=[*keep, *names])

    given = docs.select(F.col("text"), *map(quoted, keep))
    schema = StructType(given.schema.fields[1:]).add(names[0], StringType()).add(names[1], DoubleType())
    return numbered(given).mapInArrow(lean(run), schema)


def held_out(doc_id: str = "doc_id", folds: int = 5, fold: int = 0):
    """Whether crc32 of the id, written as text, falls into the fold."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(folds)) == fold


def identify_languages(docs: DataFrame, **options) -> DataFrame:
    """Per document doc_id, held_out, lang_pred, score (0 to 1).

    Learns from text and non-null lang of the documents outside the held-out fold. A text that is null, empty or has no
    letter gets ``und`` with score 0, and so do all texts where nothing can be learned. A null id counts as held out.
    Rows that repeat an id are each predicted; ties go to the language first by code point; extra columns are ignored.
    """
    held = F.coalesce(held_out(), F.lit(True))
    model = fit(docs.where(~held).select("doc_id", "text", "lang"), **options)
    out = predict(docs.select("text", "doc_id", held.alias("held_out")), model, ["doc_id", "held_out"])
    return out


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: the language of every document."""
    return identify_languages(spark.read.parquet(f"{sf_dir}/documents.parquet"))
