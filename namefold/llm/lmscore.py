"""Scores of whole texts: a context-tree model of their bytes, beside a unigram base over their words.

Both learn from the training fold of all documents, and nothing is left out of either. The tree is kept in parts, by the
last two bytes of the context: every deeper context lies in the part of its ending, so a part is built by one task, and
only what is above the parts, at most 2**16 contexts, is put together on the driver. No executor ever holds the model. The
corpus is dealt into chunks; each chunk asks every part for the grams and words that it has, once each, and gets their
probabilities and counts back beside its texts.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from namefold.llm.ctw import ContextTree, gram_parts
from namefold.llm.langid import held_out
from namefold.llm.shared import cut
from namefold.llm.textbytes import LOWER, buffers, from_planes, mix64, planes, slices, word_hashes, word_spans

#: Bytes of the context, its last ones, that say which part of the tree it is in.
BASE = 2
WORDS, GRAMS = 0, 1


def _pack(values: np.ndarray) -> bytes:
    return zlib.compress(planes(values), 1)


def _unpack(raw: bytes) -> np.ndarray:
    return from_planes(zlib.decompress(raw))


def _steps(sorted_codes: np.ndarray) -> bytes:
    return _pack(np.diff(sorted_codes, prepend=np.uint64(0)))


def _codes(raw: bytes) -> np.ndarray:
    return np.cumsum(_unpack(raw), dtype=np.uint64)


def _merge(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes in order, and their counts added up."""
    codes, counts = np.concatenate([c for c, _ in parts]), np.concatenate([n for _, n in parts])
    order = np.argsort(codes)
    codes = codes[order]
    first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]])) if len(codes) else np.zeros(0, np.int64)
    return codes[first], np.add.reduceat(counts[order], first) if len(first) else counts


def _distinct(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes in order, and how often each occurs; sorts its input."""
    codes.sort()
    first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]]))
    return codes[first], np.diff(np.append(first, len(codes)))


def _by_bucket(codes: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """An order of sorted grams by part, and where each part begins."""
    bucket = (mix64(codes >> np.uint64(8) & np.uint64((1 << 8 * BASE) - 1)) % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    return order, np.searchsorted(bucket[order], np.arange(buckets + 1))


def _word_edges(words: np.ndarray, buckets: int) -> np.ndarray:
    """Where each part's range of word hashes begins."""
    return np.concatenate([np.searchsorted(words, np.array([(i << 64) // buckets for i in range(buckets)], np.uint64)), [len(words)]])


def _gram_counter(depth: int, buckets: int, most: int = 1_200_000):
    """(bucket, a, b): grams and counts of each share of the texts."""

    def flush(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        codes, counts = _merge(held)
        order, at = _by_bucket(codes, buckets)
        codes, counts = codes[order], counts[order]
        some = np.flatnonzero(np.diff(at))
        return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([_steps(codes[at[i] : at[i + 1]]) for i in some], pa.binary()), pa.array([_pack(counts[at[i] : at[i + 1]]) for i in some], pa.binary())], names=["bucket", "a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        for batch in batches:
            for _, _, codes, _ in gram_parts(*buffers(batch.column(0)), depth):
                held.append(_distinct(codes))
                if len(held) > 1 and sum(len(c) for c, _ in held) > most:
                    held = [_merge(held)]
                    if len(held[0][0]) > most // 2:
                        yield flush(held)
                        held = []
        if held:
            yield flush(held)

    return run


def _totals(finish, names: list[str], most: int = 2_000_000):
    """Adds up the rows (bucket, a, b) of each bucket, which come together, and yields what ``finish`` makes of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, held = None, []

        def close() -> pa.RecordBatch:
            cells = finish(*_merge(held))
            return pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), *(pa.array([c]) for c in cells)], names=["bucket", *names])

        for batch in batches:
            for at, a, b in zip(*batch.columns, strict=True):
                if at.as_py() != bucket:
                    if held:
                        yield close()
                    bucket, held = at.as_py(), []
                held.append((_codes(a.as_py()), _unpack(b.as_py()).astype(np.int64)))
                if len(held) > 1 and sum(len(c) for c, _ in held[1:]) > max(most, len(held[0][0])):
                    held = [_merge(held)]
        if held:
            yield close()

    return run


def _levels(codes: np.ndarray, counts: np.ndarray, depth: int, least: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Grams and counts of each length of context from ``least`` to ``depth``."""
    out = [(codes, counts)]
    for d in range(depth - 1, least - 1, -1):
        codes, counts = out[0]
        out.insert(0, _merge([(codes & np.uint64((1 << 8 * (d + 1)) - 1), counts)]))
    return out


def _gram_piece(depth: int):
    """Cells of a part: its grams and counts, and what the tree above needs: grams of BASE bytes of context and the totals of their nodes."""

    def finish(codes: np.ndarray, counts: np.ndarray) -> tuple:
        levels = _levels(codes, counts, depth, BASE)
        part = ContextTree(levels, BASE)
        return _steps(codes), _pack(counts), _steps(levels[0][0]), _pack(levels[0][1]), _steps(part.keys[0]), part.total.tobytes()

    return finish


def _word_piece(words: np.ndarray, counts: np.ndarray) -> tuple:
    return _steps(words), _pack(counts), int((counts > 0).sum()), int(counts.sum())


def _upper_tree(rows: pa.Table) -> ContextTree | None:
    """What is above the parts; None without any."""
    if not rows.num_rows:
        return None
    cells = {c: rows.column(c).to_pylist() for c in ("codes", "counts", "keys", "totals")}
    base = _merge([(_codes(a), _unpack(b).astype(np.int64)) for a, b in zip(cells["codes"], cells["counts"], strict=True)])
    keys, total = np.concatenate([_codes(x) for x in cells["keys"]]), np.concatenate([np.frombuffer(x) for x in cells["totals"]])
    return ContextTree(_levels(*base, BASE, 0), below=total[np.argsort(keys)]).top(BASE - 1)


def _chunk_words(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct word hashes of a chunk, the index of each word among them, first word of each text, training flags of words."""
    data, at = buffers(table.column("text"))
    hashes, counts = [], []
    for lo, hi in slices(at):
        body = LOWER[data[at[lo] : at[hi]]]
        starts, ends, first = word_spans(body, at[lo : hi + 1] - at[lo])
        hashes.append(word_hashes(body, starts, ends))
        counts.append(np.diff(first))
    hashes = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    first = np.concatenate([[0], np.cumsum(np.concatenate(counts))]) if counts else np.zeros(1, np.int64)
    names, index = np.unique(hashes, return_inverse=True)
    train = np.repeat(~table.column("held_out").to_numpy(), np.diff(first))
    return names, index, first.astype(np.int64), train


ASK = "chunk long, kind int, bucket int, a binary, b binary"


def _ask(depth: int, buckets: int):
    """What a chunk asks each part: its distinct words, with their training counts, and its distinct grams."""

    def run(table: pa.Table) -> pa.Table:
        names, index, _, train = _chunk_words(table)
        n = np.bincount(index[train], minlength=len(names))
        edge = _word_edges(names, buckets)
        rows = [(WORDS, i, _steps(names[x:y]), _pack(n[x:y])) for i, (x, y) in enumerate(zip(edge, edge[1:], strict=False)) if x < y]
        del names, index, train
        codes = _asked(table, depth)
        order, at = _by_bucket(codes, buckets)
        codes = codes[order]
        rows += [(GRAMS, i, _steps(codes[at[i] : at[i + 1]]), None) for i in np.flatnonzero(np.diff(at)).tolist()]
        kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary())
        return pa.table([pa.array([table.column("chunk")[0].as_py()] * len(rows), pa.int64()), *(pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True))], names=["chunk", "kind", "bucket", "a", "b"])

    return run


def _asked(table: pa.Table, depth: int) -> np.ndarray:
    """Distinct grams of a chunk."""
    held = []
    for _, _, codes, _ in gram_parts(*buffers(table.column("text")), depth):
        held.append(_distinct(codes)[0])
        if sum(map(len, held)) > 3_000_000:
            held = [_distinct(np.concatenate(held))[0]]
    return _distinct(np.concatenate(held))[0]


def _blocks(tree: ContextTree, codes: np.ndarray) -> np.ndarray:
    return np.concatenate([tree.score_codes(codes[i : i + 20_000]) for i in range(0, len(codes), 20_000)]).astype(np.float32) if len(codes) else np.zeros(0, np.float32)


def _answer(sent, depth: int):
    """Answers of each part to all chunks. Its own row, without chunk, comes first: grams and counts, or words and counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, codes, values, tree = None, None, None, None
        for batch in batches:
            out: list[tuple] = []
            for chunk, kind, bucket, a, b in zip(*(batch.column(c).to_pylist() for c in ("chunk", "kind", "bucket", "a", "b")), strict=True):
                if (kind, bucket) != part:
                    part, codes, values, tree = (kind, bucket), np.zeros(0, np.uint64), np.zeros(0, np.float32), sent.value
                if chunk is None:
                    codes = _codes(a)
                    values = _unpack(b).astype(np.int64)
                    if kind == GRAMS:
                        tree = tree.on(ContextTree(_levels(codes, values, depth, BASE), BASE))
                        values = _blocks(tree, codes)
                    continue
                asked = _codes(a)
                at = np.searchsorted(codes, asked)
                at[at == len(codes)] = 0
                known = codes[at] == asked if len(codes) else np.zeros(len(asked), bool)
                if kind == WORDS:
                    out.append((chunk, kind, bucket, _pack(values[at])))  # every word has a row
                    continue
                got = np.zeros(len(asked), np.float32)
                got[known] = values[at[known]]
                got[~known] = _blocks(tree, asked[~known])
                out.append((chunk, kind, bucket, got.tobytes()))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["chunk", "kind", "bucket", "b"])

    return run


SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, logs double, score double"


def _scorer(depth: int, buckets: int, trained: bool):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return pa.table({"doc_id": pa.array([], pa.int64()), "held_out": pa.array([], pa.bool_()), "n_tokens": pa.array([], pa.int64()), "n_known": pa.array([], pa.int64()), "logs": pa.array([], pa.float64()), "score": pa.array([], pa.float64())})
        got = sorted(zip(*(right.column(c).to_pylist() for c in ("kind", "bucket", "b")), strict=True))
        names, index, first, _ = _chunk_words(left)
        c = [_unpack(b).astype(np.int64) for k, _, b in got if k == WORDS]
        c = np.concatenate(c) if c else np.zeros(0, np.int64)
        if len(c) != len(names):
            raise RuntimeError("a chunk's counts don't belong to its words")
        doc = np.repeat(np.arange(left.num_rows), np.diff(first))
        logs = np.bincount(doc, np.log10(c + 1.0)[index], left.num_rows)
        known = np.bincount(doc, c[index] > 0, left.num_rows).astype(np.int64)
        del names, index, doc
        score = np.zeros(left.num_rows)
        data, at = buffers(left.column("text"))
        if trained:
            codes = _asked(left, depth)
            order, _ = _by_bucket(codes, buckets)
            value = np.concatenate([np.frombuffer(b, np.float32) for k, _, b in got if k == GRAMS])
            if len(value) != len(codes):
                raise RuntimeError("a chunk's answers don't belong to its grams")
            by_code = np.empty(len(codes))
            by_code[order] = value
            for lo, hi, grams, start in gram_parts(data, at, depth):
                by = np.argsort(grams)
                ranked = grams[by]
                new = np.concatenate([[True], ranked[1:] != ranked[:-1]])
                rank = np.cumsum(new) - 1
                each = np.empty(len(grams))
                each[by] = by_code[np.searchsorted(codes, ranked[new])][rank]
                score[lo:hi] += np.add.reduceat(each, start[:-1])
        else:
            score = (np.diff(at) + 1) * 8 * np.log10(0.5)
        return pa.table({"doc_id": left.column("doc_id"), "held_out": left.column("held_out"), "n_tokens": pa.array(np.diff(first) + 1), "n_known": pa.array(known), "logs": pa.array(logs), "score": pa.array(score)})

    return run


def score_texts(docs: DataFrame, *, depth: int = 5, chunk_bytes: int = 8 << 20, part_bytes: int = 16 << 20, most_parts: int = 4096, folds: int = 7, fold: int = 2) -> DataFrame:
    """Per document doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Texts are A-Z lower-cased. Tokens are words ``[^\\x20\\x09-\\x0D]+`` and one end; the base sums the log10 of their
    add-one unigram probabilities. ``score`` is the model's log10 probability of all bytes and the end. Learning leaves
    out the held-out fold and rows without id, which count as held out. Null text is empty: one token, its end. Rows
    that repeat an id are scored each; extra columns are ignored. With nothing to learn from, bytes are even odds. There
    is a part of the model for each ``part_bytes`` of text, up to ``most_parts``. ``depth`` is at least 3 and at most 7.
    """
    if not BASE < depth <= 7:
        raise ValueError("depth must be 3 to 7")
    spark = docs.sparkSession
    held = F.coalesce(held_out("doc_id", folds, fold), F.lit(True))
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), held.alias("held_out"))
    size, trained = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)), F.coalesce(F.sum((~F.col("held_out")).cast("long")), F.lit(0))).first()
    parts = int(min(most_parts, max(16, size // part_bytes)))
    counted = docs.where("not held_out").select("text").mapInArrow(_gram_counter(depth, parts), "bucket int, a binary, b binary")
    met = counted.repartitionById(parts, "bucket").sortWithinPartitions("bucket")
    above = ["codes", "counts", "keys", "totals"]
    grams = cut(met.mapInArrow(_totals(_gram_piece(depth), ["a", "b", *above]), "bucket int, a binary, b binary, codes binary, counts binary, keys binary, totals binary"))
    upper = spark.sparkContext.broadcast(_upper_tree(grams.select(*above).toArrow()))  # at most 2**16 contexts

    chunks = int(size // chunk_bytes + 1)
    dealt = docs.withColumn("chunk", F.floor(F.rand(7) * chunks).cast("long"))  # rows that are alike must not meet in one chunk
    dealt = dealt.repartition(chunks, "chunk")
    asks = cut(dealt.groupBy("chunk").applyInArrow(_ask(depth, parts), ASK))
    met = asks.where(F.col("kind") == WORDS).select("bucket", "a", "b").repartitionById(parts, "bucket").sortWithinPartitions("bucket")
    words = cut(met.mapInArrow(_totals(_word_piece, ["a", "b", "v", "n"]), "bucket int, a binary, b binary, v long, n long"))
    seen, n = words.agg(F.coalesce(F.sum("v"), F.lit(0)), F.coalesce(F.sum("n"), F.lit(0))).first()
    own = lambda df, kind: df.select(F.lit(None).cast("long").alias("chunk"), F.lit(kind).alias("kind"), "bucket", "a", "b")
    asked = asks.select("chunk", "kind", "bucket", "a", F.lit(None).cast("binary").alias("b"))
    if not trained:
        asked = asked.where(F.col("kind") == WORDS)
    both = own(words, WORDS).unionByName(own(grams, GRAMS)).unionByName(asked)
    both = both.withColumn("to", F.col("kind") * parts + F.col("bucket")).repartitionById(2 * parts, "to").sortWithinPartitions("to", "chunk")
    answers = both.mapInArrow(_answer(upper, depth), "chunk long, kind int, bucket int, b binary")
    out = dealt.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(_scorer(depth, parts, trained > 0), SCORED)
    n, v = n + trained, seen + (trained > 0)
    base = F.col("logs") + float(np.log10(trained + 1)) - F.col("n_tokens") * float(np.log10(max(n + v + 1, 1)))
    return out.select("doc_id", "held_out", "n_tokens", (F.col("n_known") + int(trained > 0)).alias("n_known"), F.lit(int(n)).cast("long").alias("train_tokens"), base.alias("base_score"), "score")


def op4_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: scores of all documents."""
    return score_texts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
