"""Repeated passages across documents: each byte covered by a string of ``length`` bytes that an earlier document has.

The whole corpus can't be one index, so it is cut along its own content. In every string of ``length`` bytes the 24-byte
gram of least hash is its anchor, wherever the string occurs; so equal strings meet under one anchor. Neighbouring
strings of a document with the same anchor occurrence form a flank.

1. Anchors that occur in two documents are found by their hashes and noted in a bit table of fixed size. It only saves
   work: a bit set by chance lets an anchor through that later finds no partner.
2. Flanks of such anchors meet by anchor. A flank that equals one of an earlier document is repeated as a whole.
3. The first holder of a flank, where its anchor has other flanks too, may still repeat a part of one of those. Such
   flanks are indexed by a run-compressed Burrows-Wheeler transform and streamed through it: matching statistics of
   ``length`` or more mark repeated strings. To ask only earlier documents, the flanks of an anchor are numbered by
   document; a flank asks the blocks of those before it that its number's binary digits name.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.llm.runindex import RunIndex
from namefold.llm.shared import cut
from namefold.llm.textbytes import buffers, from_planes, mix64, planes, slices

GRAM = 24
TABLE_BITS = 27  # a bit table of 16 MB
_PLACE = np.uint64(28)
_KEYS = np.random.default_rng(77).integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INVERSE = pow(_BASE, -1, 2**64)


def _gram_hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the GRAM bytes from each place on."""
    n = len(data) - GRAM + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    words = np.ndarray((len(data) - 7,), np.uint64, np.ascontiguousarray(data), strides=(1,))
    h = words[:n] * np.uint64(0x9E3779B97F4A7C15)
    h += words[8 : n + 8] * np.uint64(0xC2B2AE3D27D4EB4F)
    h += words[16 : n + 16] * np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h


def anchors(data: np.ndarray, offsets: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Per flank: anchor hash, text index, first string's start, number of strings, anchor's place after it; all in ``data``'s places."""
    h = _gram_hashes(data)
    width = length - GRAM + 1
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(4))
    if len(h) >= 1 << int(_PLACE):
        raise ValueError("a text of over 256 MB")
    key = h & ~np.uint64((1 << int(_PLACE)) - 1)
    key |= np.arange(len(h), dtype=np.uint64)
    reach = 1
    while reach * 2 <= width:
        key = np.minimum(key[:-reach], key[reach:])
        reach *= 2
    if reach < width:
        key = np.minimum(key[:n], key[width - reach : width - reach + n])
    inner = offsets[(offsets > 0) & (offsets < n)]
    start = np.unique(np.concatenate([np.zeros(1, np.int64), np.flatnonzero(key[1:] != key[:-1]) + 1, inner]))
    doc = np.searchsorted(offsets, start, "right") - 1
    stop = np.minimum(np.append(start[1:], n), offsets[doc + 1] - length + 1)
    keep = stop > start
    start, stop, doc = start[keep], stop[keep], doc[keep]
    place = (key[start] & np.uint64((1 << int(_PLACE)) - 1)).astype(np.int64)
    return mix64(h[place]), doc, start, stop - start, place - start  # mixed again: least hashes crowd at the low end


def _flank_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of data[start:end] for each flank."""
    n = len(data)
    power = np.full(n, _BASE, np.uint64)
    power[:1] = 1
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_KEYS[data] * np.multiply.accumulate(power), dtype=np.uint64)])
    back = np.full(n, _BASE_INVERSE, np.uint64)
    back[:1] = 1
    return mix64((total[end] - total[start]) * np.multiply.accumulate(back)[start] + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def _noting(length: int, bits: int, buckets: int, most: int = 1_500_000):
    """Anchor hashes of each part by bucket of their value, those of several documents twice."""

    def pack(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        value, doc = np.concatenate([v for v, _ in held]), np.concatenate([d for _, d in held])
        order = np.argsort(value)
        value, doc = value[order], doc[order]
        first = np.flatnonzero(np.concatenate([[True], value[1:] != value[:-1]])) if len(value) else np.zeros(0, np.int64)
        low, high = (np.minimum.reduceat(doc, first), np.maximum.reduceat(doc, first)) if len(first) else (doc, doc)
        one, many = value[first], value[first[low != high]]
        edge = np.arange(buckets + 1, dtype=np.uint64) << np.uint64(bits - (buckets.bit_length() - 1))
        a, b = np.searchsorted(one, edge), np.searchsorted(many, edge)
        a[-1], b[-1] = len(one), len(many)
        return pa.RecordBatch.from_arrays(
            [pa.array(range(buckets), pa.int32()), *(pa.array([planes(np.diff(v[x:y], prepend=np.uint64(0))) for x, y in zip(at, at[1:], strict=False)], pa.binary()) for v, at in ((one, a), (many, b)))], names=["bucket", "one", "many"]
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0
        for batch in batches:
            data, at = buffers(batch.column(1))
            ids = batch.column(0).to_numpy()
            for lo, hi in slices(at):
                found, doc, *_ = anchors(data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo], length)
                held.append((found >> np.uint64(64 - bits), ids[lo + doc]))
                size += len(found)
                if size > most:
                    yield pack(held)
                    held, size = [], 0
        if held:
            yield pack(held)

    return run


def _bit_piece(bits: int, buckets: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        parts = [np.cumsum(from_planes(raw), dtype=np.uint64) for name in ("one", "many") for raw in table.column(name).to_pylist() if raw]
        value = np.sort(np.concatenate(parts)) if parts else np.zeros(0, np.uint64)
        value = value[1:][value[1:] == value[:-1]]
        per = (1 << TABLE_BITS) // buckets
        place = (value >> np.uint64(max(0, bits - TABLE_BITS))).astype(np.int64) - key[0].as_py() * per
        piece = np.zeros(per, bool)
        piece[place] = True
        return pa.table({"bucket": pa.array([key[0].as_py()], pa.int32()), "piece": pa.array([np.packbits(piece, bitorder="little").tobytes()], pa.binary())})

    return run


def repeated_anchors(texts: DataFrame, length: int, bits: int, buckets: int) -> np.ndarray:
    """Bit table of the anchors that occur in two documents or more, with chance ones."""
    noted = texts.select("doc_id", "text").mapInArrow(_noting(length, bits, buckets), "bucket int, one binary, many binary")
    pieces = noted.groupBy("bucket").applyInArrow(_bit_piece(bits, buckets), "bucket int, piece binary").collect()
    table = np.zeros((1 << TABLE_BITS) // 8, np.uint8)
    per = len(table) // buckets
    for r in pieces:
        table[r["bucket"] * per : (r["bucket"] + 1) * per] = np.frombuffer(r["piece"], np.uint8)
    return table


FLANKS = "anchor long, flank long, doc_id long, row long, start long, n long, sure boolean"


def _merged(doc: np.ndarray, row: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ranges sorted by (doc, row, start), those that touch or overlap made one."""
    if not len(doc):
        return doc, row, start, stop
    new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (row[1:] != row[:-1])])
    # ends so far, text by text: a rising offset keeps one text's ends below the next one's
    text = np.cumsum(new) - 1
    far = int(stop.max()) + 1
    seen = np.maximum.accumulate(stop + text * far) - text * far
    new[1:] |= start[1:] > seen[:-1]
    first = np.flatnonzero(new)
    return doc[first], row[first], start[first], np.maximum.reduceat(stop, first)


def _hits(table: np.ndarray, found: np.ndarray, bits: int) -> np.ndarray:
    place = ((found >> np.uint64(64 - bits)) >> np.uint64(max(0, bits - TABLE_BITS))).astype(np.int64)
    return (table[place >> 3] >> (place & 7).astype(np.uint8) & 1).astype(bool)


def _noted(table: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Whether hashes are noted in a word table (``_word_table``)."""
    return (table[(h >> np.uint64(46)).astype(np.int64)].view(np.uint64) >> (h & np.uint64(63)) & np.uint64(1)).astype(bool)


def _emit(sent, length: int, bits: int, few=None, most: int = 400_000):
    """Flanks of noted anchors. Of equal flanks in a part only the earliest document's goes on; the others are sure, as merged ranges.

    ``few``, a word table of anchors: only those, with the flank's bytes, and only the earliest.
    """
    bodies = few is not None

    def pack(held: list[tuple[np.ndarray, ...]], body: list[bytes]) -> pa.RecordBatch:
        anchor, flank, doc, row, start, n = (np.concatenate(c) for c in zip(*held, strict=True))
        order = np.lexsort((start, row, doc, flank, anchor))
        a, f, d = anchor[order], flank[order], doc[order]
        new = np.concatenate([[True], (a[1:] != a[:-1]) | (f[1:] != f[:-1])]) if len(a) else np.zeros(0, bool)
        head = np.maximum.accumulate(np.where(new, np.arange(len(a)), 0))
        mine = d == d[head]
        if bodies:
            order = order[new]
            cols = [pa.array(c[order].view(np.int64)) for c in (anchor, flank)] + [pa.array(doc[order]), pa.array([body[i] for i in order], pa.binary())]
            return pa.RecordBatch.from_arrays(cols, names=["anchor", "flank", "doc_id", "body"])
        sure, order = order[~mine], order[mine]
        sure = sure[np.lexsort((start[sure], row[sure], doc[sure]))]
        d, r, lo, hi = _merged(doc[sure], row[sure], start[sure], start[sure] + n[sure])
        none = np.zeros(len(d), np.int64)
        cols = [np.concatenate(x) for x in ((anchor[order].view(np.int64), none), (flank[order].view(np.int64), none), (doc[order], d), (row[order], r), (start[order], lo), (n[order], hi - lo), (np.zeros(len(order), bool), np.ones(len(d), bool)))]
        return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["anchor", "flank", "doc_id", "row", "start", "n", "sure"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        body: list[bytes] = []
        size = 0
        for batch in batches:
            data, at = buffers(batch.column(2))
            ids, rows = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for lo, hi in slices(at):
                part = data[at[lo] : at[hi]]
                found, doc, start, n, shift = anchors(part, at[lo : hi + 1] - at[lo], length)
                hit = _hits(sent.value, found, bits)
                if bodies:
                    hit &= _noted(few.value, found)
                found, doc, start, n, shift = found[hit], doc[hit], start[hit], n[hit], shift[hit]
                end = start + n + length - 1
                flank = mix64(_flank_hashes(part, start, end) + shift.astype(np.uint64))
                held.append((found, flank, ids[lo + doc], rows[lo + doc], start - (at[lo + doc] - at[lo]), n))
                if bodies:
                    raw = part.tobytes()
                    body += [raw[s:e] for s, e in zip(start.tolist(), end.tolist(), strict=True)]
                size += len(found)
                if size > most:
                    yield pack(held, body)
                    held, body, size = [], [], 0
        if held:
            yield pack(held, body)

    return run


def _window_hashes(grid: np.ndarray, size: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the ``length`` symbols from each place of each row, and where there are so many."""
    n, width = grid.shape
    power = np.full(width, _BASE, np.uint64)
    power[:1] = 1
    back = np.full(width, _BASE_INVERSE, np.uint64)
    back[:1] = 1
    total = np.zeros((n, width + 1), np.uint64)
    np.cumsum(grid.astype(np.uint64) * np.multiply.accumulate(power), axis=1, out=total[:, 1:])
    places = max(1, width - length + 1)
    out = (total[:, length : length + places] - total[:, :places]) * np.multiply.accumulate(back)[:places]
    return out, np.arange(places)[None, :] + length <= size[:, None]


def inner_repeats(anchor: np.ndarray, doc: np.ndarray, bodies: list[bytes], length: int) -> np.ndarray:
    """For flanks sorted by anchor and document, by row: whether the string from byte i on is in a flank of the anchor of an earlier document.

    Hashes of the strings say which flanks may hold such a string and which are the first to have one; only these are
    indexed and only those are streamed. An anchor's indexed documents are numbered; a flank asks those before it, whose
    number's binary digits name one block of each size.
    """
    n = len(bodies)
    if not n:
        return np.zeros((0, 1), bool)
    size = np.array([len(b) for b in bodies], np.int64)
    width = int(size.max())
    grid = np.zeros((n, width + 1), np.int64)
    flat = np.frombuffer(b"".join(bodies), np.uint8).astype(np.int64) + 1
    grid[np.repeat(np.arange(n), size), np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)] = flat
    marked = np.zeros((n, max(1, width - length + 1)), bool)
    if width < length:
        return marked
    hashes, good = _window_hashes(grid[:, :width], size, length)
    group = np.cumsum(np.concatenate([[True], anchor[1:] != anchor[:-1]])) - 1
    row, _ = np.nonzero(good)
    key = mix64(hashes[good] ^ mix64(group[row].astype(np.uint64)))
    order = np.argsort(key)
    new = np.concatenate([[True], key[order][1:] != key[order][:-1]])
    first = np.flatnonzero(new)
    least = np.minimum.reduceat(doc[row][order], first)[np.cumsum(new) - 1]
    asks, leads = np.zeros(n, bool), np.zeros(n, bool)
    later = doc[row][order] > least
    asks[row[order][later]] = True
    shared = np.logical_or.reduceat(later, first)[np.cumsum(new) - 1]
    leads[row[order][~later & shared]] = True
    if not asks.any():
        return marked
    lead = np.flatnonzero(leads)
    fresh = np.concatenate([[True], (group[lead][1:] != group[lead][:-1]) | (doc[lead][1:] != doc[lead][:-1])])
    serial = np.cumsum(fresh) - 1
    heads = np.searchsorted(group[lead], np.arange(group[-1] + 1))  # first lead of each anchor
    base = np.where(heads < len(lead), serial[np.minimum(heads, len(lead) - 1)], serial[-1] + 1)
    rank = serial - base[group[lead]]
    ask = np.flatnonzero(asks)
    # leads of the same anchor and a smaller document, as a count of documents
    at = np.searchsorted(group[lead] * (n + 1) + _dense(doc[lead], doc), group[ask] * (n + 1) + _dense(doc[ask], doc))
    before = np.where(at > heads[group[ask]], rank[np.maximum(at - 1, 0)] + 1, 0)
    level = 0
    while (1 << level) <= int(before.max()):
        one = (before >> level & 1).astype(bool)
        block = (before[one] >> level) - 1
        held = (rank >> level) % 2 == 0
        source, own = lead[held], rank[held] >> level
        index = RunIndex(np.where(grid[source] > 0, grid[source] + 257 * own[:, None], 0)[np.arange(width + 1)[None, :] <= size[source][:, None]], width)
        asked = ask[one]
        got = index.matching_statistics(np.where(grid[asked] > 0, grid[asked] + 257 * block[:, None], 0)[:, :width], size[asked])
        marked[asked] |= got[:, : marked.shape[1]] >= length
        level += 1
    return marked


def _dense(values: np.ndarray, all_values: np.ndarray) -> np.ndarray:
    """Place of each value among the distinct ones of ``all_values``."""
    return np.searchsorted(np.unique(all_values), values)


def _detail(length: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        anchor, flank, doc = (table.column(c).to_numpy() for c in ("anchor", "flank", "doc_id"))
        body = table.column("body").to_pylist()
        order = np.lexsort((doc, flank, anchor))
        order = order[np.concatenate([[True], (anchor[order][1:] != anchor[order][:-1]) | (flank[order][1:] != flank[order][:-1])])]
        order = order[np.lexsort((doc[order], anchor[order]))]
        masks = inner_repeats(anchor[order], doc[order], [body[i] for i in order], length)
        row, first = np.nonzero(np.diff(np.pad(masks, ((0, 0), (1, 0))).astype(np.int8), axis=1) == 1)
        _, last = np.nonzero(np.diff(np.pad(masks, ((0, 0), (0, 1))).astype(np.int8), axis=1) == -1)
        return pa.table({"anchor": pa.array(anchor[order][row]), "flank": pa.array(flank[order][row]), "offset": pa.array(first, pa.int64()), "m": pa.array(last - first + 1, pa.int64())})

    return run


def _merger(length: int):
    """Covered byte ranges from rows of repeated strings' starts (doc_id, row, start, n), sorted; ranges that a batch's end cuts may touch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            doc, row, start, n = (batch.column(i).to_numpy() for i in range(4))
            cols = _merged(doc, row, start, start + n + length - 1)
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["doc_id", "row", "start", "end"])

    return run


def _joined(ranges: list[dict]) -> list[tuple[int, int]]:
    """A text's ranges in order, touching ones made one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted((x["start"], x["end"]) for x in ranges):
        if out and a <= out[-1][1]:
            out[-1] = out[-1][0], max(b, out[-1][1])
        else:
            out.append((a, b))
    return out


ROUTED = "doc_id long, row long, n_bytes long, sha string, body binary"
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:long,end:long>>"
_WORDS = 1 << 18


def _route(sent):
    """Texts that may have marks go on with their bytes, the others with their digest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = batch.column(3).to_numpy(zero_copy_only=False).view(np.uint64)
            hit = _noted(sent.value, h)
            texts = [(t.as_py() or "").encode() for t in batch.column(2)]
            ids = batch.column(0)
            on = hit & ids.is_valid().to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays(
                [
                    ids, batch.column(1), pa.array([len(t) for t in texts], pa.int64()), pa.array([None if k else hashlib.sha256(t).hexdigest() for t, k in zip(texts, on, strict=True)], pa.string()),
                    pa.array([t if k else None for t, k in zip(texts, on, strict=True)], pa.binary()),
                ], names=["doc_id", "row", "n_bytes", "sha", "body"],
            )

    return run


def _finish():
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            doc, sizes, sha, body, marks = (batch.column(c) for c in ("doc_id", "n_bytes", "sha", "body", "marks"))
            removed, spans, digest = [], [], []
            for i in range(batch.num_rows):
                m, raw = marks[i].as_py(), body[i].as_py()
                got = _joined(m) if m else []
                spans.append([{"start": a, "end": b} for a, b in got])
                removed.append(sum(b - a for a, b in got))
                if raw is None:
                    digest.append(sha[i].as_py())
                    continue
                keep, at = hashlib.sha256(), 0
                for a, b in got:
                    keep.update(raw[at:a])
                    at = b
                keep.update(raw[at:])
                digest.append(keep.hexdigest())
            yield pa.RecordBatch.from_arrays([doc, sizes, pa.array(removed, pa.int64()), pa.array([len(x) for x in spans], pa.int64()), pa.array(digest, pa.string()), pa.array(spans, kind)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"])

    return run


def _word_table(rows: DataFrame, hashed: str) -> np.ndarray:
    """A bit table of 2**24 bits over a column of 64-bit hashes: the upper 18 bits say the word, the lower 6 the bit."""
    got = rows.select(F.shiftrightunsigned(hashed, 46).alias("w"), F.expr(f"shiftleft(1L, cast({hashed} & 63 as int))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b")).toArrow()
    table = np.zeros(_WORDS, np.int64)
    table[got.column("w").to_numpy()] = got.column("b").to_numpy()
    return table


def repeated_bytes(docs: DataFrame, *, length: int = 50, flanks_per_index: int = 40_000) -> DataFrame:
    """Per row doc_id, n_bytes, n_removed, n_spans, kept_sha256 and the removed spans (start, end in bytes).

    A byte of the UTF-8 text goes if a string of ``length`` bytes that covers it also starts in a document of smaller
    doc_id; strings are judged on the input. Null texts are empty; texts shorter than ``length`` keep everything. A row
    without id keeps everything and takes nothing from others; rows that repeat an id don't take from each other, as
    neither id is smaller. Extra columns are ignored; an empty table gives no rows.
    """
    if not GRAM + 8 <= length <= GRAM + 62:
        raise ValueError(f"length must be {GRAM + 8} to {GRAM + 62}")
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("row"), "text")
    texts = docs.where(F.col("doc_id").isNotNull() & (F.octet_length("text") >= length))
    size = texts.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    bits = min(60, max(TABLE_BITS, int(size).bit_length() + 5))
    buckets = 1 << min(12, max(4, int(size >> 23).bit_length()))
    sent = spark.sparkContext.broadcast(repeated_anchors(texts, length, bits, buckets))
    flanks = texts.select("doc_id", "row", "text").mapInArrow(_emit(sent, length, bits), FLANKS)
    flanks = cut(flanks)
    by_anchor, by_flank = Window.partitionBy("anchor"), Window.partitionBy("anchor", "flank")
    met = flanks.where("not sure").drop("sure").repartition("anchor")
    met = met.withColumn("holder", F.min("doc_id").over(by_flank)).withColumn("several", F.min("flank").over(by_anchor) != F.max("flank").over(by_anchor))
    met = cut(met.where("several or doc_id > holder"))
    whole = met.where("doc_id > holder").select("doc_id", "row", "start", "n").union(flanks.where("sure").select("doc_id", "row", "start", "n"))
    asking = met.where("several and doc_id = holder")
    few = spark.sparkContext.broadcast(_word_table(asking, "anchor"))
    n_groups = asking.count() * 2 // flanks_per_index + 1
    bodies = texts.select("doc_id", "row", "text").mapInArrow(_emit(sent, length, bits, few), "anchor long, flank long, doc_id long, body binary")
    found = bodies.withColumn("part", F.pmod("anchor", F.lit(n_groups))).groupBy("part").applyInArrow(_detail(length), "anchor long, flank long, offset long, m long")
    partly = asking.join(found, ["anchor", "flank"]).select("doc_id", "row", F.col("start") + F.col("offset"), "m")
    ranges = whole.union(partly).repartition("doc_id", "row").sortWithinPartitions("doc_id", "row", "start").mapInArrow(_merger(length), "doc_id long, row long, start long, end long")
    marks = cut(ranges.groupBy("doc_id", "row").agg(F.collect_list(F.struct("start", "end")).alias("marks")))
    spread = F.expr("xxhash64(doc_id, row)")
    some = spark.sparkContext.broadcast(_word_table(marks.select(spread.alias("h")), "h"))
    routed = docs.select("doc_id", "row", "text", spread.alias("h")).mapInArrow(_route(some), ROUTED)
    return routed.join(marks, ["doc_id", "row"], "left").mapInArrow(_finish(), RESULT)


def op6_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: bytes of all documents that earlier documents have."""
    return repeated_bytes(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("spans")
