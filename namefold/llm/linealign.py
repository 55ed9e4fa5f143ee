"""Line dedup by pairwise alignment: later documents lose the blocks of lines that align with an earlier document.

1. Pairs. A line of enough words, or a shortest run of lines that has them, is a window, and its hash leads from all
   documents that hold it to the first of them. So a document's partners are few, whatever its lines have in common with
   others, no line is too common to count, and no overlap is lost: a run of lines that any earlier document shares is
   covered by its windows (those that start and those that end at each of its lines), and each has a first holder.
2. Alignment. A pair's shared windows are aligned by patience diff; windows that follow each other on both sides make a
   block (``align``).
3. The blocks of all partners are deleted from the later document.

``common_blocks`` aligns the whole line sequences of one given pair.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructType

from namefold.llm.shared import cut, lean, numbered, quoted, unused

BLANK = " \t\n\r\x0b\x0c"


def text_lines(text: str | None) -> list[str]:
    """Lines between line feeds; null and empty texts have none."""
    return text.split("\n") if text else []


def line_key(line: str) -> int:
    """Signed 64-bit hash of a line without blanks at its ends."""
    return xxhash.xxh3_64_intdigest(line.strip(BLANK).encode()) - (1 << 63)


def _rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest subsequence of pairs, sorted by the first, whose second rises."""
    tails: list[int] = []
    at: list[int] = []
    back = [-1] * len(pairs)
    for k, (_, y) in enumerate(pairs):
        i = bisect_left(tails, y)
        back[k] = at[i - 1] if i else -1
        if i == len(tails):
            tails.append(y)
            at.append(k)
        else:
            tails[i], at[i] = y, k
    out, k = [], at[-1] if at else -1
    while k >= 0:
        out.append(pairs[k])
        k = back[k]
    return out[::-1]


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Index pairs of equal items of ``a`` and ``b``, rising in both, found by patience diff."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        i, m, j, n = todo.pop()
        while i < m and j < n and a[i] == b[j]:
            out.append((i, j))
            i, j = i + 1, j + 1
        while i < m and j < n and a[m - 1] == b[n - 1]:
            m, n = m - 1, n - 1
            out.append((m, n))
        if i >= m or j >= n:
            continue
        ca, cb = Counter(a[i:m]), Counter(b[j:n])
        where = {x: y for y, x in enumerate(b[j:n], j) if cb[x] == 1}
        anchors = _rising([(x, where[a[x]]) for x in range(i, m) if ca[a[x]] == 1 and a[x] in where])
        if not anchors:
            if ca.keys() & cb.keys():
                out += _repeats(a, b, i, m, j, n)
            continue
        out += anchors
        ends = [(i - 1, j - 1), *anchors, (m, n)]
        todo += [(p + 1, q, r + 1, s) for (p, r), (q, s) in zip(ends, ends[1:], strict=False)]
    return sorted(out)


def _repeats(a: list[int], b: list[int], i: int, m: int, j: int, n: int) -> list[tuple[int, int]]:
    """A gap without anchors: the first rising match of each item in turn."""
    places: dict[int, list[int]] = {}
    for y in range(j, n):
        places.setdefault(b[y], []).append(y)
    out, last = [], j - 1
    for x in range(i, m):
        here = places.get(a[x])
        if here and (k := bisect_left(here, last + 1)) < len(here):
            last = here[k]
            out.append((x, last))
    return out


def common_blocks(later: list[tuple[int, int, int]], earlier: list[tuple[int, int]], min_words: int) -> list[int]:
    """Positions of the later side to delete. Items: (position, key, words) and (position, key), positions without blank lines.

    Keys that the first side repeats beyond the aligned ones are left.
    """
    later, earlier = sorted(later), sorted(earlier)
    matched = patience([k for _, k, _ in later], [k for _, k in earlier])
    out: list[int] = []
    run: list[int] = []
    words, last = 0, None
    for x, y in [*matched, (-1, -1)]:
        here = (later[x][0], earlier[y][0]) if x >= 0 else None
        if last is None or here != (last[0] + 1, last[1] + 1):
            if run and words >= min_words:
                out += run
            run, words = [], 0
        if here is not None:
            run.append(here[0])
            words += later[x][2]
        last = here
    return out


def windows(keys: list[int], words: list[int], min_words: int) -> dict[int, tuple[list[int], int]]:
    """Places and number of lines by hash of the shortest windows of ``min_words`` words that start or end at a line.

    Lines of fewer words in all make one window, which equals only windows of whole documents.
    """
    if sum(words) < min_words:
        return {xxhash.xxh3_64_intdigest(b"whole" + np.array(keys, np.int64).tobytes()) - (1 << 63): ([0], len(keys))} if keys else {}
    spans, low, held = set(), 0, 0
    for high, n in enumerate(words):
        held += n
        while held >= min_words:  # the first ends that suffice for the starts, then the last start that suffices for the end
            spans.add((low, high))
            held, low = held - words[low], low + 1
        if low:
            back, total = low, held
            while total < min_words:
                back -= 1
                total += words[back]
            spans.add((back, high))
    data = np.array(keys, np.int64).tobytes()
    out: dict[int, tuple[list[int], int]] = {}
    for low, high in sorted(spans):
        key = keys[low] if low == high else xxhash.xxh3_64_intdigest(data[8 * low : 8 * high + 8]) - (1 << 63)
        out.setdefault(key, ([], high + 1 - low))[0].append(low)
    return out


def _occurrences(min_words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(key, doc_id, row, places, lines): the windows of each document; places count the lines that aren't blank."""
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [], [])
            for doc, row, text in zip(*(batch.column(i) for i in range(3)), strict=True):
                keys, words = [], []
                for line in text_lines(text.as_py()):
                    if n := len(line.encode().split()):
                        keys.append(line_key(line))
                        words.append(n)
                for key, (places, n) in windows(keys, words, min_words).items():
                    for col, v in zip(out, (key, doc.as_py(), row.as_py(), places, n), strict=True):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.int32()), strict=True)], names=["key", "doc_id", "row", "places", "lines"])

    return run


def align(later: list[tuple[int, int, int]], earlier: list[tuple[int, int, int]], passes: int = 8) -> tuple[set[int], int]:
    """Places of the later side that aligned blocks cover, and how many blocks. Items: (place, lines, key) of shared windows.

    Patience diff aligns the windows in order; it is run again on the later windows that it left, which finds blocks that
    were moved or are repeated. Aligned windows that follow each other on both sides make one block. After ``passes`` runs
    each window that is left counts as a block of its own.
    """
    earlier = sorted(earlier)
    keys = [k for *_, k in earlier]
    left, gone, blocks = sorted(later), set(), 0
    for _ in range(passes):
        if not left:
            return gone, blocks
        matched = patience([k for *_, k in left], keys)
        end, shift = -1, None
        for x, y in matched:
            place, lines, _ = left[x]
            if place > end + 1 or place - earlier[y][0] != shift:
                blocks += 1
            end, shift = place + lines - 1, place - earlier[y][0]
            gone.update(range(place, place + lines))
        done = {x for x, _ in matched}
        left = [item for x, item in enumerate(left) if x not in done and not gone.issuperset(range(item[0], item[0] + item[1]))]
    for place, lines, _ in left:
        gone.update(range(place, place + lines))
    return gone, blocks + len(left)


ALIGNED = "doc_id long, row long, places array<int>, n_partners int, n_blocks int"


def _aligner(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each later document against each of its partners; the deletions of all are united."""
    for batch in batches:
        places, partners, blocks = [], [], []
        for shared in batch.column(2):
            by: dict[tuple[int, int], tuple[list, list]] = {}
            for key, w in enumerate(shared.as_py()):
                mine, theirs = by.setdefault((w["doc_id"], w["row"]), ([], []))
                mine += [(p, w["lines"], key) for p in w["places"]]
                theirs.append((w["place"], w["lines"], key))
            found = [align(*sides) for sides in by.values()]
            places.append(sorted(set().union(*(g for g, _ in found))))
            partners.append(len(found))
            blocks.append(sum(n for _, n in found))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(places, pa.list_(pa.int32())), pa.array(partners, pa.int32()), pa.array(blocks, pa.int32())], names=["doc_id", "row", "places", "n_partners", "n_blocks"])


def deletions(docs: DataFrame, min_words: int = 10) -> DataFrame:
    """(doc_id, row, places, n_partners, n_blocks): the places, among lines that aren't blank, that each later document loses to its partners.

    The partners of a document are the first holders of its windows. First holders are written before they are joined
    back, so a window that very many documents share is split there; of its earlier places only the first is needed.
    """
    keyed = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("row"), "text")
    held = keyed.mapInArrow(lean(_occurrences(min_words)), "key long, doc_id long, row long, places array<int>, lines int")
    here = F.struct("doc_id", "row", F.element_at("places", 1).alias("place"))
    first = held.groupBy("key").agg(F.min(here).alias("first"), F.max(here).alias("last"))
    first = cut(first.where("first.doc_id < last.doc_id or first.row < last.row").select("key", "first"))
    later = held.join(first, "key").where("struct(doc_id, row) > struct(first.doc_id, first.row)")
    window = F.struct("first.doc_id", "first.row", "first.place", "lines", "places")
    return later.groupBy("doc_id", "row").agg(F.collect_set(window).alias("shared")).mapInArrow(lean(_aligner), ALIGNED)


def dedup_lines(docs: DataFrame, min_words: int = 10, names: tuple[str, ...] = ("_n_lines", "_n_removed")) -> DataFrame:
    """``docs`` with their lines deduplicated in ``text``, and two counts (long) beside, under ``names``: lines, and lines removed.

    A block is a run of neighbouring lines (blank ones aside) that any document with a lesser doc_id holds as well; it
    goes if it has ``min_words`` words or more, and so do all lines of a shorter document that an earlier one equals line
    by line. Lines are compared without blanks at their ends. The first holder of a line always keeps it. Kept lines
    stay byte for byte. Texts that are null or empty and rows without doc_id stay as they are, with null counted as no
    lines; rows that repeat an id with another text are ordered by a hash of the text, and exact repeats of a row count
    as one document. Other columns pass through, whatever their names but ``names``; two more ``names`` also give the
    numbers of partners and of aligned blocks.
    """
    extra = ["n_partners", "n_blocks"][: len(names) - 2]
    at_id, at_row, at_gone, *at_extra = unused([*docs.columns, *names], "_gone_id", "_gone_row", "_gone", *extra)
    gone = deletions(docs, min_words).select(F.col("doc_id").alias(at_id), F.col("row").alias(at_row), F.col("places").alias(at_gone), *[F.col(c).cast("long").alias(a) for c, a in zip(extra, at_extra, strict=True)])
    kept = docs.join(gone, (F.col("doc_id").cast("long") == F.col(at_id)) & (F.xxhash64("text") == F.col(at_row)), "left")
    fields = docs.schema.fields
    columns = [f.name for f in fields]
    at = columns.index("text")

    def cutter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, n_lines, n_removed = [], [], []
            for text, gone in zip(batch.column(at), batch.column(len(columns)), strict=True):
                text, gone = text.as_py(), gone.as_py()
                lines = text_lines(text)
                n_lines.append(len(lines))
                n_removed.append(len(gone or ()))
                if gone:
                    gone, place, kept = set(gone), -1, []
                    for line in lines:
                        if line.strip(BLANK):
                            place += 1
                            if place in gone:
                                continue
                        kept.append(line)
                    text = "\n".join(kept)
                texts.append(text)
            cols = list(batch.columns[: len(columns)])
            cols[at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays([*cols, pa.array(n_lines, pa.int64()), pa.array(n_removed, pa.int64()), *batch.columns[len(columns) + 1 :]], names=[*columns, *names])

    schema = StructType([*fields])
    for name in names:
        schema = schema.add(name, LongType())
    given = kept.select(*map(quoted, columns), at_gone, *[F.coalesce(F.col(a), F.lit(0)) for a in at_extra])
    return numbered(given).mapInArrow(lean(cutter), schema)


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: counts and a digest of what line dedup leaves of every document."""
    out = dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet"), names=("n_lines", "n_removed", "n_partners", "n_blocks"))
    return out.select("doc_id", "n_lines", "n_removed", "n_partners", "n_blocks", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
