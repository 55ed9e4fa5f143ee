"""Pairs of names out of holder lists, counted in blocks of the name square, so that no pair is moved before it is counted.

Names fall into slices by hash, and a block holds the pairs of two slices. A list goes to the blocks its names touch, as
names and not as pairs, packed and compressed. What belongs to a name (its size, its features over the cap) goes to the
blocks of its slice in the same way, so pairs need no join for it. A block takes its left names piece by piece and so
holds a bounded number of pairs at a time.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PIECE = 2_000_000  # pairs, and rows of lists, in memory at a time
_SCHEMA = "kind string, block int, role int, payload binary"


def _names_out(names: pa.Array) -> list[bytes | int]:
    """Strings as the bytes of their letters and of their lengths, compressed."""
    names = names.cast(pa.large_binary())
    offsets = np.frombuffer(names.buffers()[1], np.int64)[names.offset : names.offset + len(names) + 1]
    data = names.buffers()[2]
    letters = data.slice(int(offsets[0]), int(offsets[-1] - offsets[0])) if len(names) and data is not None else pa.py_buffer(b"")
    return _numbers_out(np.diff(offsets)) + [letters.size, pa.compress(letters, "zstd", asbytes=True) if letters.size else b""]


def _numbers_out(values: np.ndarray) -> list[bytes | int | str]:
    """Numbers of 0 and more in as few bytes as the largest needs; doubles as places in a list of at most 256, or else byte by byte (all first bytes, all second ones)."""
    if values.dtype == np.float64:
        known, place = np.unique(values.view(np.uint64), return_inverse=True)
        few = 0 < len(known) <= 256
        raw = bytes([len(known) - 1]) + known.tobytes() + place.astype(np.uint8).tobytes() if few else np.ascontiguousarray(values.view(np.uint8).reshape(-1, 8).T).tobytes()
        return ["few" if few else "bytes", len(raw), pa.compress(raw, "zstd", asbytes=True) if raw else b""]
    top = int(values.max()) if len(values) else 0
    values = values.astype(np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.uint64)
    raw = values.tobytes()
    return [values.dtype.str, len(raw), pa.compress(raw, "zstd", asbytes=True) if raw else b""]


def _numbers_in(parts: list) -> np.ndarray:
    kind, size, raw = parts
    data = pa.decompress(raw, size, "zstd") if size else b""
    if kind == "few":
        n = 1 + data[0]
        return np.frombuffer(data, np.float64, n, 1)[np.frombuffer(data, np.uint8, offset=1 + 8 * n)]
    if kind == "bytes":
        return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(8, -1).T).view(np.float64).ravel()
    return np.frombuffer(data, kind)


def _names_in(parts: list) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum(_numbers_in(parts[:3]).astype(np.int64))])
    size, raw = parts[3:]
    letters = pa.decompress(raw, size, "zstd") if size else pa.py_buffer(b"")
    return pa.Array.from_buffers(pa.large_binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), letters])


def _block(x: int, y: int, grid: int) -> int:
    return min(x, y) * grid + max(x, y)


def _row(rows: list, kind: str, block: int, role: int, parts: list) -> None:
    import pickle

    rows.append((kind, block, role, pickle.dumps(parts, protocol=5)))


def _batch(rows: list) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([pa.array(columns[0], pa.string()), pa.array(columns[1], pa.int32()), pa.array(columns[2], pa.int32()), pa.array(columns[3], pa.binary())], names=["kind", "block", "role", "payload"])


def _deal_lists(grid: int, weighted: bool, star: bool):
    """Rows (kind, slices, holders[, w]) as payloads by block; ``star`` pairs a list's first name with the others only."""

    def packed(kind: str, sizes: np.ndarray, names: pa.Array, at: np.ndarray, w: np.ndarray | None, rows: list) -> None:
        feature = np.repeat(np.arange(len(sizes)), sizes)
        first = np.zeros(len(names), bool)
        first[np.cumsum(sizes)[:-1]] = True
        first[:1] = True
        of = [np.flatnonzero((at == s) & ~first if star else at == s) for s in range(grid)]
        count = [np.bincount(feature[x], minlength=len(sizes)) for x in of]
        left = [np.flatnonzero((at == s) & first) for s in range(grid)] if star else of
        left_count = [np.bincount(feature[x], minlength=len(sizes)) for x in left] if star else count
        for x in range(grid):
            for y in range(grid) if star else range(x, grid):
                same = not star and x == y
                good = left_count[x] > 1 if same else (left_count[x] > 0) & (count[y] > 0)
                if not good.any():
                    continue
                one = left[x][good[feature[left[x]]]]
                parts = [_numbers_out(left_count[x][good]), _names_out(names.take(pa.array(one)))]
                if not same:
                    two = of[y][good[feature[of[y]]]]
                    parts += [_numbers_out(count[y][good]), _names_out(names.take(pa.array(two)))]
                _row(rows, kind, _block(x, y, grid), 2 if same else 1, [*parts, _numbers_out(w[good]) if weighted else None])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0

        def out() -> Iterator[pa.RecordBatch]:
            table = pa.Table.from_batches(held).combine_chunks()
            for kind in pc.unique(table["kind"]).to_pylist():
                mine = table.filter(pc.equal(table["kind"], kind)).combine_chunks()
                lists, slices = mine["holders"].chunk(0), mine["slices"].chunk(0)
                rows: list = []
                w = mine["w"].to_numpy().astype(np.float64) if weighted else None
                packed(kind, pc.list_value_length(lists).to_numpy(), lists.flatten(), slices.flatten().to_numpy(), w, rows)
                if rows:
                    yield _batch(rows)

        for batch in batches:
            held.append(batch)
            size += len(batch.column(batch.schema.get_field_index("slices")).flatten())
            if size > PIECE:
                yield from out()
                held, size = [], 0
        if size:
            yield from out()

    return run


def _deal_facts(grid: int):
    """Rows (kind, slice, name, n[, heavy][, values]) as payloads for every block of their slice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            table = pa.Table.from_batches([batch])
            for kind in pc.unique(table["kind"]).to_pylist():
                for s in range(grid):
                    mine = table.filter(pc.and_(pc.equal(table["kind"], kind), pc.equal(table["slice"], s))).combine_chunks()
                    if not mine.num_rows:
                        continue
                    parts = [_names_out(mine["name"].chunk(0)), _numbers_out(mine["n"].to_numpy())]
                    for more in ("heavy", "values"):
                        if more not in mine.column_names:
                            continue
                        lists = mine[more].chunk(0)
                        parts += [_numbers_out(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)), _numbers_out(lists.flatten().to_numpy().view(np.uint64))]
                    rows: list = []
                    for y in range(grid):
                        _row(rows, kind, _block(s, y, grid), 0, parts)
                    yield _batch(rows)

    return run


def _outer(c1: np.ndarray, c2: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For groups of c1 and c2 rows: row of the first, row of the second and group of each pair of their products."""
    total = c1.astype(np.int64) * c2
    group = np.repeat(np.arange(len(total)), total)
    place = np.arange(total.sum()) - np.repeat(np.cumsum(total) - total, total)
    width = c2[group]
    return np.repeat(np.cumsum(c1) - c1, total) + place // width, np.repeat(np.cumsum(c2) - c2, total) + place % width, group


def _common(x: np.ndarray, y: np.ndarray, sizes: np.ndarray, values: np.ndarray) -> np.ndarray:
    """How many of their ``values`` (lists of ``sizes``) names x[i] and y[i] have in common."""
    begin = np.cumsum(sizes) - sizes
    out = np.zeros(len(x), np.int64)
    known, number = np.unique(values, return_inverse=True)
    have = np.sort(np.repeat(np.arange(len(sizes)), sizes) * len(known) + number)
    todo = np.flatnonzero((sizes[x] > 0) & (sizes[y] > 0))
    swap = sizes[x[todo]] > sizes[y[todo]]
    few, many = np.where(swap, y[todo], x[todo]), np.where(swap, x[todo], y[todo])
    step = np.cumsum(sizes[few])
    start = 0
    while start < len(todo):
        end = max(start + 1, int(np.searchsorted(step, (step[start - 1] if start else 0) + PIECE)))
        f, n = few[start:end], sizes[few[start:end]]
        pair = np.repeat(np.arange(len(f)), n)
        at = begin[f][pair] + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        wanted = many[start:end][pair] * len(known) + number[at]
        place = np.minimum(np.searchsorted(have, wanted), len(have) - 1)
        out[todo[start:end]] = np.bincount(pair[have[place] == wanted], minlength=len(f))
        start = end
    return out


def _only(counts: np.ndarray, rows: np.ndarray, keep: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Groups of ``counts`` rows without the rows that aren't to keep."""
    return np.bincount(np.repeat(np.arange(len(counts)), counts)[keep], minlength=len(counts)), rows[keep]


def _count(weighted: bool, sized: bool, heavy: bool, real: bool, known_only: bool, valued: bool = False, keep=None):
    """Payloads sorted by block as pairs (kind, a, b, k or dot[, n_a, n_b][, f]); only those of which ``keep`` (k, n_a, n_b) is true, if given."""

    def pairs_of(kind: str, held: list[tuple[int, bytes]]) -> Iterator[pa.RecordBatch]:
        import pickle

        facts, lists = [], []
        for role, raw in held:
            (lists if role else facts).append((role, pickle.loads(raw)))
        if not lists:
            return
        chunks = [_names_in(p[0]) for _, p in facts]
        for _, p in lists:
            chunks += [_names_in(x) for x in (p[1], *([p[3]] if len(p) > 3 else []))]
        coded = pa.chunked_array(chunks).combine_chunks().dictionary_encode() if len(chunks) > 1 else chunks[0].dictionary_encode()
        coded = coded.combine_chunks() if isinstance(coded, pa.ChunkedArray) else coded
        spelled, number = coded.dictionary, coded.indices.to_numpy()
        chunks = np.split(number, np.cumsum([len(c) for c in chunks])[:-1])
        rank = np.empty(len(spelled), np.int64)
        order = pc.array_sort_indices(spelled).to_numpy()
        rank[order] = np.arange(len(spelled))
        spelled = spelled.take(pa.array(order)).cast(pa.large_string())
        chunks = [rank[c] for c in chunks]  # names as numbers in the order of their bytes
        m = len(rank)
        n = np.zeros(m, _numbers_in(facts[0][1][1]).dtype if facts and real else np.int64)
        lists_of = {}  # place in a fact: how many values each name has, and all of them
        if facts:
            ids = np.concatenate(chunks[: len(facts)])
            n[ids] = np.concatenate([_numbers_in(p[1]) for _, p in facts])
            for at in range(2, len(facts[0][1]), 2):
                each = np.concatenate([_numbers_in(p[at]) for _, p in facts]).astype(np.int64)
                flat = np.concatenate([_numbers_in(p[at + 1]).astype(np.uint64) for _, p in facts])
                lists_of[at] = np.zeros(m, np.int64), flat[np.argsort(np.repeat(ids, each), kind="stable")]
                lists_of[at][0][ids] = each
        groups, at = [], len(facts)
        for role, p in lists:
            c1, x = _numbers_in(p[0]).astype(np.int64), chunks[at]
            tri = len(p) == 3
            c2, y = (c1, x) if tri else (_numbers_in(p[2]).astype(np.int64), chunks[at + 1])
            at += 1 if tri else 2
            if known_only:
                c2, y = _only(c2, y, n[y] > 0)
                c1, x = _only(c1, x, n[x] > 0)
            groups.append((tri, c1, x, c2, y, _numbers_in(p[-1]) if weighted else None))
        total = sum(int((c1 * c2).sum()) for _, c1, _, c2, _, _ in groups)
        pieces = max(1, math.ceil(total / PIECE))
        for piece in range(pieces):
            keys, weights = [], []
            for tri, c1, x, c2, y, w in groups:
                if pieces > 1:
                    c1, x = _only(c1, x, x % pieces == piece)
                i, j, g = _outer(c1, c2)
                i, j = x[i], y[j]
                if tri:
                    up = i < j
                    i, j, g = i[up], j[up], g[up]
                keys.append(np.minimum(i, j) * m + np.maximum(i, j))
                if weighted:
                    weights.append(w[g])
            key = np.concatenate(keys)
            if weighted:
                order = np.argsort(key, kind="stable")
                key, dot = key[order], np.concatenate(weights)[order]
                first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
                key, value = key[first], np.add.reduceat(dot, first) if len(first) else dot
            else:
                key, value = np.unique(key, return_counts=True)
            more = heavy and lists_of and len(lists_of[2][1])
            if more and keep is not None:
                value = value + _common(key // m, key % m, *lists_of[2])
            if keep is not None:
                good = keep(value, n[key // m], n[key % m])
                key, value = key[good], value[good]
            for lo in range(0, len(key), 50_000):
                x, y = key[lo : lo + 50_000] // m, key[lo : lo + 50_000] % m
                v = value[lo : lo + 50_000]
                if more and keep is None:
                    v = v + _common(x, y, *lists_of[2])
                columns = [pa.DictionaryArray.from_arrays(pa.array(np.zeros(len(x), np.int32)), [kind]).cast(pa.string()), spelled.take(pa.array(x)).cast(pa.string()), spelled.take(pa.array(y)).cast(pa.string()), pa.array(v, pa.float64() if weighted else pa.int64())]
                names = ["kind", "a", "b", "dot" if weighted else "k"]
                if sized:
                    columns += [pa.array(n[x]), pa.array(n[y])]
                    names += ["n_a", "n_b"]
                if valued:
                    mine = lists_of.get(4 if heavy else 2)
                    columns.append(pa.array(_common(x, y, *mine) if mine and len(mine[1]) else np.zeros(len(x), np.int64)))
                    names.append("f")
                yield pa.RecordBatch.from_arrays(columns, names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            for kind, block, role, payload in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if (kind, block) != now:
                    if held:
                        yield from pairs_of(now[0], held)
                    now, held = (kind, block), []
                held.append((role, payload))
        if held:
            yield from pairs_of(now[0], held)

    return run


def counted_pairs(lists: DataFrame, facts: DataFrame | None = None, star: bool = False, known_only: bool = False, keep=None) -> DataFrame:
    """(kind, a, b, k) with a < b: in how many of ``lists`` (kind, holders, distinct names) both stand; with a column w, its sum as dot instead.

    ``star`` pairs each list's first name with its others only. ``facts`` (kind, name, n) has a row for each name and
    adds n_a and n_b; with a column heavy, arrays of longs, k grows by the number of values that both arrays have; with a
    column values, such arrays too, f is their number.
    ``known_only`` pairs no other names than those of ``facts``, whose n must not be 0 then. ``keep``, called with arrays of k,
    n_a and n_b, says which pairs to give out, before names are written.
    """
    weighted, sized = "w" in lists.columns, facts is not None
    heavy, valued = (sized and c in facts.columns for c in ("heavy", "values"))
    parts = int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    grid = max(1, math.ceil(math.sqrt(2 * parts)))
    slice_of = lambda x: F.pmod(F.xxhash64(x), F.lit(grid)).cast("int")
    dealt = lists.select("kind", F.transform("holders", slice_of).alias("slices"), "holders", *(["w"] if weighted else [])).mapInArrow(_deal_lists(grid, weighted, star), _SCHEMA)
    if sized:
        known = facts.select("kind", slice_of(F.col("name")).alias("slice"), "name", "n", *(c for c in ("heavy", "values") if c in facts.columns)).mapInArrow(_deal_facts(grid), _SCHEMA)
        dealt = dealt.unionByName(known)
    real = sized and dict(facts.dtypes)["n"] == "double"
    size = "double" if real else "long"
    out = f"kind string, a string, b string, {'dot double' if weighted else 'k long'}" + (f", n_a {size}, n_b {size}" if sized else "") + (", f long" if valued else "")
    blocks = dealt.repartition(grid * (grid + 1) // 2, "kind", "block").sortWithinPartitions("kind", "block")
    return blocks.mapInArrow(_count(weighted, sized, heavy, real, known_only, valued, keep), out)
