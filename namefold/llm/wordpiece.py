"""Token counts by greedy longest match, in one pass over the bytes of each word and without building pieces.

The vocabulary is a byte trie. Where a walk can't go on, a failure link leads to the node of what is left after the
tokens that greedy matching would emit by then, and only their number is kept. Words may have pieces of two kinds: at
the word's start and after it (``##``), or pieces that only end words; the bare word end, left over where the longest
last piece isn't bound to it, is free of charge.
"""

from __future__ import annotations

import base64
import json
from collections import Counter, deque
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DEFAULT_VOCABULARY = "/opt/tokenizers/word_bpe_49k.json"
WORD_END = 256
_NONE = -1


class LongestMatch:
    """Automaton over byte values and, if pieces can be bound to word ends, the symbol ``WORD_END``."""

    def __init__(self, first: Iterable[tuple[int, ...]], later: Iterable[tuple[int, ...]] | None = None):
        """``first``: pieces allowed at a word's start; ``later``: those after it (None: the same)."""
        first = list(first)
        self.edges: dict[int, int] = {}
        self.fail, self.popped = [_NONE], [0]
        token, up, symbol = [False], [_NONE], [_NONE]

        def grow(root: int, pieces: Iterable[tuple[int, ...]]) -> None:
            for piece in pieces:
                at = root
                for s in piece:
                    key = at << 9 | s
                    to = self.edges.get(key)
                    if to is None:
                        to = self.edges[key] = len(token)
                        token.append(False)
                        up.append(at)
                        symbol.append(s)
                    at = to
                if at != root:
                    token[at] = True

        grow(0, first)
        self.rest = 0
        if later is not None:
            self.rest = len(token)
            token.append(False)
            up.append(_NONE)
            symbol.append(_NONE)
            grow(self.rest, later)
        n = len(token)
        self.fail, self.popped = [_NONE] * n, [0] * n
        below: list[list[int]] = [[] for _ in range(n)]
        for v in range(n):
            if up[v] != _NONE:
                below[up[v]].append(v)
        queue = deque([0, self.rest] if self.rest else [0])
        while queue:
            u = queue.popleft()
            queue.extend(below[u])
            if up[u] == _NONE:
                continue
            if token[u]:
                self.fail[u], self.popped[u] = self.rest, int(symbol[u] != WORD_END or up[u] != 0)
                continue
            z, n_out = self.fail[up[u]], self.popped[up[u]]
            while z != _NONE and z << 9 | symbol[u] not in self.edges:
                n_out += self.popped[z]
                z = self.fail[z]
            if z != _NONE:
                self.fail[u], self.popped[u] = self.edges[z << 9 | symbol[u]], n_out

    def count(self, word: Iterable[int]) -> int:
        """Number of pieces of a word, or 0 if it can't be covered."""
        edges, fail, popped, at, out = self.edges, self.fail, self.popped, 0, 0
        for s in word:
            while (to := edges.get(at << 9 | s)) is None:
                out += popped[at]
                at = fail[at]
                if at < 0:
                    return 0
            at = to
        while at != self.rest:
            if at == 0 and self.rest:
                return 0
            out += popped[at]
            at = fail[at]
            if at < 0:
                return 0
        return out


def _byte_letters() -> dict[str, int]:
    """Letters that byte-level vocabularies write for bytes: printable ones for themselves, the others from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def load_vocabulary(path: str) -> tuple[list[tuple[int, ...]], list[tuple[int, ...]] | None]:
    """Pieces of a vocabulary file: byte-level BPE JSON (with or without word ends), ranks of base64 bytes, or one piece a line with ``##`` for later pieces."""
    if path.endswith(".json"):
        with open(path, encoding="utf-8") as f:
            held = json.load(f)
        of, special = _byte_letters(), {x["content"] for x in held.get("added_tokens", [])}
        end = held["model"].get("end_of_word_suffix") or ""
        pieces = []
        for piece in held["model"]["vocab"]:
            if piece in special:
                continue
            last = bool(end) and piece.endswith(end)
            body = piece[: -len(end)] if last else piece
            if body and all(c in of for c in body):
                pieces.append(tuple(of[c] for c in body) + (WORD_END,) * last)
        return pieces + [(WORD_END,)] * bool(end), None
    with open(path, "rb") as f:
        lines = f.read().splitlines()
    if path.endswith(".tiktoken"):
        return [tuple(base64.b64decode(x.split()[0])) for x in lines if x], None
    return [tuple(x) for x in lines if x and not x.startswith(b"##")], [tuple(x[2:]) for x in lines if x.startswith(b"##")]


def token_counts(docs: DataFrame, vocabulary: str = DEFAULT_VOCABULARY, *, lower: bool = True, memo: int = 400_000) -> DataFrame:
    """Per document doc_id, n_words, n_tokens, n_unknown of the whole text.

    Words are ``[^\\x20\\x09-\\x0D]+``; ``lower`` lower-cases the text first. A word that the vocabulary can't cover is
    one token and counts as unknown. Null and blank texts have zeros. Every row is counted, also repeated ones; extra
    columns are ignored. The vocabulary, whose size doesn't depend on the corpus, is read once on the driver.
    """
    first, later = load_vocabulary(vocabulary)
    ends = any(p[-1] == WORD_END for p in first if p)
    sent = docs.sparkSession.sparkContext.broadcast((first, later))
    schema = "doc_id long, n_words long, n_tokens long, n_unknown long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto = LongestMatch(*sent.value)
        tail, known = ((WORD_END,) if ends else ()), {}
        for batch in batches:
            out = np.zeros((3, batch.num_rows), np.int64)
            for i, text in enumerate(batch.column(1)):
                text = text.as_py() or ""
                for w, n in Counter((text.lower() if lower else text).encode().split()).items():
                    c = known.get(w)
                    if c is None:
                        if len(known) >= memo:
                            known.clear()
                        c = known[w] = auto.count((*w, *tail))
                    out[0, i] += n
                    out[1, i] += n * (c or 1)
                    out[2, i] += 0 if c else n
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, out)], names=["doc_id", "n_words", "n_tokens", "n_unknown"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, schema)


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: token counts of all documents."""
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
