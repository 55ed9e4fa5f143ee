"""Table functions."""

from __future__ import annotations

from pyspark.sql.functions import udtf


class WordTriples:
    """Three neighbouring tokens of a text as argument, relation, argument."""

    def eval(self, text: str):
        words = (text or "").encode().split()
        for a, r, b in zip(words, words[1:], words[2:], strict=False):
            yield r.decode(), a.decode(), b.decode()


class PairsOf:
    """All unordered pairs of a bounded array of names."""

    def eval(self, names: list[str]):
        names = sorted(set(names or ()))
        for i, a in enumerate(names):
            for b in names[i + 1 :]:
                yield a, b


word_triples = udtf(WordTriples, returnType="rel: string, arg1: string, arg2: string")
pairs_of = udtf(PairsOf, returnType="a: string, b: string")
