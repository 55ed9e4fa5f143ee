"""The pipeline's stages on the smallest tables and on awkward rows."""

from __future__ import annotations

import corpus_pipeline
from test_operators import SCHEMA, _rows


def test_stages_keep_columns_and_clean_documents(spark, sf):
    docs = spark.createDataFrame(_rows(), SCHEMA).repartition(2)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
        assert out.where("doc_id in (1, 2, 8, 9)").count() == 4, name
        assert stage(spark, docs.limit(0), sf).count() == 0, name
        docs = spark.createDataFrame(out.collect(), out.schema)
    out = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert out.count() == docs.count() and out.where("taken > 2 * size").count() == 0
    assert docs.where("doc_id in (12, 34, 35, 38)").count() == 0


def test_run(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert 100 < out.count() <= 200
    assert out.select("doc_id").distinct().count() == out.count()


def test_stages_take_any_column_names(spark, sf):
    """Names that the stages use themselves, and names with dots."""
    more = ["_told", "_sure", "_gone", "_gone_id", "_n_lines", "_n_removed", "_kept", "_at", "a.b", "row", "key", "places", "_LEAK", "`x"]
    docs = spark.createDataFrame([(*r[:5], *[f"{c}{r[0]}" for c in more]) for r in _rows()], "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"`{c.replace('`', '``')}` string" for c in more))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
        rows = out.collect()
        assert len(rows) > 10 and all(r[c] == f"{c}{r['doc_id']}" for r in rows for c in more), name
    assert corpus_pipeline.mix(spark, docs, sf).count() == docs.count()


def test_repeated_ids_keep_other_texts(spark, sf):
    """A row whose id another row has too is judged by its own text."""
    words = lambda a: " ".join(f"{a}{i}" for i in range(30))
    rows = [(1, words("x")), (2, words("x")), (2, words("y")), (2, words("y")), (3, words("z")), (None, words("x"))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r[0] or 0, r[1]) for r in corpus_pipeline.near_copies(spark, docs, sf).collect()))
    assert (2, words("y")) in got and (3, words("z")) in got and (0, words("x")) in got
    assert len(got) == 4 and sum(t == words("x") for _, t in got) == 2


def test_workers_give_back_memory(spark, sf, monkeypatch):
    """A worker that waits between stages must not hold what its last task has freed."""
    seen = set()
    owner = next(c for c in type(spark.range(1)).__mro__ if "mapInArrow" in vars(c))
    plain = vars(owner)["mapInArrow"]
    monkeypatch.setattr(owner, "mapInArrow", lambda self, func, *a, **k: (seen.add(func.__qualname__), plain(self, func, *a, **k))[1])
    corpus_pipeline.run(spark, sf)
    assert seen == {"lean.<locals>.freed"}
