"""Registered queries against their SQL on the smallest tables."""

from __future__ import annotations

import os

import duckdb
import pytest

import __spark_entry__ as entry
from namefold import queries
from namefold.queries import sweeps
from namefold.sources.workloads import TABLES

QUICK = [n for n in queries.ORACLES if n.startswith(("assertions_", "op_", "source_", "stream_"))] + ["feature_index", "candidate_pairs", "urn_posterior", "joint_posterior", "string_relations", "cosine_pairs", "greedy_round_parallel", "function_filter", "sorted_neighbourhood", "token_overlap", "pairwise_scores", "neighbour_significance", "smoothing_sweep", "frequency_floors", "urn_idf_pairs", "replicated_cost"]
SLOW_SQL = {"error_classes": sweeps.ERROR_CLASSES}


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{os.path.join(sf, t)}.parquet'")
    return con


def plain(value):
    if value is None or value != value:
        return None
    return round(float(value), 6) if isinstance(value, (int, float)) and not isinstance(value, bool) else value


@pytest.mark.parametrize("name", [*QUICK, *SLOW_SQL])
def test_query(spark, sf, duck, name):
    df = queries.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=repr)
    cursor = duck.execute((queries.ORACLES | SLOW_SQL)[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == columns
    want = sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in cursor.fetchall()), key=repr)
    assert got == want


def test_entry(spark):
    df = entry.entry(spark)
    assert df.limit(5).count() == 5
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["chi_square", "op_sql_functions"])
def test_reads_a_table(spark, sf, duck, name):
    df = queries.QUERIES[name](spark, sf)
    assert df.inputFiles()
    columns = sorted(df.columns)
    got = sorted(tuple(plain(r[c]) for c in columns) for r in df.collect())
    assert got and got == sorted(tuple(plain(v) for v in r) for r in duck.execute(f"SELECT {', '.join(columns)} FROM ({queries.ORACLES[name]})").fetchall())
