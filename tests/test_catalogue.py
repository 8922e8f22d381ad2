"""The catalogue: oracles belong to queries, and a sample of them agrees with DuckDB."""

from __future__ import annotations

import math

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["tokens_count", "context_compose", "project_documents", "rewrite_topk", "first_seen", "relate_levenshtein", "monotone_violations", "asof_events", "json_props", "tumbling_events", "agg_filtered", "join_range_bands", "session_events"]


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def plain(v):
    return round(v, 6) + 0.0 if isinstance(v, float) and not math.isnan(v) else v


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, duck, small, name):
    got = entry.queries()[name](spark, small)
    want = duck.sql(entry.oracle_sql()[name])
    assert sorted(got.columns) == sorted(want.columns)
    rows = sorted(repr([plain(r[c]) for c in want.columns]) for r in got.collect())
    assert rows == sorted(repr([plain(v) for v in r]) for r in want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() > 0
