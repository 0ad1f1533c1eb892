"""Queries against DuckDB on the smallest tables."""

import duckdb
import pytest

import __spark_entry__
from freqstream import oracles, workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
# Iterated queries that other tests cover in smaller form.
SLOW = {"slide_v2_v3_equal", "slide_budget", "slide_v3_partkey", "slide_v1_tokens", "slide_hh_tokens", "op_stream_sliding", "cost_words_table", "sweep_sliding_state"}


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(set(oracles.oracle_sql()) - SLOW))
def test_same_rows(spark, sf, duck, name):
    df = workloads.queries()[name](spark, sf)
    told = duck.sql(oracles.oracle_sql()[name])
    columns = sorted(df.columns)
    assert columns == sorted(told.columns)
    at = [told.columns.index(c) for c in columns]
    ours = sorted((tuple(r) for r in df.select(*columns).collect()), key=str)
    theirs = sorted((tuple(r[i] for i in at) for r in told.fetchall()), key=str)
    assert ours == theirs


def test_every_oracle_has_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry(spark):
    rows = __spark_entry__.entry(spark).collect()
    assert rows and set(rows[0].asDict()) == {"item", "est", "as_of_pos"}
