"""Registered queries against their SQL in DuckDB at the smallest scale: one of each family."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
KEYS = ["count_house_G6", "match_square_G6", "count_square_G5", "base_wedge_q4_G1", "slices_house_G6", "blockreads_q4_G1_b15", "partials_wedge_q5_G6", "estimates_q4_G1", "rounds_square_G3", "induced4_G6", "blocks_G1", "join_asof", "stream_session"]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


def plain(row):
    return repr(tuple("" if v is None or (isinstance(v, float) and math.isnan(v)) else round(float(v), 6) if isinstance(v, (int, float)) else str(v) for v in row))


@pytest.mark.parametrize("key", KEYS)
def test_same_rows(spark, sf, duck, key):
    got = entry.queries()[key](spark, sf)
    cols = sorted(got.columns)
    want = duck.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[key]}) q").fetchall()
    assert sorted(map(plain, got.select(cols).collect())) == sorted(map(plain, want))


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() == 3198
    assert set(entry.oracle_sql()) <= set(entry.queries())
