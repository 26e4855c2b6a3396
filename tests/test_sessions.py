"""Queries that plan the patterns of sessions, and the source of stored edges, against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry
from motif_blocks.plans.pattern import parse
from motif_blocks.sources import sessions

from .test_oracles import plain

PLANS = ["plan_json", "prep_example", "prep_q1", "prep_q2", "prep_q3", "prep_q4", "prep_q5", "udtf_pattern_edges"]


def same_as_sql(spark, folder, key):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in ("events", "lineitem", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folder}/{t}.parquet')")
    df = entry.queries()[key](spark, folder)
    cols = sorted(df.columns)
    got = sorted(map(plain, df.select(cols).collect()))
    assert got == sorted(map(plain, con.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[key]}) q").fetchall()))
    return df, got


@pytest.mark.parametrize("key", PLANS)
def test_plans_of_sessions(spark, sf, key):
    df, got = same_as_sql(spark, sf, key)
    assert got and [f for f in df.inputFiles() if f.endswith("events.parquet")]


def test_stored_edges(spark, sf):
    assert len(same_as_sql(spark, sf, "scan_python_source")[1]) == 1759


def test_shapes(spark, tmp_path):
    """A session ends after ten events of a user; null users and types are left out, and a table without the pattern gives nothing."""
    path = [(1, "abcacabcab"), (1, "dedededede"), (2, "abcd"), (2, "aa"), (3, "aaaa"), (None, "abc")]
    rows = [(u, t) for u, ts in path for t in ts] + [(2, None)]
    spark.createDataFrame([(i, u, t) for i, (u, t) in enumerate(rows)], "event_id long, user_id long, event_type string").selectExpr("*", "timestamp_seconds(event_id) AS ts").write.parquet(f"{tmp_path}/events.parquet")
    got = {r.spec: r.sessions for r in sessions.shapes(spark, str(tmp_path)).collect()}
    assert got == {"1-2,1-3,2-3": 1, "1-2": 1, "1-2,1-4,2-3,3-4": 1}
    assert [r.sessions for r in entry.queries()["prep_q2"](spark, str(tmp_path)).collect()] == [1]
    assert not entry.queries()["prep_q5"](spark, str(tmp_path)).collect()


def test_same_shape():
    house, bipartite = parse("house"), parse("1-2,1-3,1-4,5-2,5-3,5-4")
    assert sessions.same_shape(parse("1-2,2-3,1-5,2-5,1-4,3-4"), house) and not sessions.same_shape(bipartite, house)
