"""Dense graphs in rows of bits: the same results as SQL and as the plain plans, over users with minutes of their own."""

import random
from decimal import Decimal
from itertools import combinations

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from motif_blocks import workloads
from motif_blocks.operators import dense, engine, order, twins, walk_classes
from motif_blocks.plans.plan import prepare

from .test_oracles import plain

MEMBERS = 130


class Here(dense.Dense):
    """Tasks run in this process, so that a test can make strips small."""

    def each(self, tasks, make, names="n"):
        rows = [tuple(map(Decimal, r)) for t in tasks for r in make(dense.Rows(*self.sent.value), *t)]
        return self.spark.createDataFrame(rows, ", ".join(f"{f} {dense.WIDE}" for f in names.split()))


@pytest.fixture(scope="module")
def held():
    r = random.Random(11)
    return [(g, u) for g in range(60) for u in r.sample(range(5, 5 + 7 * MEMBERS, 7), r.choice((1, 2, 3, 4)))]


@pytest.fixture(scope="module")
def edges(spark, held):
    groups = {}
    for g, u in held:
        groups.setdefault(g, set()).add(u)
    return spark.createDataFrame(sorted({e for m in groups.values() for e in combinations(sorted(m), 2)}), "u long, v long")


@pytest.fixture
def small(spark, held, monkeypatch):
    """Strips of a few rows, and blocks of a few columns."""
    st = dense.store(spark.createDataFrame(held, "g long, m long"), "g", "m", pairs=1)
    monkeypatch.setattr(dense, "wide", lambda n: 17)
    monkeypatch.setattr(dense.Dense, "strips", lambda self, upto=None: [(a, min(upto or self.n, a + 23)) for a in range(0, upto or self.n, 23)])
    return Here(spark, st.n, st.sent, st.deg)


@pytest.fixture(scope="module")
def crowd(spark, tmp_path_factory):
    """Users with minutes of their own, no two alike, and some rows without a user or a time."""
    d, r = str(tmp_path_factory.mktemp("crowd")), random.Random(3)
    rows = [(r.randrange(70), 60 * r.randrange(45) + r.randrange(60)) for _ in range(150)] + [(None, 5), (3, None)]
    spark.createDataFrame(rows, "user_id long, t long").selectExpr("user_id", "timestamp_seconds(t) AS ts").write.parquet(f"{d}/events.parquet")
    spark.createDataFrame([(i, f'<a href="{r.randrange(8)}">') for i in range(12)], "page_id long, html string").write.parquet(f"{d}/pages.parquet")
    return d


def same_as_sql(spark, d, key):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in ("pages", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{d}/{t}.parquet/*.parquet')")
    got = entry.queries()[key](spark, d)
    cols = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[key]}) q").fetchall()
    return sorted(map(plain, got.select(cols).collect())) == sorted(map(plain, want))


@pytest.fixture
def everywhere(monkeypatch):
    """Graphs of any size count as dense, and edges are not to be made."""
    monkeypatch.setattr(dense.store, "__defaults__", (dense.WHOLE, 1))
    monkeypatch.setattr(dense, "SHARE", 1 << 20)

    def none(spark, d, g):
        raise AssertionError("edges are made")

    monkeypatch.setattr(workloads, "graph", none)


def test_rows_of_bits(spark, held, edges, monkeypatch):
    monkeypatch.setattr(dense, "BYTES", 500)
    st = dense.store(spark.createDataFrame(held, "g long, m long"), "g", "m", pairs=1)
    at = {r.id: r.rank - 1 for r in order.rank_vertices(edges).collect()}
    want = np.zeros((st.n, st.n), bool)
    for e in edges.collect():
        want[at[e.u], at[e.v]] = want[at[e.v], at[e.u]] = True
    rows = dense.Rows(*st.sent.value)
    assert (rows.strip(3, 40, 10) == want[3:40, 10:]).all() and (rows.numbers(5, 50) == want[5:50]).all() and (st.deg == want.sum(axis=1)).all()
    assert (np.unpackbits(rows.bits(20, 60, 20, upper=True).view(np.uint8), axis=1, count=st.n - 20) == np.triu(want, 1)[20:60, 20:]).all()
    assert (rows.times(rows.numbers(0, 9), 4, 77) == want[:9].astype(int) @ want[:, 4:77]).all()


@pytest.mark.parametrize("name", ["triangle", "square", "house"])
def test_counts_in_small_strips(small, edges, name, monkeypatch):
    monkeypatch.setattr(dense, "CELL", 1)
    plan = prepare(name)
    want = engine.count(plan, order.store(edges, once=True)).first().n
    assert engine.count(plan, small).first().n == engine.count(plan, small, twins=False).first().n == want > 0


def test_approxcover_of_a_crowd(spark, crowd, everywhere):
    assert same_as_sql(spark, crowd, "ablate_approxcover_house_G3")


def test_sparse_graphs_stay_as_they_are(spark, held):
    df = spark.createDataFrame(held, "g long, m long")
    assert dense.store(df, "g", "m") is None and dense.store(df, "g", "m", most=10, pairs=1) is None


def test_lists_of_a_crowd(spark, crowd, everywhere):
    assert same_as_sql(spark, crowd, "count_lists_square_G3")


def test_steps_of_a_crowd(spark, crowd, everywhere):
    assert same_as_sql(spark, crowd, "estimate_error_q4_G3")


def test_kernel_of_a_crowd(spark, crowd, everywhere):
    assert same_as_sql(spark, crowd, "kernel_G3_G6")


@pytest.mark.parametrize("name", ["cherry", "path4", "star4", "tailed", "chordal", "clique4"])
def test_small_patterns_in_small_strips(small, edges, name):
    assert engine.count(prepare(name), small).first().n == engine.count(prepare(name), order.store(edges, once=True)).first().n > 0


@pytest.mark.parametrize("key", ["walk_merged_q5_G3", "walk_nomerge_q5_G3"])
def test_walk_of_a_crowd(spark, crowd, everywhere, key):
    assert same_as_sql(spark, crowd, key)


def test_walk_in_small_strips(spark, small, held):
    """Slices as those of the walk over classes."""
    classes = walk_classes.HouseWalk(prepare("house"), twins.store(spark.createDataFrame(held, "g long, m long"), "g", "m", 1.0), 8, 40)
    run = dense.HouseWalk(prepare("house"), small, 8, 40)
    want = sorted((r.slice, r.n, r.resident) for r in classes.counted().collect())
    assert sorted((r.slice, r.n, r.resident) for r in run.counted().collect()) == want and len(want) == len(run.slices) > 2 and sum(r[2] for r in want)


def test_triangles_of_a_crowd(spark, crowd, everywhere):
    assert same_as_sql(spark, crowd, "count_triangle_G3")
