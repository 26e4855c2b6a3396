"""Graphs of classes: the same results as SQL over tables with copies, and whole jobs whose rows would fill any disk."""

import math
import random

import duckdb
import pytest

import __spark_entry__ as entry
from motif_blocks import workloads
from motif_blocks.baselines.partials import free_of_order, step_rows
from motif_blocks.operators import budget, engine, order, twins, walk, walk_classes
from motif_blocks.plans import symmetry
from motif_blocks.plans.pattern import parse
from motif_blocks.plans.plan import prepare
from motif_blocks.session import exists
from motif_blocks.sources import graphs

from .test_oracles import plain

N = 2000
WHOLE = {"square": 3 * math.comb(N, 4), "clique4": math.comb(N, 4), "house": 60 * math.comb(N, 5)}
KEYS = {
    "count_house_G6": "house", "ablate_anycover_house_G6": "house", "base_bfs_q2_G6": "square", "base_wedge_q2_G6": "square", "base_oneround_q2_G6": "square",
    "base_edges_q5_G6": "house", "base_oneround_q5_G6": "house", "base_brute_q4_G6": "clique4", "loop_house_G6_b25": "house", "ablate_approxcover_house_G3": "house", "count_lists_square_G3": "square",
}
OTHERS = ["partials_wedge_q2_G6", "partials_bfs_q5_G6", "partials_bfs_q2_G6", "count_triangle_G3", "kernel_G3_G6", "estimate_error_q4_G3", "set_except_engines"]


@pytest.fixture(scope="module")
def alike(spark, tmp_path_factory):
    """All pages link to one target, and all users are there in one minute: complete graphs."""
    d = str(tmp_path_factory.mktemp("alike"))
    spark.range(N).selectExpr("id AS page_id", "'<a href=\"x\">' AS html").write.parquet(f"{d}/pages.parquet")
    spark.range(N).selectExpr("id AS user_id", "timestamp_seconds(id % 60) AS ts").write.parquet(f"{d}/events.parquet")
    return d


@pytest.mark.parametrize("key", KEYS)
def test_complete_graphs(spark, alike, key):
    assert entry.queries()[key](spark, alike).first().n == WHOLE[KEYS[key]]


def test_steps_and_engines_of_a_complete_graph(spark, alike):
    steps = {key: {r.step: r.rows for r in entry.queries()[key](spark, alike).collect()} for key in ("partials_wedge_q2_G6", "partials_bfs_q5_G6")}
    assert steps["partials_wedge_q2_G6"] == {1: math.comb(N, 3), 2: WHOLE["square"]}
    assert steps["partials_bfs_q5_G6"] == {1: N, 2: math.comb(N, 2), 3: math.comb(N, 2) * (N - 2), 4: 4 * WHOLE["square"], 5: WHOLE["house"]}
    assert not entry.queries()["set_except_engines"](spark, alike).count()


def test_tailed_step_is_counted(spark, alike):
    """The second step of the wedge join of 4-cliques, which the order of single users decides."""
    step = [1, 2, 3, 4], [(1, 2), (1, 3), (2, 3), (2, 4)], symmetry.precedences(parse("clique4"))
    assert step_rows(workloads.copies(spark, alike, "G3"), *step).first().rows == math.comb(N, 4)
    r = random.Random(3)
    sets = [tuple(r.sample(range(6), r.choice((1, 2, 2)))) for _ in range(7)]
    own = {u: r.choice(sets) for u in r.sample(range(1, 1000), 29)}  # in classes of one degree ids decide, and they are mixed
    adj = {u: {v for v in own if v != u and set(own[u]) & set(own[v])} for u in own}
    at = {u: (len(adj[u]), u) for u in own}
    want = sum(at[a] < at[b] < at[c] < at[d] for b in own for c in adj[b] for a in adj[b] & adj[c] for d in adj[b])
    assert step_rows(twins.store(spark.createDataFrame([(u, g) for u, gs in own.items() for g in gs], "m long, g long"), "g", "m", 1.0), *step).first().rows == want > 0


def test_past_long(spark):
    """A count that no long holds is a decimal."""
    n = 20000
    st = twins.store(spark.range(n).selectExpr("0 AS g", "id"), "g", "id")
    assert engine.count(prepare("house"), st).first().n == 60 * math.comb(n, 5) > 1 << 63
    assert engine.count(prepare("clique4"), st).first().n == math.comb(n, 4)


@pytest.fixture(scope="module")
def copied(spark, sf, tmp_path_factory):
    """Three copies of pages and events with shifted keys, some of them changed."""
    d = str(tmp_path_factory.mktemp("copied"))
    pages, events = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("pages", "events"))
    three = spark.range(3).withColumnRenamed("id", "copy")
    pages.crossJoin(three).selectExpr("page_id + 1000 * copy AS page_id", "CASE WHEN page_id % 7 = 0 AND copy = 1 THEN concat(html, '<a href=\"own\">') ELSE html END AS html").write.parquet(f"{d}/pages.parquet")
    events.crossJoin(three).filter("copy < 2 OR user_id % 3 > 0").selectExpr("user_id + 1000 * copy AS user_id", "ts").write.parquet(f"{d}/events.parquet")
    return d


@pytest.mark.parametrize("key", [*KEYS, *OTHERS])
def test_same_as_sql(spark, copied, key):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in ("pages", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{copied}/{t}.parquet/*.parquet')")
    got = entry.queries()[key](spark, copied)
    cols = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[key]}) q").fetchall()
    assert sorted(map(plain, got.select(cols).collect())) == sorted(map(plain, want))


@pytest.mark.parametrize("key", ["walk_merged_q5_G3", "walk_nomerge_q5_G3"])
def test_walk_counts(spark, alike, copied, key):
    """Houses are counted slice by slice, by classes, and resident ones in the order of single users."""
    assert entry.queries()[key](spark, alike).first().n == WHOLE["house"]
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{copied}/events.parquet/*.parquet')")
    (want,) = con.execute(f"SELECT n, resident FROM ({entry.oracle_sql()[key]}) q").fetchall()
    got = entry.queries()[key](spark, copied).first()
    assert (got.n, got.resident) == want and 0 < want[1] < want[0]


@pytest.mark.parametrize("seed", [1, 2])
def test_house_walk_in_mixed_order(spark, seed):
    """Classes of one degree, whose members are mixed in the order, in small slices."""
    r = random.Random(seed)
    sets = [tuple(r.sample(range(7), r.choice((1, 2, 2, 3)))) for _ in range(8)]
    own = {u: r.choice(sets) for u in r.sample(range(1, 1000), 30)}
    adj = {u: {v for v in own if v != u and set(own[u]) & set(own[v])} for u in own}
    ranks = {u: i for i, u in enumerate(sorted((u for u in own if adj[u]), key=lambda u: (len(adj[u]), u)))}
    blocks = -(-len(ranks) // 2)
    first = budget.split(max(4, blocks * 60 // 100), 3)[0]
    at = {u: i // 2 // first for u, i in ranks.items()}
    n = resident = 0
    for b in ranks:
        for a in adj[b]:
            for c in adj[b] - {a}:
                if ranks[a] < ranks[b]:
                    x, y = (adj[a] & adj[c]) - {b}, (adj[a] & adj[b]) - {c}
                    k = len(x) * len(y) - len(x & y)
                    n, resident = n + k, resident + k * (at[a] == at[b] == at[c])
    st = twins.store(spark.createDataFrame([(u, g) for u, gs in own.items() for g in gs], "m long, g long"), "g", "m", 1.0)
    run = walk_classes.HouseWalk(prepare("house"), st, 2, 60)
    rows = run.counted().collect()
    assert len(rows) == len(run.slices) > 1
    assert (sum(q.n for q in rows), sum(q.resident for q in rows)) == (n, resident) and 0 < resident < n


def test_counted_walk_makes_no_rows(spark, sf):
    e = graphs.edges(spark, sf, "G6")
    ranks = order.rank_vertices(e)
    run = walk.Walk(prepare("house"), walk.write_blocks(order.relabel(e, ranks), ranks.count(), 4), 5)
    got = {q.slice: (q.n, q.resident) for q in run.counted().collect()}
    assert not exists(spark, run.sink)
    rows = run.run().collect()
    assert len(rows) == sum(n for n, _ in got.values()) and all(got[s] == (sum(q.slice == s for q in rows), sum(q.slice == s and q.resident for q in rows)) for s in got)


@pytest.mark.parametrize("key", ["count_lists_square_G3", "walk_merged_q5_G3", "estimate_error_q4_G3"])
def test_single_members_as_classes(spark, monkeypatch, key):
    """A crowded graph without copies goes over classes of one."""
    d = "/root/testdata/sf0.01"
    monkeypatch.setattr(workloads, "PATHS", 1)
    assert workloads.copies(spark, d, "G3") is None and workloads.crowded(spark, d, "G3") is not None
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{d}/events.parquet')")
    got = entry.queries()[key](spark, d)
    cols = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[key]}) q").fetchall()
    assert sorted(map(plain, got.select(cols).collect())) == sorted(map(plain, want))


@pytest.mark.parametrize("key", ["match_square_G3", "match_house_G3"])
def test_matches_are_made_where_they_are_read(spark, alike, copied, key):
    """The rows of SQL; and first rows of a complete graph, of which there are more than any disk holds."""
    got, con = entry.queries()[key](spark, copied), duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{copied}/events.parquet/*.parquet')")
    cols = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[key]}) q").fetchall()
    assert sorted(map(plain, got.select(cols).collect())) == sorted(map(plain, want)) and want
    rows = entry.queries()[key](spark, alike).take(5)
    assert len(set(rows)) == 5 and all(len(set(r)) == len(r) and r.u1 < r.u2 for r in rows)


@pytest.mark.parametrize("rows", [50, 1 << 20])
@pytest.mark.parametrize("name", ["square", "house", "tailed", "cycle5"])
def test_unfolded_rows(spark, name, rows, monkeypatch):
    """The rows of the plain graph, with members of classes of one degree mixed in the order: in small batches, and by joins."""
    monkeypatch.setattr(twins, "ROWS", rows)
    r = random.Random(5)
    sets = [tuple(r.sample(range(6), r.choice((1, 2, 2)))) for _ in range(7)]
    held = spark.createDataFrame([(u, g) for u in r.sample(range(1, 1000), 16) for g in r.choice(sets)], "m long, g long")
    st, flat, plan = twins.store(held, "g", "m", 1.0), order.store(graphs.pairs_in_groups(held, ["g"], "m").distinct()), prepare(name)
    core = engine.core_matches(plan, st)
    assert core.count() == core.distinct().count()
    want = sorted(engine.match(plan, flat).collect())
    assert sorted(engine.match(plan, st).collect()) == want and want


def test_classes(spark, copied):
    for g in graphs.SHARED:
        st = workloads.copies(spark, copied, g)
        assert st is not None and st.up.count() < graphs.edges(spark, copied, g).count() / 3
        keys = {r.key: r.rep for r in st.classes.collect()}
        members = {(r.rep, r.id) for r in st.members.collect()}
        assert all(k & (1 << twins.SIZE_BITS) - 1 == sum(rep == r for r, _ in members) for k, rep in keys.items())


@pytest.mark.parametrize(("name", "met"), [("square", [1]), ("triangle", []), ("house", [])])
def test_lists_meet_once(spark, copied, name, met):
    """Rows that lists are joined to: the two ends of squares only, once for each shape class."""
    st, (plan, _) = workloads.copies(spark, copied, "G3"), twins.inner(prepare(name))
    df, left = engine.combined(plan, st)
    ends = [f"k{v}" for v in plan.core if v not in met]
    assert left == met and sorted(df.columns) == sorted([*ends, "n"])
    if met:
        assert df.count() <= len(plan.classes) * df.select(*ends).distinct().count()


@pytest.mark.parametrize("name", ["square", "house", "tailed", "cycle5"])
def test_rows_of_classes(spark, name):
    """Groups of two, from none to three copies of a member; rows of classes stand for the rows of the plain graph."""
    own = {0: (1, 2), 1: (2, 3), 2: (3, 4), 3: (1, 4), 4: (2, 4), 5: (5, 6)}
    held = spark.createDataFrame([(u + 10 * k, g) for u, gs in own.items() for k in range(1 + u % 4) for g in gs] + [(None, 1), (70, None)], "m long, g long")
    st, flat, plan = twins.store(held, "g", "m", 1.0), order.store(graphs.pairs_in_groups(held, ["g"], "m").distinct()), prepare(name)
    rows = twins.listed(engine.keyed(plan, st), plan.pattern, st).collect()
    edges = {frozenset(r) for r in graphs.pairs_in_groups(held, ["g"], "m").collect()}
    assert len(rows) == len(set(rows)) == engine.count(plan, flat).first().n == engine.count(plan, st).first().n > 0
    assert all(len(set(r)) == plan.pattern.n and all(frozenset((r[a - 1], r[b - 1])) in edges for a, b in plan.pattern.edges) for r in rows)


def test_free_of_order():
    assert free_of_order(parse("square"), {(1, 2)}) == 4 and free_of_order(parse("house"), {(1, 2)}) == 1
    assert free_of_order(parse("cherry"), {(1, 2), (1, 3), (2, 3)}) is None
