"""Enumeration against plain search on tiny graphs, and the invariants of slices, blocks and budgets."""

import itertools
import math
import random
from collections import Counter

import pytest

from motif_blocks import apps, estimate, measures
from motif_blocks.baselines import joins, searches
from motif_blocks.operators import blocks, budget, cells, engine, growth, held, large_degree, order, slices, walk
from motif_blocks.plans.pattern import parse
from motif_blocks.plans.plan import prepare
from motif_blocks.plans.symmetry import automorphisms
from motif_blocks.sources import graphs

K5 = list(itertools.combinations(range(5), 2))
K33 = [(a, b) for a in range(3) for b in range(3, 6)]
C6 = [(i, (i + 1) % 6) for i in range(6)]


def rand(n=9, m=18, seed=3):
    return random.Random(seed).sample(list(itertools.combinations(range(n), 2)), m)


def brute(p, edges):
    e = {frozenset(x) for x in edges}
    verts = sorted({v for x in edges for v in x})
    n = sum(all(frozenset((m[a - 1], m[b - 1])) in e for a, b in p.edges) for m in itertools.permutations(verts, p.n))
    return n // len(automorphisms(p))


def frame(spark, edges):
    return spark.createDataFrame([(min(e), max(e)) for e in edges], "u long, v long")


def count(spark, name, edges, **opts):
    return engine.count(prepare(name, **opts), order.store(frame(spark, edges))).first().n


@pytest.mark.parametrize("name,want", [("triangle", 10), ("square", 15), ("chordal", 30), ("clique4", 5), ("house", 60)])
def test_complete_graph(spark, name, want):
    assert count(spark, name, K5) == want


def test_bipartite_and_cycle(spark):
    assert count(spark, "square", K33) == 9 and count(spark, "triangle", K33) == 0
    assert count(spark, "path4", C6) == 6 and count(spark, "cherry", C6) == 6


def test_long_list(spark):
    star = [(0, i) for i in range(1, 1001)]
    assert count(spark, "cherry", star) == 499500
    pieces = blocks.split_long(blocks.adjacency(frame(spark, star)), 64).filter("vid = 0")
    assert pieces.count() == 16


@pytest.mark.parametrize("name", ["square", "house", "tailed", "cycle5"])
def test_all_engines(spark, name):
    g, p = rand(), parse(name)
    want, df = brute(p, g), frame(spark, g)
    st, plan = order.store(df), prepare(name)
    rows = engine.match(plan, st).collect()
    assert len(rows) == len(set(rows)) == want == engine.count(plan, st).first().n
    edges = {frozenset(e) for e in g}
    assert all(len(set(r)) == p.n and all(frozenset((r[a - 1], r[b - 1])) in edges for a, b in p.edges) for r in rows)
    for other in (joins.bfs_expand(p, st), joins.wedge_join(p, st), joins.one_round(p, st)):
        assert set(other.collect()) == set(rows)
    assert large_degree.rounds(p, st.up, 2).count() == want


def test_slices_partition(spark):
    df, plan = frame(spark, rand()), prepare("house")
    ranks = order.rank_vertices(df)
    st = order.Store(order.relabel(df, ranks).toDF("s", "d"))
    in_slice = lambda c: blocks.F.floor((c - 1) / 3)
    a, b = held.resident(plan, st, in_slice), held.crossing(plan, st, in_slice)
    keys = [f"k{v}" for v in plan.core]
    assert a.select(keys).intersect(b.select(keys)).count() == 0
    assert a.count() + b.count() == engine.core_matches(plan, st).count()
    looped = held.looped(plan, st, [(0, 1), (2, 2)], in_slice)
    assert set(looped.collect()) == set(engine.complete(plan, engine.core_matches(plan, st), st).collect())
    assert sorted(r.rank for r in ranks.collect()) == list(range(1, ranks.count() + 1))
    dfs = searches.fixed_order_dfs(parse("triangle"), order.relabel(df, ranks), 3, 2).agg(blocks.F.sum("matches")).first()[0]
    assert dfs == brute(parse("triangle"), rand())


@pytest.mark.parametrize("name", ["triangle", "star4", "house"])
def test_rounds_hold_no_more_than_the_cap(spark, name):
    """No list holds more than the cap in a round, long lists are empty after the last, and matches come once."""
    hub = [(0, i) for i in range(1, 9)] + [(1, i) for i in range(2, 7)] + [(3, 4), (5, 6), (7, 8)]
    up = order.store(frame(spark, hub)).up
    dealt = large_degree.rounds_of(up, 3).collect()
    held = Counter((r.round, r.owner) for r in dealt if r.owner is not None)
    assert max(held.values()) <= 3 and len({r for r, _ in held}) > 1 and len(dealt) == len(hub)
    left = Counter(v for r in dealt if r.owner is None for v in (r.s, r.d))
    assert all(n <= 3 for n in left.values())
    rows = large_degree.rounds(parse(name), up, 3).collect()
    assert len(rows) == len({tuple(r)[:-1] for r in rows}) == brute(parse(name), hub)


def test_external_triangles(spark):
    df = frame(spark, rand())
    ranks = order.rank_vertices(df)
    rows = searches.external_triangles(order.relabel(df, ranks).toDF("s", "d"), ranks.count(), 4, 3).collect()
    assert len(rows) == len(set(rows)) == brute(parse("triangle"), rand())
    assert all(r.resident == ((r.k1 - 1) // 4 == (r.k2 - 1) // 4) for r in rows)


def test_growth(spark):
    g = rand()
    old, new = frame(spark, g[:12]), frame(spark, g[12:])
    assert engine.count(prepare("square"), growth.appended_store(old, new)).first().n == brute(parse("square"), g)
    assert engine.count(prepare("square"), growth.resort(old.union(new))).first().n == brute(parse("square"), g)


def test_cut():
    assert slices.cut([0, 1, 2, 3], 1, {0, 1}) == [[0, 1, 2], [3]]
    assert slices.cut([0, 1, 2, 3], 1, {0, 1, 2}) == [[0, 1, 2, 3]]
    assert slices.cut([], 3) == []


def test_budget():
    assert budget.split(100, 2, threads=2) == [96, 4]
    assert budget.split(100, 3, threads=2) == [64, 32, 4]
    assert sum(budget.split(50, 4, mode="equal")) == 50 and budget.split(7, 1) == [7]


def test_cost_model():
    assert measures.io_model(1000, 100, 10, 3, [1, 0.5, 0.25]) == [100, 1000, 5000]
    assert measures.q_error(10, 5) == measures.q_error(5, 10) == 2
    assert measures.speedup({1: 6.0, 3: 2.0}) == {1: 1.0, 3: 3.0}


def test_partial_limit(spark):
    with pytest.raises(measures.PartialLimitExceeded):
        joins.bfs_expand(parse("square"), order.store(frame(spark, K5)), limit=3)


def test_estimates(spark):
    mom = estimate.moments(frame(spark, K5)).first().asDict()
    assert (mom["n"], mom["m"], mom["s1"], mom["s2"]) == (5, 10, 20, 80)
    assert estimate.uniform_random(5, 10, 3, 3) == 60  # every triangle of the complete graph, in each of six orders
    assert estimate.exact_star([4, 1, 1, 1, 1], 2) == 6
    assert estimate.expansion(mom, parse("triangle")) == [80]


def test_dense_ids_with_other_columns(spark):
    """Each row once and ranks without gaps, though one pass doesn't need the further column."""
    df = spark.range(60_000).selectExpr("id * 7919 % 60000 as id", "cast(id % 13 as string) as part", "repeat('x', int(id % 50)) as place")
    got = order.dense_ids(df, ["id"], "rank")
    assert got.columns == [*df.columns, "rank"]
    row = got.selectExpr("count(*)", "count(distinct rank)", "min(rank)", "max(rank)", "count_if(rank != id + 1)").first()
    assert tuple(row) == (60_000, 60_000, 1, 60_000, 0)


def test_evolution_with_large_ids(spark):
    big = 1 << 36
    rows = [(y, a, b) for y in (2001, 2003) for a, b in ((1, big), (big, big + 5), (1, big + 5))] + [(2003, 1, 2)]
    assert {tuple(r) for r in apps.evolution(spark.createDataFrame(rows, "period int, u long, v long")).collect()} == {(2001, 1), (2003, 1)}


def test_truss_peels(spark):
    """A complete graph of four stays; a triangle that loses its only support goes with the peeling."""
    g = list(itertools.combinations(range(4), 2)) + [(3, 4), (3, 5), (4, 5), (4, 6), (5, 6), (3, 6), (6, 7), (5, 7)]
    want = {frozenset(e) for e in g}
    while True:
        inside = {e for e in want if sum(all(frozenset((v, w)) in want for v in e) for w in range(8)) >= 2}
        if inside == want:
            break
        want = inside
    assert {frozenset(r) for r in apps.truss(frame(spark, g), 4).collect()} == want and len(want) < len(g)


def test_motif_scores(spark):
    """Degrees stay under rewiring, and a graph of cliques has more triangles than its rewired copies."""
    g = [(a + 5 * c, b + 5 * c) for c in range(6) for a, b in K5]
    df = order.kept(frame(spark, g), "edges")
    assert {tuple(r) for r in order.degrees(apps.rewire(df, 3)).collect()} == {tuple(r) for r in order.degrees(df).collect()}
    row = apps.motif_scores(df, ["triangle"], samples=2).first()
    assert row.n == 60 and row["mean"] < 60


def test_isolated_and_empty(spark):
    none = spark.createDataFrame([], "u long, v long")
    for name in ("triangle", "house", "star4"):
        assert engine.count(prepare(name), order.store(none)).first().n == 0


@pytest.mark.parametrize("name,total,mode,merge", [("triangle", 2, "equal", True), ("house", 4, "front_heavy", True), ("cycle5", 5, "front_heavy", False), ("star4", 2, "front_heavy", True)])
def test_walk_over_slices(spark, name, total, mode, merge):
    """Every match once, whatever the budget, split and merging; a finished slice isn't run again."""
    g, p = rand(), parse(name)
    df = frame(spark, g)
    ranks = order.rank_vertices(df)
    st = walk.write_blocks(order.relabel(df, ranks), ranks.count(), 2)
    want = brute(p, g)
    w = walk.Walk(prepare(name), st, total, mode=mode, merge=merge)
    rows = w.run().collect()
    assert len(rows) == len({tuple(r)[: p.n] for r in rows}) == want and len(w.slices) > 1
    own = [{(r[f"k{v}"] - 1) // 2 for v in w.plan.core} for r in rows]
    at = [w.slices[r.slice - 1] for r in rows]
    assert all(r.resident == all(lo <= b <= hi for b in s) for r, s, (lo, hi) in zip(rows, own, at, strict=True))
    w.run_slice = lambda number: pytest.fail("run again")
    assert w.run().count() == want
    if name == "triangle":
        rows = w.schedule().collect()
        assert {r.level for r in rows} == {1, 2} and all(r.candidates <= 9 for r in rows)


def test_pairs_of_common_groups(spark):
    rows = [("hot", k) for k in range(60)] + [("hot", 7), ("hot", None), (None, 1), (None, 2), ("pair", 3), ("pair", 4), ("one", 5)]
    got = graphs.pairs_in_groups(spark.createDataFrame(rows, "g string, m long"), ["g"], "m").collect()
    assert Counter(map(tuple, got)) == Counter([*itertools.combinations(range(60), 2), (3, 4)])


def test_counts_past_what_doubles_hold(spark):
    leaves = 399_983
    star = order.store(spark.range(1, leaves + 1).selectExpr("0L AS u", "id AS v"))
    assert engine.count(prepare("star4"), star).first()[0] == math.comb(leaves, 3)


def test_block_order_across_ranges(spark):
    """The last record before a border counts, not the largest block of its range; nor the smallest after it."""
    n = 1 << 16
    rows = [(1010, n - 6, 0), (10, n - 1, 0), (11, n, 0), (1012, n + 4, 0), (12, n + 5, 0), (2000, 2 * n - 1, 1), (13, 2 * n, 0), (3, 2 * n + 1, 0)]
    got = blocks.check_monotone(spark.createDataFrame(rows, "block long, vid long, piece int")).collect()
    assert {(r.vid, r.block) for r in got} == {(n - 1, 10), (n + 5, 12), (2 * n, 13), (2 * n + 1, 3)} and len(got) == 4


@pytest.mark.parametrize("held,share", [(1 << 24, None), (7, 1), (20, 3)])
def test_triangles_in_cells(spark, monkeypatch, held, share):
    """Cells give each triangle once, with lists of both lengths, and a list goes to no part twice."""
    edges = rand(30, 200, 5)
    st = order.store(frame(spark, edges))
    monkeypatch.setattr(cells, "LONG", 6)
    want = sorted(map(tuple, engine.keyed(prepare("triangle"), st).collect()))
    got = sorted(map(tuple, cells.triangles(st, True, held, share).collect()))
    assert got == want and cells.triangles(st, False, held, share).agg({"n": "sum"}).first()[0] == len(want) > 100
    rows = cells._dealt(st, held, share)
    assert rows.filter("passing").groupBy("cell", "v").count().filter("count > 1").count() == 0


def test_large_store_takes_cells(spark, monkeypatch):
    monkeypatch.setattr(order, "MANY", 10)
    big, none = order.store(frame(spark, K5), once=True), order.store(frame(spark, [(1, 2)]), once=True)
    assert big.large and not none.large and none.up.count() == 1
    assert engine.count(prepare("triangle"), big).first().n == 10 == engine.match(prepare("triangle"), big).distinct().count()
    assert {tuple(sorted(r)) for r in engine.match(prepare("triangle"), big).collect()} == set(itertools.combinations(range(5), 3))
    assert not any("Join" in line for line in engine.count(prepare("triangle"), big)._jdf.queryExecution().executedPlan().toString().splitlines())
    assert engine.count(prepare("triangle"), order.Store(none.up, True)).first().n == 0
    assert cells.count_triangles(order.Store(none.up.filter("s < 0"), True)).first().n == 0


@pytest.mark.parametrize("block", [None, 4])
def test_similar_vectors_once(spark, tmp_path, block):
    """Repeated rows and any blocks give each pair once, without a shuffle of pairs."""
    ids, r = [*range(20), 3, 7, 7], random.Random(1)
    vecs = {k: [r.gauss(0, 1) for _ in range(4)] for k in range(20)}
    spark.createDataFrame([(k, vecs[k]) for k in ids] + [(None, [1.0] * 4), (99, None)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    cos = lambda x, y: sum(a * b for a, b in zip(x, y, strict=True)) / math.sqrt(sum(a * a for a in x) * sum(b * b for b in y))
    df = graphs.vector_similar(spark, str(tmp_path), block=block)
    want = sorted((a, b) for a, b in itertools.combinations(range(20), 2) if cos(vecs[a], vecs[b]) >= 0.25)
    assert sorted(map(tuple, df.collect())) == want and len(want) > 20
    assert "HashAggregate" not in df._jdf.queryExecution().executedPlan().toString()
