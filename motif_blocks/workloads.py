"""The experiment workloads as queries with SQL oracles."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import apps, estimate, oracle
from .baselines import joins, searches
from .baselines.partials import step_rows
from .operators import blocks, budget, dense, engine, frontier, growth, held, large_degree, order, slices, twins, walk, walk_classes
from .operators.order import Store, store
from .measures import PartialLimitExceeded
from .plans import core as cores
from .plans.pattern import parse
from .plans.plan import MatchPlan, prepare
from .plans.symmetry import precedences
from .sources import graphs, sessions

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def graph(spark: SparkSession, d: str, name: str) -> Store:
    """Written once to the shared folder: plans read a store several times."""
    return store(graphs.edges(spark, d, name), once=True)


def copies(spark: SparkSession, d: str, name: str) -> twins.Twins | None:
    """A graph of shared groups with members of equal groups taken together, where that halves the vertices at least."""
    if name not in graphs.SHARED:
        return None
    rows, group, member = graphs.SHARED[name]
    return twins.store(rows(spark, d), group, member)


PATHS = 1 << 22  # paths of two edges from which on none of them should hold a list or a row of its own


def bits(spark: SparkSession, d: str, name: str, most: int = dense.WHOLE) -> dense.Dense | None:
    """A graph of shared groups in rows of bits, where it is dense."""
    if name not in graphs.SHARED:
        return None
    rows, group, member = graphs.SHARED[name]
    return dense.store(rows(spark, d), group, member, most)


def crowded(spark: SparkSession, d: str, name: str, plain: bool = False) -> twins.Twins | dense.Dense | None:
    """``copies``, or rows of bits where the graph is dense, or classes of single members where it has many paths of two edges. ``plain``: without rows of bits."""
    if name not in graphs.SHARED:
        return None
    if (alike := copies(spark, d, name)) is not None:
        return alike
    if not plain and (alike := bits(spark, d, name)) is not None:
        return alike
    paths = order.degrees(graphs.edges(spark, d, name)).agg(F.sum(F.col("deg") * F.col("deg"))).first()[0] or 0
    rows, group, member = graphs.SHARED[name]
    return twins.store(rows(spark, d), group, member, 1.0) if paths > PATHS else None


def classes(spark: SparkSession, d: str, name: str) -> Store:
    """The graph of classes where there is one, for counts."""
    return copies(spark, d, name) or graph(spark, d, name)


def counting(spark: SparkSession, d: str, name: str, *plans: MatchPlan) -> Store | dense.Dense:
    """``classes``, or rows of bits where the graph is dense and all the plans can be counted so."""
    if (alike := copies(spark, d, name)) is not None:
        return alike
    shapes = {dense.shape(p) for p in plans}
    found = bits(spark, d, name, dense.ROWS if shapes == {"triangle"} else dense.WHOLE) if None not in shapes else None
    return found or graph(spark, d, name)


def add_count(key: str, pattern: str, g: str, twins: bool = True, **opts) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        plan = prepare(pattern, **opts)
        if not twins:
            st = crowded(spark, d, g, plain=bool(opts) or dense.shape(plan) is None) or graph(spark, d, g)
        else:
            st = classes(spark, d, g) if opts else counting(spark, d, g, plan)
        return engine.count(plan, st, twins=twins)

    QUERIES[key] = run
    ORACLES[key] = oracle.count_sql(pattern, g)


def add_match(key: str, pattern: str, g: str, alike: bool = False, **opts) -> None:
    """``alike``: over classes where there are any or the graph is crowded, for patterns whose matches are far more than its edges."""
    QUERIES[key] = lambda spark, d: engine.match(prepare(pattern, **opts), (crowded(spark, d, g, plain=True) if alike else None) or graph(spark, d, g))
    ORACLES[key] = oracle.match_sql(pattern, g)


FIVE = ("triangle", "square", "chordal", "clique4", "house")
for _p in FIVE:
    for _g in ("G1", "G1s", "G3", "G4", "G6"):
        add_count(f"count_{_p}_{_g}", _p, _g)
    for _g in ("G1s", "G3", "G6"):
        if (_p, _g) != ("house", "G6"):
            add_match(f"match_{_p}_{_g}", _p, _g, alike=_g == "G3" and _p in ("square", "house"))
add_count("count_lists_square_G3", "square", "G3", twins=False)
for _p in ("triangle", "clique4"):
    add_count(f"count_{_p}_G1a", _p, "G1a")
add_count("count_square_G2a", "square", "G2a")
add_match("match_triangle_G1", "triangle", "G1")
add_match("match_clique4_G1", "clique4", "G1")
add_match("match_triangle_G4", "triangle", "G4")
add_match("match_clique4_G4", "clique4", "G4")
for _g in ("G2", "G5"):
    for _p in ("triangle", "clique4", "square"):
        add_count(f"count_{_p}_{_g}", _p, _g)
for _q, _p in (("q1", "triangle"), ("q2", "square"), ("q3", "chordal"), ("q4", "clique4")):
    for _s in (20, 40, 60, 80, 100):
        add_count(f"count_{_q}_G1_p{_s}", _p, f"G1_p{_s}")
for _p in ("path4", "star4", "tailed", "cherry", "clique5", "cycle5"):
    add_count(f"count_{_p}_G6", _p, "G6")
add_count("count_star4_G7", "star4", "G7")
add_count("count_clique4_G8", "clique4", "G8")
add_count("count_path4_G9", "path4", "G9")
for _key, _opts in (("nogroup", {"group": False}), ("worstorder", {"pick": "worst"}), ("norules", {"rules": ()}), ("rule1", {"rules": ("inside",)}), ("rule2", {"rules": ("dense",)}), ("anycover", {"connected": False})):
    add_count(f"ablate_{_key}_house_G6", "house", "G6", **_opts)
    add_count(f"ablate_{_key}_square_G6", "square", "G6", twins=False, **_opts)

# the engines on the same answers

PER_BLOCK = 64
Q = {"q1": "triangle", "q2": "square", "q3": "chordal", "q4": "clique4", "q5": "house"}


def add(key: str, query, sql: str | None = None) -> None:
    QUERIES[key] = query
    if sql is not None:
        ORACLES[key] = sql


def _rows_of(df: DataFrame) -> DataFrame:
    if "n" in df.columns:  # rows of classes stand for n rows
        return twins.total(df, "n")
    return df.agg(F.count(F.lit(1)).alias("n"))


def _ranked(spark: SparkSession, d: str, g: str) -> tuple[DataFrame, DataFrame]:
    """(edges between ranks, ranks) of a graph."""
    e = graphs.edges(spark, d, g)
    ranks = order.rank_vertices(e)
    return order.relabel(e, ranks), ranks


def _rank_store(spark: SparkSession, d: str, g: str) -> Store:
    return Store(_ranked(spark, d, g)[0].toDF("s", "d"))


def _block(c, per: int = PER_BLOCK):
    return F.floor((c - 1) / per).cast("long")


BASES = {
    "bfs": joins.bfs_expand,
    "wedge": joins.wedge_join,
    "wedgemerge": lambda p, st: joins.wedge_join(p, st, hint="merge"),
    "wedgehash": lambda p, st: joins.wedge_join(p, st, hint="shuffle_hash"),
    "oneround": joins.one_round,
    "edges": joins.edge_join,
    "brute": joins.brute_force,
}
for _q in ("q1", "q4"):
    for _name, _fn in BASES.items():
        _g = "G6" if _name == "brute" and _q == "q4" else "G1"
        add(f"base_{_name}_{_q}_{_g}", lambda spark, d, _q=_q, _fn=_fn, _g=_g: _rows_of(_fn(parse(Q[_q]), classes(spark, d, _g))), oracle.count_sql(Q[_q], _g))
for _q in ("q2", "q3", "q5"):
    for _name in ("bfs", "wedge", "oneround", "edges"):
        add(f"base_{_name}_{_q}_G6", lambda spark, d, _q=_q, _fn=BASES[_name]: _rows_of(_fn(parse(Q[_q]), classes(spark, d, "G6"))), oracle.count_sql(Q[_q], "G6"))


def dfs(q: str, frames: int = 4):
    def run(spark: SparkSession, d: str) -> DataFrame:
        return searches.fixed_order_dfs(parse(Q[q]), _ranked(spark, d, "G6")[0], PER_BLOCK, frames).agg(F.coalesce(F.sum("matches"), F.lit(0)).cast("long").alias("n"))

    return run


for _q in ("q1", "q4"):
    add(f"base_dfs_{_q}_G6", dfs(_q), oracle.count_sql(Q[_q], "G6"))


def exttri(split: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        e, ranks = _ranked(spark, d, "G1")
        n = ranks.count()
        first = budget.split(max(3, -(-n // PER_BLOCK) // 5), 2, mode=split)[0]
        rows = searches.external_triangles(order.kept(e.toDF("s", "d"), "up"), n, first * PER_BLOCK, 16 * PER_BLOCK)
        return rows.agg(F.count(F.lit(1)).alias("n"), F.count_if("resident").alias("inside"))

    return run


for _split in ("equal", "front_heavy"):
    _total = f"greatest(3, (SELECT (count(*) + {PER_BLOCK - 1}) // {PER_BLOCK} FROM r) // 5)"
    _first = f"greatest(1, {_total} - least(2, greatest(1, {_total} - 1)))"
    _text, _at = oracle.joined(parse("triangle").edges, {(1, 2), (1, 3), (2, 3)})
    add(f"base_exttri_{_split}_G1", exttri(_split), f"{oracle.ranked_arcs('G1')}, f AS (SELECT {_first} AS f) SELECT count(*) AS n, count(*) FILTER (WHERE (({_at[1]} - 1) // {PER_BLOCK}) // f = (({_at[2]} - 1) // {PER_BLOCK}) // f) AS inside" + _text.replace(" WHERE ", " CROSS JOIN f WHERE "))

# slices: resident and crossing matches, loop and declaration, all settings

for _p, _g, _per in (("triangle", "G1", 8), ("house", "G6", 8), ("square", "G6", 16), ("clique4", "G1", 40)):
    def _both(spark, d, _p=_p, _g=_g, _per=_per):
        plan, st = prepare(_p), _rank_store(spark, d, _g)
        return held.with_slices(plan, st, lambda c: _block(c, _per)).agg(F.count_if("resident").alias("resident"), F.count_if(~F.col("resident")).alias("crossing"))

    _plan = prepare(_p)
    _selects = []
    for _c in _plan.classes:
        for _s in _c.sequences:
            _pairs = [(_s[i - 1], _s[j - 1]) for i, j in _c.topology]
            _total = {(_s[i], _s[j]) for i in range(len(_s)) for j in range(i + 1, len(_s))}
            _t, _a = oracle.joined(_pairs, _total)
            _same = " AND ".join(f"({_a[v]} - 1) // {_per} = ({_a[_s[_plan.order[0] - 1]]} - 1) // {_per}" for v in _s)
            _selects.append(f"SELECT {_same} AS res{_t}")
    add(f"slices_{_p}_{_g}", _both, f"{oracle.ranked_arcs(_g)} SELECT count(*) FILTER (WHERE res) AS resident, count(*) FILTER (WHERE NOT res) AS crossing FROM ({' UNION ALL '.join(_selects)})")
    add(f"core_{_p}_{_g}", lambda spark, d, _p=_p, _g=_g: _rows_of(engine.core_matches(prepare(_p), graph(spark, d, _g))), f"{oracle.ranked_arcs(_g)} SELECT count(*) AS n FROM ({' UNION ALL '.join(_selects)})")


def looped(pattern: str, g: str, per: int, share: int):
    def run(spark: SparkSession, d: str) -> DataFrame:
        if (st := copies(spark, d, g)) is not None:  # slices of classes
            n_blocks = -(-st.classes.count() // per)
            cut = slices.ranges(n_blocks, max(1, n_blocks * share // 100))
            return _rows_of(twins.counted(held.looped(prepare(pattern), st, cut, lambda c: _block(twins.rank_of(c), per)), parse(pattern)))
        e, ranks = _ranked(spark, d, g)
        n_blocks = -(-ranks.count() // per)
        cut = slices.ranges(n_blocks, max(1, n_blocks * share // 100))
        return _rows_of(held.looped(prepare(pattern), Store(e.toDF("s", "d")), cut, lambda c: _block(c, per)))

    return run


for _p, _g in (("triangle", "G3"), ("square", "G6"), ("house", "G6")):
    add(f"loop_{_p}_{_g}_b25", looped(_p, _g, 16, 25), oracle.count_sql(_p, _g))


def walked(pattern: str, g: str, per: int, percent: int, mode: str = "front_heavy", merge: bool = True):
    """The held-blocks run with a budget of some percent of the blocks."""

    def make(spark: SparkSession, d: str) -> walk.Walk:
        e, ranks = _ranked(spark, d, g)
        n = ranks.count()
        return walk.Walk(prepare(pattern), walk.write_blocks(e, n, per), -(-n // per) * percent // 100, mode=mode, merge=merge)

    return make


def walk_counts(pattern: str, g: str, per: int, percent: int, merge: bool):
    """Matches and resident ones of the held-blocks run, slice by slice; over classes where there are any and the pattern is one that can be run so."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        plan = prepare(pattern)
        alike = crowded(spark, d, g) if walk_classes.fits(plan) else None
        if alike is None:
            found = walked(pattern, g, per, percent, merge=merge)(spark, d)
        else:
            found = (dense if isinstance(alike, dense.Dense) else walk_classes).HouseWalk(plan, alike, per, percent)
        out = order.kept(found.counted().agg(*(F.coalesce(F.sum(c), F.lit(0)).cast(twins.WIDE).alias(c) for c in ("n", "resident"))), "counts")
        return out.select(*(F.col(c).cast("long" if out.first()[c] < 1 << 63 else twins.WIDE).alias(c) for c in ("n", "resident")))

    return run


def shares_sql(k: int, total: str, mode: str = "front_heavy") -> list[str]:
    """The budget's shares of the levels 1..k as SQL over the total t."""
    last = f"least(2, greatest(1, {total} - {k - 1}))"
    rest = f"greatest({k - 1}, {total} - {last})"
    if mode == "equal":
        return [f"({rest} // {k - 1} + CASE WHEN {i} < {rest} % {k - 1} THEN 1 ELSE 0 END)" for i in range(k - 1)] + [last]
    if k == 2:
        return [rest, last]
    middle = f"greatest(1, {rest} // 3 // {k - 2})"
    return [f"greatest(1, {rest} - {middle} * {k - 2})", *[middle] * (k - 2), last]


def _total_sql(k: int, per: int, percent: int) -> str:
    return f"(SELECT greatest({k + 1}, ((count(*) + {per - 1}) // {per}) * {percent} // 100) FROM r)"


def walked_sql(pattern: str, g: str, per: int, percent: int) -> str:
    plan = prepare(pattern)
    text, at = oracle.joined(plan.pattern.edges, plan.precedences)
    first = f"(({{}} - 1) // {per}) // w.w"
    same = " AND ".join(f"{first.format(at[v])} = {first.format(at[plan.core[0]])}" for v in plan.core)
    head = f"{oracle.ranked_arcs(g)}, t AS (SELECT {_total_sql(len(plan.core), per, percent)} AS t), w AS (SELECT {shares_sql(len(plan.core), 't')[0]} AS w FROM t)"
    start, _, rest = text.partition(" WHERE ")
    return f"{head} SELECT count(*) AS n, count(*) FILTER (WHERE {same}) AS resident{start} CROSS JOIN w{' WHERE ' + rest if rest else ''}"


def schedule_sql(pattern: str, g: str, per: int, percent: int) -> str:
    """CTE sched(slice, level, candidates, blocks): distinct vertices and blocks that each level-1 slice leads to, over all classes."""
    plan = prepare(pattern)
    k, parts = len(plan.core), []
    for c in range(len(plan.classes)):
        own: dict[int, str] = {}
        for level, pos, parent in plan.forest(c):
            if parent is None:
                own[level] = f"(SELECT DISTINCT s AS v, ((s - 1) // {per}) // w.w + 1 AS p FROM x CROSS JOIN w)"
            else:
                cmp = ">" if plan.order[parent - 1] < pos else "<"
                own[level] = f"(SELECT DISTINCT x.d AS v, f.p FROM x JOIN {own[parent]} f ON x.s = f.v WHERE x.d {cmp} x.s)"
            parts.append(f"SELECT {level} AS level, v, p FROM {own[level]} q{c}{level}")
    head = f"{oracle.ranked_arcs(g)}, t AS (SELECT {_total_sql(k, per, percent)} AS t), w AS (SELECT {shares_sql(k, 't')[0]} AS w FROM t)"
    return f"{head}, sched AS (SELECT CAST(p AS INT) AS slice, level, count(DISTINCT v) AS candidates, count(DISTINCT (v - 1) // {per}) AS blocks FROM ({' UNION ALL '.join(parts)}) GROUP BY p, level)"


def walk_measures(pattern: str, g: str, per: int, percent: int):
    """Level-1 iterations of both splits, mean reduction of each level, and the largest state against k * n."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        w = walked(pattern, g, per, percent)(spark, d)
        sched, n, k = order.kept(w.schedule(), "schedule"), w.store.vertices, w.k
        other = len(slices.ranges(w.store.n_blocks, budget.split(max(k + 1, w.store.n_blocks * percent // 100), k, mode="equal")[0]))
        fixed = spark.createDataFrame([("iterations_front_heavy", 1, float(len(w.slices))), ("iterations_equal", 1, float(other)), ("bound", 1, float(k * n))], "name string, level int, value double")
        reduced = sched.groupBy("level").agg(F.round(F.sum("candidates") / F.lit(len(w.slices)) / F.lit(n), 6).alias("value")).select(F.lit("reduction").alias("name"), "level", "value")
        peak = sched.groupBy("slice").agg(F.sum("candidates").alias("c")).agg(F.max("c").cast("double").alias("value")).select(F.lit("peak").alias("name"), F.lit(1).alias("level"), "value")
        return fixed.unionByName(reduced).unionByName(peak)

    return run


def walk_measures_sql(pattern: str, g: str, per: int, percent: int) -> str:
    k = len(prepare(pattern).core)
    blocks = f"(SELECT (count(*) + {per - 1}) // {per} FROM r)"
    rows = [f"SELECT 'iterations_{m}' AS name, 1 AS level, CAST(({blocks} + {shares_sql(k, 't', m)[0]} - 1) // {shares_sql(k, 't', m)[0]} AS DOUBLE) AS value FROM t" for m in ("front_heavy", "equal")]
    rows.append(f"SELECT 'bound', 1, CAST({k} * (SELECT count(*) FROM r) AS DOUBLE)")
    rows.append(f"SELECT 'reduction', level, round(sum(candidates) / (SELECT CAST(({blocks} + w - 1) // w AS DOUBLE) FROM w) / (SELECT count(*) FROM r), 6) FROM sched GROUP BY level")
    rows.append("SELECT 'peak', 1, CAST(max(c) AS DOUBLE) FROM (SELECT sum(candidates) AS c FROM sched GROUP BY slice)")
    return f"{schedule_sql(pattern, g, per, percent)} SELECT * FROM ({' UNION ALL '.join(rows)}) z"


for _q, _g, _per, _pc in (("q1", "G1", 64, 50), ("q4", "G1", 64, 50), ("q5", "G3", 16, 60)):
    for _merge in (True, False):
        add(f"walk_{'merged' if _merge else 'nomerge'}_{_q}_{_g}", walk_counts(Q[_q], _g, _per, _pc, _merge), walked_sql(Q[_q], _g, _per, _pc))
    add(f"walk_schedule_{_q}_{_g}", lambda spark, d, _a=(Q[_q], _g, _per, _pc): walked(*_a)(spark, d).schedule().drop("windows"), f"{schedule_sql(Q[_q], _g, _per, _pc)} SELECT * FROM sched")
    add(f"walk_measures_{_q}_{_g}", walk_measures(Q[_q], _g, _per, _pc), walk_measures_sql(Q[_q], _g, _per, _pc))


def rounds_query(pattern: str, g: str, cap: int):
    return lambda spark, d: large_degree.rounds(parse(pattern), graph(spark, d, g).up, cap).agg(F.count(F.lit(1)).alias("n"))


for _p, _g, _cap in (("triangle", "G1", 40), ("clique4", "G3", 20), ("square", "G3", 20), ("star4", "G7", 40), ("path4", "G7", 40)):
    add(f"rounds_{_p}_{_g}", rounds_query(_p, _g, _cap), oracle.count_sql(_p, _g))


def growth_query(pattern: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        e = graphs.edges(spark, d, "G1")
        late = (F.col("u") % 20 == 19) | (F.col("v") % 20 == 19)
        return engine.count(prepare(pattern), growth.appended_store(e.filter(~late), e.filter(late)))

    return run


def growth_new(pattern: str):
    """Matches that the appended edges add, found from them alone."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = graphs.edges(spark, d, "G1")
        late = (F.col("u") % 20 == 19) | (F.col("v") % 20 == 19)
        st = e.select(F.col("u").alias("s"), F.col("v").alias("d"), F.when(late, 1).otherwise(0).alias("batch"))
        return _rows_of(growth.new_matches(parse(pattern), st, "batch", 0))

    return run


for _q in ("q1", "q4"):
    add(f"growth_{_q}_G1", growth_query(Q[_q]), oracle.count_sql(Q[_q], "G1"))
    _old = oracle.ranked_arcs("G1").replace(f"WITH e AS ({graphs.SQL['G1']})", f"WITH e AS (SELECT * FROM ({graphs.SQL['G1']}) WHERE u % 20 <> 19 AND v % 20 <> 19)")
    add(f"growth_new_{_q}_G1", growth_new(Q[_q]), f"SELECT ({oracle.count_sql(Q[_q], 'G1')}) - ({_old} SELECT count(*) AS n{oracle.joined(parse(Q[_q]).edges, precedences(parse(Q[_q])))[0]}) AS n")

# storage

add("rank_G1", lambda spark, d: order.rank_vertices(graphs.edges(spark, d, "G1")).select("id", "deg", "rank"), f"{oracle.ranked_arcs('G1')} SELECT id, deg, rk AS rank FROM r")
add("relabel_G1", lambda spark, d: _ranked(spark, d, "G1")[0], f"{oracle.ranked_arcs('G1')} SELECT s AS u, d AS v FROM x WHERE s < d")
add("orient_G1", lambda spark, d: order.orient(graphs.edges(spark, d, "G1"), order.rank_vertices(graphs.edges(spark, d, "G1"))), f"{oracle.ranked_arcs('G1')} SELECT s, d FROM x WHERE s < d")


def packed(spark: SparkSession, d: str, cap: int = 8, target: int = 128) -> DataFrame:
    return blocks.pack(blocks.split_long(blocks.adjacency(_ranked(spark, d, "G1")[0]), cap), target)


_pieces = f"{oracle.ranked_arcs('G1')}, n AS (SELECT s AS vid, d, row_number() OVER (PARTITION BY s ORDER BY d) - 1 AS i FROM x), p AS (SELECT vid, i // 8 AS piece, count(*) AS c, sum(d) AS total FROM n GROUP BY 1, 2), b AS (SELECT *, (sum(c + 1) OVER (ORDER BY vid, piece) - c - 1) // 128 AS block FROM p)"
add("blocks_G1", lambda spark, d: packed(spark, d).select("block", "vid", F.col("piece").cast("long").alias("piece"), F.size("nbrs").cast("long").alias("entries"), F.aggregate("nbrs", F.lit(0).cast("long"), lambda a, x: a + x).alias("total")), f"{_pieces} SELECT CAST(block AS BIGINT) AS block, vid, CAST(piece AS BIGINT) AS piece, c AS entries, CAST(total AS BIGINT) AS total FROM b")
add("blocks_monotone_G1", lambda spark, d: blocks.check_monotone(packed(spark, d)).agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(0 AS BIGINT) AS n")
add("block_graph_G1", lambda spark, d: blocks.block_graph(_ranked(spark, d, "G1")[0], _block), f"{oracle.ranked_arcs('G1')} SELECT DISTINCT (s - 1) // {PER_BLOCK} AS b1, (d - 1) // {PER_BLOCK} AS b2 FROM x WHERE s < d")


def tuples(pattern: str, g: str, per: int):
    def run(spark: SparkSession, d: str) -> DataFrame:
        return _rows_of(held.block_tuples(prepare(pattern), blocks.block_graph(_ranked(spark, d, g)[0], lambda c: _block(c, per))))

    return run


_bg = "{arcs}, bg AS (SELECT DISTINCT (s - 1) // {per} AS b1, (d - 1) // {per} AS b2 FROM x WHERE s < d)"
for _p, _g, _per in (("triangle", "G1", 64), ("clique4", "G6", 16)):
    _k = len(prepare(_p).core)
    _sql = _bg.format(arcs=oracle.ranked_arcs(_g), per=_per)
    _sql += " SELECT count(*) AS n FROM (SELECT DISTINCT b1, b2 FROM bg)" if _k == 2 else " SELECT count(*) AS n FROM (SELECT DISTINCT p.b1, p.b2, q.b2 FROM bg p JOIN bg q ON p.b2 = q.b1 JOIN bg z ON z.b1 = p.b1 AND z.b2 = q.b2)"
    add(f"block_tuples_{_p}_{_g}", tuples(_p, _g, _per), _sql)


def frontier_query(pattern: str, g: str, merged: bool):
    def run(spark: SparkSession, d: str) -> DataFrame:
        st = _rank_store(spark, d, g)
        f = frontier.walk(prepare(pattern), st.vertices, st.arcs)
        return frontier.merge(f).groupBy("level").agg(F.count(F.lit(1)).alias("candidates")) if merged else f.groupBy("class", "level").agg(F.count(F.lit(1)).alias("candidates"))

    return run


_f = []
_house = prepare("house")
for _k, _c in enumerate(_house.classes):
    _names: dict[int, str] = {}
    for _level, _pos, _parent in _house.forest(_k):
        if _parent is None:
            _names[_level] = "(SELECT DISTINCT s AS v FROM x)"
        else:
            _cmp = ">" if _house.order[_parent - 1] < _pos else "<"
            _names[_level] = f"(SELECT DISTINCT x.d AS v FROM x JOIN {_names[_parent]} f{_level} ON x.s = f{_level}.v WHERE x.d {_cmp} x.s)"
        _f.append(f"SELECT {_k + 1} AS class, {_level} AS level, v FROM {_names[_level]} z{_k}{_level}")
_f = " UNION ALL ".join(_f)
add("frontier_house_G6", frontier_query("house", "G6", False), f"{oracle.ranked_arcs('G6')} SELECT class, level, count(*) AS candidates FROM ({_f}) GROUP BY class, level")
add("frontier_merged_house_G6", frontier_query("house", "G6", True), f"{oracle.ranked_arcs('G6')} SELECT level, count(DISTINCT v) AS candidates FROM ({_f}) GROUP BY level")

# measures


def blockreads(q: str, percent: int):
    def run(spark: SparkSession, d: str) -> DataFrame:
        e, ranks = _ranked(spark, d, "G1")
        n_blocks = -(-ranks.count() // PER_BLOCK)
        plan = prepare(Q[q])
        share = budget.split(max(len(plan.core) + 1, n_blocks * percent // 100), len(plan.core))
        return held.read_counts(plan, e, [(lambda c, s=s: F.floor(_block(c) / s).cast("long")) for s in share], _block).orderBy("level")

    return run


def blockreads_sql(q: str, percent: int) -> str:
    k = len(prepare(Q[q]).core)
    total = f"greatest({k + 1}, (SELECT (count(*) + {PER_BLOCK - 1}) // {PER_BLOCK} FROM r) * {percent} // 100)"
    last = f"least(2, greatest(1, t - {k - 1}))"
    rest = f"greatest({k - 1}, t - {last})"
    mid = f"greatest(1, {rest} // 3 // {max(1, k - 2)})"
    share = [rest, last] if k == 2 else [f"greatest(1, {rest} - {mid} * {k - 2})", mid, last]
    head = f"{oracle.ranked_arcs('G1')}, t AS (SELECT {total} AS t), sh AS (SELECT {', '.join(f'{s} AS s{i + 1}' for i, s in enumerate(share))} FROM t), n AS (SELECT DISTINCT s AS v, (s - 1) // {PER_BLOCK} AS b FROM x)"
    head += ", h1 AS (SELECT v, b // s1 AS p1 FROM n, sh), f2 AS (SELECT DISTINCT x.d AS v, p1, (x.d - 1) // 64 AS b FROM h1 JOIN x ON x.s = h1.v)"
    rows = ["SELECT 1 AS level, count(DISTINCT b) AS reads FROM n", "SELECT 2, count(*) FROM (SELECT DISTINCT p1, b FROM f2, sh WHERE b // s1 <> p1)"]
    if k == 3:
        head += ", f3 AS (SELECT DISTINCT x.d AS v, p1, f2.b // s2 AS p2, (x.d - 1) // 64 AS b FROM f2 JOIN x ON x.s = f2.v, sh)"
        rows.append("SELECT 3, count(*) FROM (SELECT DISTINCT p1, p2, b FROM f3, sh WHERE b // s1 <> p1 AND b // s2 <> p2)")
    return f"{head} SELECT * FROM ({' UNION ALL '.join(rows)}) z"


for _q in ("q1", "q4"):
    for _pc in (5, 10, 15, 20, 25):
        add(f"blockreads_{_q}_G1_b{_pc}", blockreads(_q, _pc), blockreads_sql(_q, _pc))


def prefixes(engine_name: str, p) -> list[list[tuple[int, int]]]:
    """The pattern edges that each step of a strategy holds."""
    if engine_name == "bfs":
        seq = joins.expansion_order(p)
        return [[e for e in p.edges if set(e) <= set(seq[:k])] for k in range(1, p.n + 1)]
    units = joins.cherry_plan(p)
    return [[e for u in units[:k] for e in u] for k in range(1, len(units) + 1)]


def partials(engine_name: str, q: str, g: str = "G1"):
    def run(spark: SparkSession, d: str) -> DataFrame:
        p = parse(Q[q])
        if (alike := crowded(spark, d, g)) is not None:  # steps are counted by classes where that can be done
            parts = [step_rows(alike, sorted({v for e in es for v in e}), es, precedences(p)) for es in prefixes(engine_name, p)]
        if alike is None or any(df is None for df in parts):
            st = graph(spark, d, g)
            made = [df.agg(F.count(F.lit(1)).alias("rows")) for df in (joins.bfs_levels(p, st) if engine_name == "bfs" else joins.wedge_steps(p, st))]
            parts = made if alike is None else [m if df is None else df for df, m in zip(parts, made, strict=True)]
        out = reduce(DataFrame.unionByName, (df.select(F.lit(engine_name).alias("engine"), F.lit(q).alias("pattern"), F.lit(k).alias("step"), "rows") for k, df in enumerate(parts, 1)))
        if alike is None:
            return out
        out = order.kept(out, "steps")
        return out.withColumn("rows", F.col("rows").cast("long" if out.agg(F.max("rows")).first()[0] < 1 << 63 else twins.WIDE))

    return run


def partials_sql(engine_name: str, q: str, g: str = "G1") -> str:
    p = parse(Q[q])
    prec, parts = precedences(p), []
    for k, es in enumerate(prefixes(engine_name, p), 1):
        parts.append(f"SELECT '{engine_name}' AS engine, '{q}' AS pattern, {k} AS step, ({oracle.count_of(es, prec) if es else 'SELECT count(*) FROM r'}) AS rows")
    return f"{oracle.ranked_arcs(g)} {' UNION ALL '.join(parts)}"


for _e in ("bfs", "wedge"):
    for _q in ("q1", "q4"):
        add(f"partials_{_e}_{_q}_G1", partials(_e, _q), partials_sql(_e, _q))
    for _q in ("q2", "q5"):
        add(f"partials_{_e}_{_q}_G6", partials(_e, _q, "G6"), partials_sql(_e, _q, "G6"))


def estimates(q: str, g: str = "G1"):
    def run(spark: SparkSession, d: str) -> DataFrame:
        p = parse(Q[q])
        mom = estimate.moments(graphs.edges(spark, d, g)).first().asDict()
        grown = estimate.expansion(mom, p)
        flat = estimate.uniform_steps(mom["n"], mom["m"], p, joins.cherry_plan(p))
        rows = [("expansion", k, round(v)) for k, v in enumerate(grown, 1)] + [("uniform", k, round(v)) for k, v in enumerate(flat, 1)]
        return spark.createDataFrame(rows, "model string, step int, rows long")

    return run


def estimates_sql(q: str, g: str = "G1") -> str:
    p = parse(Q[q])
    placed, terms, expr = {1}, [], ""
    for v in p.vertices:
        open_ = len(p.neighbours[v] - placed) if v in placed else 0
        if open_:
            expr = f"s{open_}" if not expr else f"{expr} * s{open_ + 1} / s1"
            placed |= p.neighbours[v]
            terms.append(("expansion", expr))
    edges: set = set()
    for u in joins.cherry_plan(p):
        edges |= set(u)
        k = len({v for e in edges for v in e})
        terms.append(("uniform", "1.0 * " + " * ".join(f"(n - {i})" for i in range(k)) + f" * pow(s1 / (n * (n - 1.0)), {len(edges)})"))
    steps: dict[str, int] = {}
    rows = []
    for model, t in terms:
        steps[model] = steps.get(model, 0) + 1
        rows.append(f"SELECT '{model}' AS model, {steps[model]} AS step, CAST(round({t}) AS BIGINT) AS rows FROM m")
    sums = ", ".join(f"CAST(sum(CAST({' * '.join(['CAST(deg AS HUGEINT)'] * j)} AS HUGEINT)) AS DOUBLE) AS s{j}" for j in range(1, 5))
    return f"{oracle.ranked_arcs(g)}, m AS (SELECT CAST(count(*) AS DOUBLE) AS n, {sums} FROM g) {' UNION ALL '.join(rows)}"


for _q in Q:
    add(f"estimates_{_q}_G1", estimates(_q), estimates_sql(_q))


def replication(buckets: int):
    def run(spark: SparkSession, d: str) -> DataFrame:
        st = graph(spark, d, "G6")
        return reduce(DataFrame.unionByName, (joins.replicated(parse(Q[q]), st, buckets).agg(F.count(F.lit(1)).alias("rows")).select(F.lit(q).alias("pattern"), "rows") for q in Q))

    return run


add("replication_G6_b2", replication(2), f"{oracle.ranked_arcs('G6')} {' UNION ALL '.join(f'SELECT {chr(39)}{q}{chr(39)} AS pattern, count(*) * {len(parse(p).edges) * 2 ** (parse(p).n - 2)} AS rows FROM x' for q, p in Q.items())}")


def prep_row(name: str, **opts) -> tuple:
    plan = prepare(name, **opts)
    return plan.pattern.name, ",".join(f"{a}<{b}" for a, b in sorted(plan.precedences)), ",".join(map(str, plan.core)), len(plan.classes), sum(len(c.sequences) for c in plan.classes), plan.cartesian_steps


# fixed values: the plans of the experiment patterns, worked out by hand
WORKED = {
    "q1": "'triangle', '1<2,1<3,2<3', '1,2', 1, 1, 0",
    "q2": "'square', '1<2,1<3,1<4,2<4', '1,2,4', 1, 1, 0",
    "q3": "'chordal', '1<3,2<4', '1,3', 1, 1, 0",
    "q4": "'clique4', '1<2,1<3,1<4,2<3,2<4,3<4', '1,2,3', 1, 1, 0",
    "q5": "'house', '1<2', '1,2,3', 2, 3, 0",
}
_prep = "pattern string, precedences string, core string, classes long, orderings long, cartesian_steps long"
_prep_columns = "pattern, precedences, core, classes, orderings, cartesian_steps"
EXAMPLE = "1-2,2-3,1-5,2-5,1-4,3-4"
for _q, _v in WORKED.items():
    add(f"prep_{_q}", lambda spark, d, _q=_q: sessions.planned(sessions.shapes(spark, d), Q[_q], prep_row, _prep), sessions.with_sessions(Q[_q], f"({_v})", _prep_columns))
add("prep_example", lambda spark, d: sessions.planned(sessions.shapes(spark, d), EXAMPLE, partial(prep_row, precedences={(2, 1)}, core=(1, 2, 3)), _prep).drop("pattern"), sessions.with_sessions("house", "('2<1', '1,2,3', 2, 3, 0)", "precedences, core, classes, orderings, cartesian_steps"))

# applications

_tri = oracle.joined(parse("triangle").edges, {(1, 2), (1, 3), (2, 3)})
_t = f"tri AS (SELECT {_tri[1][1]} AS a, {_tri[1][2]} AS b, {_tri[1][3]} AS c{_tri[0]})"
_vs = "vs AS (SELECT v, count(*) AS n FROM (SELECT a AS v FROM tri UNION ALL SELECT b FROM tri UNION ALL SELECT c FROM tri) GROUP BY v)"
_local = "lc AS (SELECT r.id, r.deg, coalesce(vs.n, 0) AS n, CASE WHEN r.deg > 1 THEN round(coalesce(vs.n, 0) / (r.deg * (r.deg - 1) / 2.0), 6) ELSE 0.0 END AS coefficient FROM r LEFT JOIN vs ON vs.v = r.rk)"
_es = "es AS (SELECT v1, v2, count(*) AS n FROM (SELECT a AS v1, b AS v2 FROM tri UNION ALL SELECT b, c FROM tri UNION ALL SELECT a, c FROM tri) GROUP BY 1, 2)"


SMALL = ["cherry", "triangle", "path4", "star4", "square", "tailed", "chordal", "clique4"]


def _counts(g: str, head: bool = True) -> str:
    return (oracle.ranked_arcs(g) + " " if head else "") + " UNION ALL ".join(f"SELECT '{p}' AS pattern, ({oracle.count_of(parse(p).edges, precedences(parse(p)))}) AS n" for p in SMALL)


add("freq_G6", lambda spark, d: apps.frequencies(graph(spark, d, "G6"), SMALL), _counts("G6"))
add("freq_G3", lambda spark, d: apps.frequencies(graph(spark, d, "G3"), SMALL), _counts("G3"))
add("support_vertex_G1", lambda spark, d: apps.support(graph(spark, d, "G1")), f"{oracle.ranked_arcs('G1')}, {_t}, {_vs} SELECT r.id, vs.n FROM vs JOIN r ON r.rk = vs.v")
add("support_edge_G1", lambda spark, d: apps.support(graph(spark, d, "G1"), "edge"), f"{oracle.ranked_arcs('G1')}, {_t}, {_es} SELECT least(p.id, q.id) AS u, greatest(p.id, q.id) AS v, n FROM es JOIN r p ON p.rk = v1 JOIN r q ON q.rk = v2")
add("truss3_G1", lambda spark, d: apps.truss(graphs.edges(spark, d, "G1"), 3), f"{oracle.ranked_arcs('G1')}, {_t}, {_es} SELECT least(p.id, q.id) AS u, greatest(p.id, q.id) AS v FROM es JOIN r p ON p.rk = v1 JOIN r q ON q.rk = v2")
add("clustering_local_G1", lambda spark, d: apps.clustering_local(graphs.edges(spark, d, "G1")), f"{oracle.ranked_arcs('G1')}, {_t}, {_vs}, {_local} SELECT * FROM lc")
add("clustering_global_G1", lambda spark, d: apps.clustering_global(graphs.edges(spark, d, "G1")), f"{oracle.ranked_arcs('G1')}, {_t}, {_vs}, {_local} SELECT CAST(sum(n) / 3 AS BIGINT) AS triangles, CAST(sum(deg * (deg - 1) / 2) AS BIGINT) AS cherries, round(sum(n) / sum(deg * (deg - 1) / 2.0), 6) AS transitivity, round(avg(coefficient), 4) AS average FROM lc")
add("induced4_G6", lambda spark, d: apps.induced4(apps.frequencies(graph(spark, d, "G6"), SMALL)), f"""{oracle.ranked_arcs('G6')}, c AS ({_counts('G6', False)}), w AS (SELECT {', '.join(f"max(n) FILTER (WHERE pattern = '{p}') AS {p}" for p in SMALL)} FROM c),
i1 AS (SELECT *, clique4 AS k4, chordal - 6 * clique4 AS kd FROM w), i2 AS (SELECT *, square - kd - 3 * k4 AS sq, tailed - 4 * kd - 12 * k4 AS tt FROM i1),
i3 AS (SELECT *, path4 - 4 * sq - 2 * tt - 6 * kd - 12 * k4 AS p4, star4 - tt - 2 * kd - 4 * k4 AS s4 FROM i2)
SELECT 'clique4' AS pattern, k4 AS n FROM i3 UNION ALL SELECT 'chordal', kd FROM i3 UNION ALL SELECT 'square', sq FROM i3 UNION ALL SELECT 'tailed', tt FROM i3 UNION ALL SELECT 'path4', p4 FROM i3 UNION ALL SELECT 'star4', s4 FROM i3""")
def _kernel_part(g: str, tag: str) -> str:
    inner = oracle.ranked_arcs(g) + " " + " UNION ALL ".join(f"SELECT '{p}' AS pattern, ({oracle.count_of(parse(p).edges, precedences(parse(p)))}) AS n" for p in SMALL)
    return f"(SELECT * FROM ({inner})) {tag}"


add("kernel_G3_G6", lambda spark, d: apps.graphlet_kernel(*(counting(spark, d, g, *(prepare(p) for s in (3, 4) for p in apps.SMALL[s])) for g in ("G3", "G6"))), f"SELECT round(sum(CAST(a.n AS DOUBLE) * b.n) / sqrt(sum(CAST(a.n AS DOUBLE) * a.n) * sum(CAST(b.n AS DOUBLE) * b.n)), 6) AS kernel FROM {_kernel_part('G3', 'a')} JOIN {_kernel_part('G6', 'b')} USING (pattern)")


def yearly(spark: SparkSession, d: str) -> DataFrame:
    o = graphs.orders_of(spark, d, None).select(F.col("o_orderkey").alias("l_orderkey"), F.year("o_orderdate").cast("long").alias("period"))
    lines = graphs.table(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(o, "l_orderkey")
    sets = lines.groupBy("period", "l_orderkey").agg(F.sort_array(F.collect_set("l_partkey")).alias("m"))
    return sets.select("period", F.explode("m").alias("u"), "m").select("period", "u", F.explode(F.filter("m", lambda x: x > F.col("u"))).alias("v")).distinct()


add("evolution_triangles_G1_by_year", lambda spark, d: apps.evolution(yearly(spark, d)), "WITH t AS (SELECT year(o_orderdate) AS y, l_orderkey AS o, l_partkey AS p FROM lineitem JOIN orders ON l_orderkey = o_orderkey), e AS (SELECT DISTINCT a.y, a.p AS u, b.p AS v FROM t a JOIN t b ON a.o = b.o AND a.p < b.p) SELECT CAST(a.y AS BIGINT) AS period, count(*) AS n FROM e a JOIN e b ON a.y = b.y AND a.v = b.u JOIN e c ON c.y = a.y AND c.u = a.u AND c.v = b.v GROUP BY a.y")
add("rewired_degrees_G6", lambda spark, d: order.degrees(apps.rewire(graphs.edges(spark, d, "G6"), 5)), f"{oracle.ranked_arcs('G6')} SELECT id, deg FROM g")
add("labels_G6", lambda spark, d: apps.label_propagation(graphs.edges(spark, d, "G6"), 2), f"""WITH e AS ({graphs.SQL['G6']}), a AS (SELECT u AS id, v AS o FROM e UNION ALL SELECT v, u FROM e),
l1 AS (SELECT id, label FROM (SELECT id, o AS label, row_number() OVER (PARTITION BY id ORDER BY count(*) DESC, o) AS k FROM a GROUP BY id, o) WHERE k = 1),
l2 AS (SELECT id, label FROM (SELECT a.id, l1.label, row_number() OVER (PARTITION BY a.id ORDER BY count(*) DESC, l1.label) AS k FROM a JOIN l1 ON l1.id = a.o GROUP BY a.id, l1.label) WHERE k = 1) SELECT * FROM l2""")

for _p, _g in (("house", "G3"), ("square", "G3"), ("clique5", "G3")):
    QUERIES[f"ablate_approxcover_{_p}_{_g}"] = lambda spark, d, _g=_g, _plan=prepare(_p, core=cores.approximate(parse(_p))): engine.count(_plan, counting(spark, d, _g, _plan), twins=False)
    ORACLES[f"ablate_approxcover_{_p}_{_g}"] = oracle.count_sql(_p, _g)
add("resort_q1_G1", lambda spark, d: engine.count(prepare(Q["q1"]), growth.resort(graphs.edges(spark, d, "G1"))), oracle.count_sql(Q["q1"], "G1"))


def decided(pattern: str, g: str):
    """Append or sort anew, by the share of changed edges and the pattern's core."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        e, plan = order.kept(graphs.edges(spark, d, g), "edges"), prepare(pattern)
        late = (F.col("u") % 20 == 19) | (F.col("v") % 20 == 19)
        share = e.agg(F.avg(late.cast("int"))).first()[0] or 0.0
        how = growth.decide(len(plan.core), share)
        st = growth.resort(e) if how == "resort" else growth.appended_store(e.filter(~late), e.filter(late))
        return engine.count(plan, st).withColumn("how", F.lit(how))

    return run


for _q in ("q1", "q4"):
    _share = f"(SELECT avg(CASE WHEN u % 20 = 19 OR v % 20 = 19 THEN 1.0 ELSE 0 END) FROM ({graphs.SQL['G1']}))"
    add(f"growth_decided_{_q}_G1", decided(Q[_q], "G1"), f"SELECT n, CASE WHEN {_share} > 0.2 OR ({len(prepare(Q[_q]).core)} > 2 AND {_share} > 0.05) THEN 'resort' ELSE 'append' END AS how FROM ({oracle.count_sql(Q[_q], 'G1')}) z")


def broken(spark: SparkSession, d: str) -> DataFrame:
    """The check of block order on a store in which every tenth vertex lies too far back."""
    late = packed(spark, d).withColumn("block", F.when(F.col("vid") % 10 == 0, F.col("block") + 1000).otherwise(F.col("block")))
    return blocks.check_monotone(order.kept(late, "broken")).agg(F.count(F.lit(1)).alias("n"))


add("blocks_broken_G1", broken, f"{_pieces}, z AS (SELECT vid, piece, CASE WHEN vid % 10 = 0 THEN block + 1000 ELSE block END AS block FROM b) SELECT count(*) AS n FROM (SELECT block, lag(block) OVER (ORDER BY vid, piece) AS prev FROM z) WHERE prev > block")
add("frontier_blocks_house_G6", lambda spark, d: frontier.walk(prepare("house"), (_s := _rank_store(spark, d, "G6")).vertices, _s.arcs).groupBy("class", "level").agg(F.count_distinct(_block(F.col("v"), 16)).alias("blocks")), f"{oracle.ranked_arcs('G6')} SELECT class, level, count(DISTINCT (v - 1) // 16) AS blocks FROM ({_f}) GROUP BY class, level")
add("kernel_G1_G1s", lambda spark, d: apps.graphlet_kernel(graph(spark, d, "G1"), graph(spark, d, "G1s"), (3,)), f"WITH z AS (SELECT * FROM ({' UNION ALL '.join(f'SELECT {chr(39)}{p}{chr(39)} AS pattern, a.n AS x, b.n AS y FROM ({oracle.count_sql(p, chr(71) + chr(49))}) a, ({oracle.count_sql(p, chr(71) + chr(49) + chr(115))}) b' for p in ('cherry', 'triangle'))})) SELECT round(sum(CAST(x AS DOUBLE) * y) / sqrt(sum(CAST(x AS DOUBLE) * x) * sum(CAST(y AS DOUBLE) * y)), 6) AS kernel FROM z")
add("motif_scores_G3", lambda spark, d: apps.motif_scores(order.kept(graphs.edges(spark, d, "G3"), "edges"), ["triangle", "clique4"]))
add("truss4_G3", lambda spark, d: apps.truss(order.kept(graphs.edges(spark, d, "G3"), "edges"), 4))

LIMIT = 30_000


def failures(spark: SparkSession, d: str) -> DataFrame:
    """Which engine would have to keep more partial matches than the limit, and from which step on; step 0 where none."""
    st, rows = graph(spark, d, "G1"), []
    for name, fn in (("bfs", joins.bfs_expand), ("wedge", joins.wedge_join)):
        for q in ("q1", "q2", "q4"):
            try:
                fn(parse(Q[q]), st, limit=LIMIT)
                rows.append((name, q, 0))
            except PartialLimitExceeded as e:
                rows.append((name, q, e.step))
    return spark.createDataFrame(rows, "engine string, pattern string, step int")


def _steps_sql(name: str, q: str, g: str) -> str:
    return f"SELECT engine, pattern, step, rows FROM ({partials_sql(name, q, g)}) z{name}{q}"


add("failures_G1", failures, f"SELECT engine, pattern, CAST(coalesce(min(step) FILTER (WHERE rows > {LIMIT}), 0) AS INT) AS step FROM ({' UNION ALL '.join(_steps_sql(n, q, 'G1') for n in ('bfs', 'wedge') for q in ('q1', 'q2', 'q4'))}) GROUP BY engine, pattern")


def estimate_errors(q: str, g: str):
    """Estimate and actual rows of the last step of both strategies, their ratio and the larger of the ratio and its inverse; null where one is zero."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        pairs = []
        for name, model in (("bfs", "expansion"), ("wedge", "uniform")):
            est = estimates(q, g)(spark, d).filter(F.col("model") == model).agg(F.max_by("rows", "step").alias("estimate"))
            act = partials(name, q, g)(spark, d).agg(F.sum("rows").alias("actual"))
            pairs.append(est.crossJoin(act).select(F.lit(name).alias("engine"), "estimate", "actual"))
        both = reduce(DataFrame.unionByName, pairs)
        ratio, inverse = F.try_divide("estimate", "actual"), F.try_divide("actual", "estimate")
        return both.withColumns({"ratio": F.round(ratio, 4), "q_error": F.round(F.when(ratio.isNotNull() & inverse.isNotNull(), F.greatest(ratio, inverse)), 4)})

    return run


for _q, _g in (("q1", "G1"), ("q4", "G1"), ("q1", "G3"), ("q4", "G3")):
    _rows = [f"SELECT '{n}' AS engine, (SELECT arg_max(rows, step) FROM ({estimates_sql(_q, _g)}) WHERE model = '{m}') AS estimate, (SELECT CAST(sum(rows) AS BIGINT) FROM ({partials_sql(n, _q, _g)})) AS actual" for n, m in (("bfs", "expansion"), ("wedge", "uniform"))]
    add(f"estimate_error_{_q}_{_g}", estimate_errors(_q, _g), f"SELECT engine, estimate, actual, round(estimate / nullif(actual, 0), 4) AS ratio, CASE WHEN estimate > 0 AND actual > 0 THEN round(greatest(estimate / actual, actual / estimate), 4) END AS q_error FROM ({' UNION ALL '.join(_rows)})")
