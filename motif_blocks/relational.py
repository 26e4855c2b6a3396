"""The relational surface around the methods: one query for each operator, with its SQL oracle."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracle
from .functions import udfs
from .operators import blocks, engine, order, twins
from .operators.order import Store, id_of, store
from .plans.pattern import parse
from .plans.plan import prepare
from .plans.symmetry import precedences
from .session import scratch, table
from .sources import graphs, sessions
from .sources.graphs import SQL

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
G1 = lambda s, d: graphs.edges(s, d, "G1")
ARCS = oracle.ranked_arcs("G1")
E1 = f"WITH e AS ({SQL['G1']}), a AS (SELECT u AS s, v AS d FROM e UNION ALL SELECT v, u FROM e), g AS (SELECT s AS id, count(*) AS deg FROM a GROUP BY s)"


def query(sql: str | None = None, key: str | None = None):
    def keep(fn):
        name = key or fn.__name__
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return keep


def degs(s, d) -> DataFrame:
    return order.degrees(G1(s, d))


def arcs(s, d, g: str = "G1") -> DataFrame:
    return order.arcs_of(graphs.edges(s, d, g))


# sources and sinks


@query(SQL["G1"])
def scan_edges(s, d):
    return G1(s, d)


@query(f"{ARCS}, n AS (SELECT s AS vid, count(*) AS c FROM x GROUP BY s), b AS (SELECT vid, c, (sum(c + 1) OVER (ORDER BY vid) - c - 1) // 128 AS block FROM n) SELECT CAST(block AS BIGINT) AS block, count(*) AS records, CAST(sum(c) AS BIGINT) AS entries FROM b GROUP BY block")
def scan_blocks(s, d):
    e = G1(s, d)
    packed = blocks.pack(blocks.split_long(blocks.adjacency(order.relabel(e, order.rank_vertices(e))), 1 << 20), 128)
    blocks.write(packed, path := scratch(s, "blocks"))
    return s.read.parquet(path).groupBy("block").agg(F.count(F.lit(1)).alias("records"), F.sum(F.size("nbrs")).alias("entries"))


@query(f"{E1} SELECT s, d FROM a")
def roundtrip_blocks(s, d):
    blocks.adjacency(G1(s, d)).write.parquet(path := scratch(s, "adjacency"))
    return s.read.parquet(path).select(F.col("vid").alias("s"), F.explode("nbrs").alias("d"))


@query(SQL["G1"])
def roundtrip_csv(s, d):
    G1(s, d).write.option("header", True).csv(path := scratch(s, "csv"))
    return s.read.schema("u long, v long").option("header", True).csv(path)


@query(SQL["G1"])
def roundtrip_json(s, d):
    G1(s, d).write.json(path := scratch(s, "json"))
    return s.read.schema("u long, v long").json(path)


@query(SQL["G1"])
def roundtrip_orc(s, d):
    G1(s, d).write.orc(path := scratch(s, "orc"))
    return s.read.orc(path)


@query("SELECT DISTINCT least(user_id, event_id % 100) AS u, greatest(user_id, event_id % 100) AS v FROM events WHERE user_id <> event_id % 100")
def canonical_edges(s, d):
    return graphs.canonical(table(s, d, "events").select("user_id", (F.col("event_id") % 100).alias("o")), "user_id", "o")


# filters and joins


@query("SELECT o_orderkey, o_custkey FROM orders WHERE year(o_orderdate) = 1998")
def filter_year(s, d):
    return graphs.orders_of(s, d).select("o_orderkey", "o_custkey")


@query(f"{E1} SELECT id, deg FROM g WHERE deg BETWEEN 5 AND 15")
def filter_degree(s, d):
    return degs(s, d).filter(F.col("deg").between(5, 15))


@query("SELECT CAST(year(o_orderdate) AS INT) AS year, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_inner(s, d):
    o = table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.year("o_orderdate").alias("year"))
    return table(s, d, "lineitem").select("l_orderkey").join(o, "l_orderkey").groupBy("year").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT r_name, n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_bcast(s, d):
    n, r = table(s, d, "nation"), table(s, d, "region")  # fixed tables of the world: 25 and 5 rows at any scale
    j = table(s, d, "supplier").join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


def _wedges(s, d, hint):
    up = store(G1(s, d)).up
    return up.toDF("a", "b").join(up.toDF("a", "c").hint(hint), "a").filter("b < c").agg(F.count(F.lit(1)).alias("n"))


_wedge_sql = f"{ARCS} SELECT count(*) AS n FROM x p JOIN x q ON p.s = q.s AND p.s < p.d AND q.s < q.d AND p.d < q.d"
query(_wedge_sql, "join_smj")(lambda s, d: _wedges(s, d, "merge"))
query(_wedge_sql, "join_shj")(lambda s, d: _wedges(s, d, "shuffle_hash"))


@query("SELECT a.s_nationkey AS nation, count(*) AS n FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey GROUP BY 1")
def join_theta(s, d):
    v = table(s, d, "supplier").select("s_nationkey", "s_suppkey")
    j = v.alias("a").join(v.alias("b"), (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_suppkey") < F.col("b.s_suppkey")))
    return j.groupBy(F.col("a.s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("n"))


@query(f"{E1} SELECT p_partkey AS id, coalesce(deg, 0) AS deg FROM part LEFT JOIN g ON id = p_partkey")
def join_left(s, d):
    return table(s, d, "part").select(F.col("p_partkey").alias("id")).join(degs(s, d), "id", "left").select("id", F.coalesce("deg", F.lit(0)).alias("deg"))


@query(f"{E1}, e2 AS ({SQL['G1s']}), g2 AS (SELECT id, count(*) AS deg2 FROM (SELECT u AS id FROM e2 UNION ALL SELECT v FROM e2) GROUP BY id) SELECT coalesce(g.id, g2.id) AS id, deg, deg2 FROM g FULL JOIN g2 ON g.id = g2.id")
def join_full(s, d):
    return degs(s, d).join(order.degrees(graphs.edges(s, d, "G1s")).withColumnRenamed("deg", "deg2"), "id", "full")


_sq = parse("square")
_sq_from, _sq_at = oracle.joined(_sq.edges, precedences(_sq))


@query(f"{oracle.ranked_arcs('G2')}, m AS (SELECT {', '.join(f'{c} AS k{v}' for v, c in _sq_at.items())}{_sq_from}) SELECT c_custkey FROM customer WHERE 2 * c_custkey IN (SELECT id FROM r WHERE rk IN (SELECT k1 FROM m UNION SELECT k2 FROM m UNION SELECT k3 FROM m UNION SELECT k4 FROM m))")
def join_semi(s, d):
    m = engine.match(prepare("square"), store(graphs.edges(s, d, "G2")))
    on = m.select(F.explode(F.array("u1", "u2", "u3", "u4")).alias("id"))
    return table(s, d, "customer").select("c_custkey", (2 * F.col("c_custkey")).alias("id")).join(on, "id", "left_semi").select("c_custkey")


_tri = oracle.joined(parse("triangle").edges, {(1, 2), (1, 3), (2, 3)})
TRI = f"tri AS (SELECT {_tri[1][1]} AS a, {_tri[1][2]} AS b, {_tri[1][3]} AS c{_tri[0]}), tv AS (SELECT a AS v FROM tri UNION ALL SELECT b FROM tri UNION ALL SELECT c FROM tri)"


def triangle_vertices(s, d) -> DataFrame:
    return engine.triangles(store(G1(s, d))).select(F.explode(F.array("k1", "k2", "k3")).alias("k")).select(id_of(F.col("k")).alias("id"))


@query(f"{ARCS}, {TRI} SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT id FROM r JOIN tv ON rk = v)")
def join_anti(s, d):
    return table(s, d, "part").select("p_partkey").join(triangle_vertices(s, d), F.col("p_partkey") == F.col("id"), "left_anti")


@query(f"{oracle.ranked_arcs('G6')} SELECT count(*) AS n FROM r p JOIN r q ON p.rk < q.rk")
def join_cross(s, d):
    v = store(graphs.edges(s, d, "G6")).vertices
    return v.toDF("a").crossJoin(v.toDF("b")).filter("a < b").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id < b.user_id AND a.event_type = 'purchase' AND b.event_type = 'purchase' AND abs(epoch(a.ts) - epoch(b.ts)) <= 60")
def join_range(s, d):
    """A band join: each row goes to its bucket, and one side also to the two next to it."""
    ev = table(s, d, "events").filter("event_type = 'purchase'").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    w = 60_000_000
    left = ev.toDF("e1", "x", "t1").withColumn("k", F.floor(F.col("t1") / w))
    right = ev.toDF("e2", "y", "t2").withColumn("k", F.explode(F.array(*(F.floor(F.col("t2") / w) + i for i in (-1, 0, 1)))))
    return left.join(right, "k").filter((F.col("x") < F.col("y")) & (F.abs(F.col("t1") - F.col("t2")) <= w)).select("e1", "e2")


@query("SELECT e.event_id, (SELECT max(p.event_id) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts = (SELECT max(q.ts) FROM events q WHERE q.user_id = e.user_id AND q.event_type = 'purchase' AND (q.ts < e.ts OR (q.ts = e.ts AND q.event_id < e.event_id))) AND (p.ts < e.ts OR p.event_id < e.event_id)) AS purchase FROM events e WHERE e.event_type = 'view'")
def join_asof(s, d):
    """The last purchase of the user before each view: one sort of both together instead of a join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return table(s, d, "events").filter("event_type in ('purchase', 'view')").withColumn("purchase", last).filter("event_type = 'view'").select("event_id", "purchase")


@query(f"{E1} SELECT s, d FROM (SELECT s, d, row_number() OVER (PARTITION BY s ORDER BY deg DESC, d) AS k FROM a JOIN g ON g.id = a.d) WHERE k <= 3")
def join_lateral(s, d):
    """Top three neighbours by degree: a rank with a limit, which Spark applies to each group before the shuffle too."""
    near = arcs(s, d).join(degs(s, d).withColumnRenamed("id", "d"), "d")
    place = F.row_number().over(Window.partitionBy("s").orderBy(F.col("deg").desc(), "d"))
    return near.withColumn("place", place).filter("place <= 3").select("s", "d")


@query(SQL["G1"], "roundtrip_text")
def roundtrip_text(s, d):
    """Edges as lines of text, written and read back."""
    path = scratch(s, "text")
    G1(s, d).select(F.concat_ws(" ", "u", "v")).write.text(path)
    pair = F.split("value", " ")
    return s.read.text(path).select(pair[0].cast("long").alias("u"), pair[1].cast("long").alias("v"))


@query(f"{ARCS} SELECT s, count(*) AS n FROM x GROUP BY s")
def roundtrip_bucketed(s, d):
    """Arcs in a bucketed table, which a grouping by the bucket column reads without a shuffle."""
    name = "arcs_" + scratch(s, "t").rsplit("-", 1)[1]
    order.arcs_of(order.relabel(G1(s, d), order.rank_vertices(G1(s, d)))).write.bucketBy(8, "s").sortBy("s").saveAsTable(name)
    return s.table(name).groupBy("s").agg(F.count(F.lit(1)).alias("n"))


@query(SQL["G1"])
def scan_python_source(s, d):
    """A Python data source over stored edges."""
    s.dataSource.register(udfs.EdgeSource)
    G1(s, d).write.parquet(path := scratch(s, "edges"))
    return s.read.format("stored_edges").load(path)


@query(f"{E1} SELECT CAST(sum(deg * (deg - 1) // 2) AS BIGINT) AS cherries FROM g")
def sql_defined_function(s, d):
    """A function defined in SQL: the pairs that a vertex of some degree is the middle of."""
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION pairs_around(deg BIGINT) RETURNS BIGINT RETURN deg * (deg - 1) DIV 2")
    degs(s, d).createOrReplaceTempView("degrees_g1")
    return s.sql("SELECT sum(pairs_around(deg)) AS cherries FROM degrees_g1")


@query("SELECT l_returnflag, CAST(min(l_partkey) * 2 AS BIGINT) AS lo, CAST(max(l_partkey) * 2 AS BIGINT) AS hi FROM lineitem GROUP BY 1")
def map_transform_values(s, d):
    """Structs by name, maps of them and their values changed in place."""
    ends = table(s, d, "lineitem").groupBy("l_returnflag").agg(F.min("l_partkey").alias("a"), F.max("l_partkey").alias("b"))
    named = ends.select("l_returnflag", F.named_struct(F.lit("lo"), "a", F.lit("hi"), "b").alias("e"))
    doubled = F.transform_values(F.map_from_arrays(F.array(F.lit("lo"), F.lit("hi")), F.array("e.lo", "e.hi")), lambda _, v: v * 2)
    return named.select("l_returnflag", doubled.alias("m")).select("l_returnflag", F.element_at("m", "lo").alias("lo"), F.element_at("m", "hi").alias("hi"))


@query("SELECT l_returnflag, true AS close FROM lineitem GROUP BY 1")
def sample_by_flag(s, d):
    """A stratified sample with a seed; its share of each stratum is near what was asked."""
    li = table(s, d, "lineitem").select("l_returnflag")
    flags = [r[0] for r in li.distinct().collect()]  # three values
    part = li.sampleBy("l_returnflag", {f: 0.5 for f in flags}, seed=5).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("k"))
    return part.join(li.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n")), "l_returnflag").select("l_returnflag", (F.abs(F.col("k") / F.col("n") - 0.5) < 0.1).alias("close"))


# aggregates


@query("SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, count(*) AS n FROM lineitem GROUP BY ALL")
def agg_sum_part(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.count(F.lit(1)).alias("n"))


@query(f"{E1} SELECT deg, count(*) AS n FROM g GROUP BY deg")
def degree_hist(s, d):
    return degs(s, d).groupBy("deg").agg(F.count(F.lit(1)).alias("n"))


@query(f"{E1} SELECT CAST(sum(deg) AS BIGINT) AS s1, CAST(sum(deg * deg) AS BIGINT) AS s2, CAST(sum(deg * deg * deg) AS BIGINT) AS s3 FROM g")
def degree_moments(s, d):
    return degs(s, d).agg(F.sum("deg").alias("s1"), F.sum(F.expr("deg * deg")).alias("s2"), F.sum(F.expr("deg * deg * deg")).alias("s3"))


@query("SELECT o_custkey, count(DISTINCT l_partkey) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def agg_distinct(s, d):
    j = table(s, d, "lineitem").select("l_orderkey", "l_partkey").join(table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    return j.groupBy("o_custkey").agg(F.count_distinct("l_partkey").alias("n"))


@query("SELECT true AS close, count(DISTINCT l_partkey) AS n FROM lineitem")
def agg_approx_distinct(s, d):
    return table(s, d, "lineitem").agg(F.count_distinct("l_partkey").alias("n"), (F.abs(F.approx_count_distinct("l_partkey", 0.01) / F.count_distinct("l_partkey") - 1) <= 0.05).alias("close"))


@query(f"{E1} SELECT quantile_cont(deg, 0.5) AS p50, quantile_cont(deg, 0.9) AS p90, CAST(max(deg) AS BIGINT) AS top FROM g")
def agg_percentiles(s, d):
    return degs(s, d).agg(F.percentile("deg", 0.5).alias("p50"), F.percentile("deg", 0.9).alias("p90"), F.max("deg").alias("top"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS bought, count(*) FILTER (WHERE value > 50) AS large FROM events GROUP BY user_id")
def agg_cond(s, d):
    return table(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "purchase").alias("bought"), F.count_if(F.col("value") > 50).alias("large"))


def _segments(s, d):
    return table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))


_seg = "FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY"


@query(f"SELECT c_mktsegment, o_orderpriority, CAST(grouping(c_mktsegment) * 2 + grouping(o_orderpriority) AS BIGINT) AS gid, count(*) AS n {_seg} CUBE (c_mktsegment, o_orderpriority)")
def agg_cube_deg(s, d):
    return _segments(s, d).cube("c_mktsegment", "o_orderpriority").agg(F.grouping_id().cast("long").alias("gid"), F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(year(o_orderdate) AS INT) AS y, o_orderstatus, count(*) AS n FROM orders GROUP BY ROLLUP (1, o_orderstatus)")
def agg_rollup_year(s, d):
    return table(s, d, "orders").withColumn("y", F.year("o_orderdate")).rollup("y", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT c_mktsegment, o_orderpriority, count(*) AS n {_seg} GROUPING SETS ((c_mktsegment), (o_orderpriority), ())")
def agg_gsets(s, d):
    return _segments(s, d).groupingSets([["c_mktsegment"], ["o_orderpriority"], []], "c_mktsegment", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


KINDS = ["click", "login", "logout", "purchase", "view"]


def _pivot(s, d):
    day = table(s, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd"))
    return day.groupBy("day").pivot("event_type", KINDS).agg(F.count(F.lit(1))).select("day", *(F.coalesce(k, F.lit(0)).alias(k) for k in KINDS))


query("SELECT strftime(ts, '%Y-%m-%d') AS day, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS {k}" for k in KINDS) + " FROM events GROUP BY 1", "agg_pivot")(_pivot)
query("SELECT strftime(ts, '%Y-%m-%d') AS day, k AS kind, count(*) FILTER (WHERE event_type = k) AS n FROM events CROSS JOIN (SELECT unnest(" + str(KINDS) + ") AS k) GROUP BY 1, 2", "agg_unpivot")(lambda s, d: _pivot(s, d).unpivot("day", KINDS, "kind", "n"))

# windows, sorts, sets


@query(f"{ARCS} SELECT id, deg, rk FROM r")
def win_rank_degree(s, d):
    return order.rank_vertices(G1(s, d)).select("id", "deg", F.col("rank").alias("rk"))


@query(f"{E1} SELECT id, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(10) OVER (ORDER BY deg, id) AS nt, round(percent_rank() OVER w, 6) AS pr FROM g WINDOW w AS (ORDER BY deg)")
def win_dense(s, d):
    """Ranks in two passes: windows go over the distinct degrees only, and places come from a range partitioning."""
    ranks = order.rank_vertices(G1(s, d))
    w = Window.orderBy("deg").rowsBetween(Window.unboundedPreceding, -1)
    hist = ranks.groupBy("deg").agg(F.count(F.lit(1)).alias("c")).withColumns({"r": F.coalesce(F.sum("c").over(w), F.lit(0)) + 1, "dr": F.row_number().over(Window.orderBy("deg")).cast("long"), "n": F.sum("c").over(Window.partitionBy())})
    own, more = F.floor(F.col("n") / 10), F.col("n") % 10  # the first n % 10 tiles have one more
    wide = more * (own + 1)
    tile = F.when(F.col("rank") <= wide, F.floor((F.col("rank") - 1) / (own + 1))).otherwise(more + F.floor((F.col("rank") - 1 - wide) / F.greatest(own, F.lit(1)))) + 1
    share = F.when(F.col("n") > 1, (F.col("r") - 1) / (F.col("n") - 1)).otherwise(0.0)
    return ranks.join(hist, "deg").select("id", "r", "dr", tile.cast("long").alias("nt"), F.round(share, 6).alias("pr"))


@query(f"{ARCS} SELECT rk, CAST(sum(16 + 8 * deg) OVER (ORDER BY rk) AS BIGINT) AS upto, CAST((sum(16 + 8 * deg) OVER (ORDER BY rk) - 16 - 8 * deg) // 4096 AS BIGINT) AS block FROM r")
def win_prefix_bytes(s, d):
    r = order.rank_vertices(G1(s, d)).withColumnsRenamed({"rank": "vid"}).select("vid", (16 + 8 * F.col("deg")).alias("w"), F.floor(F.col("vid") / 65536).alias("range"))
    ahead = r.groupBy("range").agg(F.sum("w").alias("rw")).withColumn("before", F.coalesce(F.sum("rw").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    upto = F.col("before") + F.sum("w").over(Window.partitionBy("range").orderBy("vid"))
    return r.join(ahead, "range").withColumn("upto", upto).select(F.col("vid").alias("rk"), "upto", F.floor((F.col("upto") - F.col("w")) / 4096).cast("long").alias("block"))


@query(f"{ARCS}, b AS (SELECT DISTINCT (rk - 1) // 16 AS block FROM r) SELECT block, CAST(greatest(1, ceil(sum(CASE WHEN block % 3 = 0 THEN 0 ELSE 1 END) OVER (ORDER BY block) / 4.0)) AS BIGINT) AS slice FROM b")
def win_slice_cut(s, d):
    from .operators.slices import cut_rows

    b = order.rank_vertices(G1(s, d)).select(blocks.by_count(None, 16).alias("block")).distinct().withColumn("resident", F.col("block") % 3 == 0)
    return cut_rows(b, 4).select("block", "slice")


@query("SELECT CAST(0 AS BIGINT) AS n")
def win_lag_block(s, d):
    e = G1(s, d)
    packed = blocks.pack(blocks.split_long(blocks.adjacency(order.relabel(e, order.rank_vertices(e))), 16), 256)
    return blocks.check_monotone(packed).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW), 4) AS week FROM events")
def win_range_frame(s, d):
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-7 * 86_400_000_000, 0)
    return table(s, d, "events").withColumn("us", at).select("event_id", F.round(F.sum("value").over(w), 4).alias("week"))


_top = f"{ARCS}, {TRI}, n AS (SELECT r.id, count(*) AS n FROM tv JOIN r ON rk = v GROUP BY r.id)"


@query(f"{_top} SELECT p_brand, id, n FROM (SELECT p_brand, id, n, row_number() OVER (PARTITION BY p_brand ORDER BY n DESC, id) AS k FROM n JOIN part ON p_partkey = id) WHERE k <= 3")
def win_top_triangles(s, d):
    n = triangle_vertices(s, d).groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    j = table(s, d, "part").select("p_brand", F.col("p_partkey").alias("id")).join(n, "id")
    return j.withColumn("k", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("n"), "id"))).filter("k <= 3").select("p_brand", "id", "n")


@query(f"{E1} SELECT id, deg FROM g ORDER BY deg DESC, id LIMIT 10")
def topk_degree(s, d):
    return degs(s, d).orderBy(F.desc("deg"), "id").limit(10)


@query(f"{_top} SELECT id, n FROM n ORDER BY n DESC, id LIMIT 10")
def topk_triangles(s, d):
    return triangle_vertices(s, d).groupBy("id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "id").limit(10)


@query(f"{ARCS} SELECT rk AS at, id FROM r")
def sort_all(s, d):
    return order.dense_ids(degs(s, d), ["deg", "id"], "at").select("at", "id")


_house = prepare("house")


@query(f"{oracle.ranked_arcs('G6')} SELECT count(*) AS n FROM ({' UNION ALL '.join('SELECT 1' + oracle.joined([(q[i - 1], q[j - 1]) for i, j in c.topology], {(q[i], q[j]) for i in range(3) for j in range(i + 1, 3)})[0] for c in _house.classes for q in c.sequences)})")
def set_union_classes(s, d):
    return engine.core_matches(_house, store(graphs.edges(s, d, "G6"))).agg(F.count(F.lit(1)).alias("n"))


def _two(s, d):
    from .baselines.joins import wedge_join

    st = store(graphs.edges(s, d, "G6"))
    return engine.match(prepare("square"), st), wedge_join(parse("square"), st)


@query(oracle.match_sql("square", "G6"))
def set_intersect_engines(s, d):
    a, b = _two(s, d)
    return a.intersect(b)


@query("SELECT CAST(NULL AS BIGINT) AS u1, CAST(NULL AS BIGINT) AS u2, CAST(NULL AS BIGINT) AS u3, CAST(NULL AS BIGINT) AS u4 WHERE false")
def set_except_engines(s, d):
    """Pages with equal targets are compared as one, and the matches that a differing row stands for are listed."""
    from .baselines.joins import wedge_join

    rows, group, member = graphs.SHARED["G6"]
    if (st := twins.store(rows(s, d), group, member)) is not None:
        plan = prepare("square")
        a, b = twins.counted(engine.keyed(plan, st), plan.pattern), wedge_join(plan.pattern, st)
        return twins.listed(a.exceptAll(b).union(b.exceptAll(a)), plan.pattern, st)
    a, b = _two(s, d)
    return a.exceptAll(b).union(b.exceptAll(a))


# arrays and maps


def _lists(s, d, g="G1"):
    return blocks.adjacency(graphs.edges(s, d, g)).select("vid", "nbrs")


def _met(s, d):
    n = _lists(s, d)
    return G1(s, d).join(n.toDF("u", "x"), "u").join(n.toDF("v", "y"), "v")


_common = f"{E1} SELECT e.u, e.v, count(q.d) AS n FROM e LEFT JOIN (a p JOIN a q ON p.d = q.d) ON p.s = e.u AND q.s = e.v GROUP BY 1, 2"


@query(_common)
def array_meet(s, d):
    return _met(s, d).select("u", "v", F.size(F.array_intersect("x", "y")).cast("long").alias("n"))


@query(f"{ARCS}, {TRI} SELECT count(*) AS triangles, CAST(coalesce(sum(n), 0) AS BIGINT) AS met FROM (SELECT a, b, c, (SELECT count(*) FROM x p JOIN x q ON p.d = q.d JOIN x z ON z.d = p.d WHERE p.s = a AND q.s = b AND z.s = c) AS n FROM tri)")
def array_meet3(s, d):
    st = store(G1(s, d))
    t = engine.triangles(st)
    for i in (1, 2, 3):
        t = t.join(st.lists.toDF(f"k{i}", f"l{i}"), f"k{i}")
    return t.agg(F.count(F.lit(1)).alias("triangles"), F.coalesce(F.sum(F.size(F.array_intersect(F.array_intersect("l1", "l2"), "l3"))), F.lit(0)).cast("long").alias("met"))


@query(f"{E1} SELECT s AS vid, d FROM a")
def array_hang(s, d):
    return _lists(s, d).select("vid", F.explode("nbrs").alias("d"))


@query(f"{E1}, n AS (SELECT s, (row_number() OVER (PARTITION BY s ORDER BY d) - 1) // 8 AS piece FROM a) SELECT s AS vid, CAST(piece AS BIGINT) AS piece, count(*) AS n FROM n GROUP BY 1, 2")
def array_pieces(s, d):
    return blocks.split_long(blocks.adjacency(G1(s, d)), 8).select("vid", F.col("piece").cast("long").alias("piece"), F.size("nbrs").cast("long").alias("n"))


@query(f"{E1} SELECT s AS vid, count(*) FILTER (WHERE d > s) AS n FROM a GROUP BY s")
def array_filter_rank(s, d):
    return _lists(s, d).select("vid", F.size(F.filter("nbrs", lambda x: x > F.col("vid"))).cast("long").alias("n"))


@query(f"{E1} SELECT s AS vid, CAST(sum(d) AS BIGINT) AS total, max(d) AS top FROM a GROUP BY s")
def array_fold(s, d):
    return _lists(s, d).select("vid", F.aggregate("nbrs", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.array_max("nbrs").alias("top"))


@query(f"{E1} SELECT s AS vid, d, deg FROM a JOIN g ON g.id = a.d")
def array_zip(s, d):
    rows = arcs(s, d).join(degs(s, d).withColumnRenamed("id", "d"), "d").groupBy("s").agg(F.sort_array(F.collect_list(F.struct("d", "deg"))).alias("t"))
    zipped = rows.select(F.col("s").alias("vid"), F.explode(F.arrays_zip("t.d", "t.deg")).alias("z"))
    return zipped.select("vid", "z.d", "z.deg")


@query(f"{E1} SELECT a.s AS u, b.s AS v, count(*) AS n, round(count(*) / (p.deg + q.deg - count(*)), 6) AS jaccard FROM a JOIN a b ON a.d = b.d AND a.s < b.s JOIN g p ON p.id = a.s JOIN g q ON q.id = b.s GROUP BY a.s, b.s, p.deg, q.deg HAVING count(*) >= 5")
def common_neighbours(s, d):
    a, g = arcs(s, d), degs(s, d)
    n = a.toDF("u", "c").join(a.toDF("v", "c"), "c").filter("u < v").groupBy("u", "v").agg(F.count(F.lit(1)).alias("n")).filter("n >= 5")
    return n.join(g.toDF("u", "p"), "u").join(g.toDF("v", "q"), "v").select("u", "v", "n", F.round(F.col("n") / (F.col("p") + F.col("q") - F.col("n")), 6).alias("jaccard"))


@query(oracle.match_sql("chordal", "G6"))
def match_as_map(s, d):
    m = engine.match(prepare("chordal"), store(graphs.edges(s, d, "G6")))
    as_map = m.select(F.map_from_arrays(F.array(*map(F.lit, (1, 2, 3, 4))), F.array("u1", "u2", "u3", "u4")).alias("m"))
    return as_map.select(*(F.element_at("m", F.lit(i)).alias(f"u{i}") for i in (1, 2, 3, 4)))


# text, dates, nested data


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def event_json_k(s, d):
    return table(s, d, "events").select(F.from_json("props", "k long").alias("p")).groupBy(F.col("p.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query(sessions.with_sessions("house", """('{"name":"house","core":[1,2,3],"order":[1,2,3]}')""", "plan"))
def plan_json(s, d):
    """The plan of the sessions that are houses."""

    def row(name):
        p = prepare(name, order=(1, 2, 3))
        return p.pattern.name, list(p.core), list(p.order)

    plans = sessions.planned(sessions.shapes(s, d), "house", row, "name string, core array<long>, order array<long>")
    return plans.select(F.to_json(F.struct("name", "core", "order")).alias("plan"), "sessions")


_hrefs = """(SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages)"""


@query(f"SELECT target, count(*) AS n FROM {_hrefs} h GROUP BY target")
def href_targets(s, d):
    return graphs.hrefs(s, d).groupBy("target").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def url_hosts(s, d):
    return table(s, d, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT h, count(*) AS docs FROM (SELECT DISTINCT doc_id, md5(trim(l)) AS h FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(trim(l)) >= 40) GROUP BY h HAVING count(*) > 1")
def doc_line_copies(s, d):
    lines = table(s, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("l")).select("doc_id", F.trim("l").alias("l")).filter(F.length("l") >= 40)
    return lines.select("doc_id", F.md5("l").alias("h")).distinct().groupBy("h").agg(F.count(F.lit(1)).alias("docs")).filter("docs > 1")


_words = "regexp_extract_all(lower(coalesce(text, '')), '[a-z]+')"


@query(f"WITH w AS (SELECT doc_id, lang, {_words} AS w FROM documents), t AS (SELECT lang, len(list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' ')))) AS c FROM w) SELECT lang, count(*) AS docs, CAST(sum(c) AS BIGINT) AS shingles, CAST(max(c) AS BIGINT) AS most FROM t GROUP BY lang")
def doc_shingles(s, d):
    """Distinct shingles of three words of each document, by language."""
    words = table(s, d, "documents").select("lang", F.regexp_extract_all(F.lower(F.coalesce("text", F.lit(""))), F.lit("[a-z]+"), F.lit(0)).alias("w"))
    shingles = F.when(F.size("w") > 2, F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.array_join(F.slice("w", i, F.lit(3)), " "))).otherwise(F.array().cast("array<string>"))
    return words.select("lang", F.size(F.array_distinct(shingles)).cast("long").alias("c")).groupBy("lang").agg(F.count(F.lit(1)).alias("docs"), F.sum("c").alias("shingles"), F.max("c").alias("most"))


@query("SELECT quality, toxic, count(*) AS n, round(avg(n_chars), 4) AS chars FROM labels JOIN documents USING (doc_id) GROUP BY 1, 2")
def doc_labels(s, d):
    return table(s, d, "labels").join(table(s, d, "documents").select("doc_id", "n_chars"), "doc_id").groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("n_chars"), 4).alias("chars"))


@query("SELECT role, next, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next FROM conversations) WHERE next IS NOT NULL GROUP BY 1, 2")
def turn_pairs(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(s, d, "conversations").select("role", F.lead("role").over(w).alias("next")).filter("next is not null").groupBy("role", "next").agg(F.count(F.lit(1)).alias("n"))


@query(SQL["G4"])
def cosine_pairs(s, d):
    return graphs.edges(s, d, "G4")


@query("SELECT CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1, 2")
def orders_by_year(s, d):
    return table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT CAST(floor(epoch(ts) / 60) AS BIGINT) AS minute, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def event_bucket(s, d):
    return table(s, d, "events").groupBy(F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 60_000_000).alias("minute")).agg(F.count_distinct("user_id").alias("users"))


@query(f"{E1} SELECT 20 * p AS percent, count(*) FILTER (WHERE u % 5 < p AND v % 5 < p) AS edges FROM e CROSS JOIN (SELECT unnest([1, 2, 3, 4, 5]) AS p) GROUP BY p")
def vertex_sample_p(s, d):
    e = G1(s, d).select(F.greatest(F.col("u") % 5, F.col("v") % 5).alias("m")).groupBy("m").agg(F.count(F.lit(1)).alias("c"))
    return e.agg(*(F.coalesce(F.sum(F.when(F.col("m") < p, F.col("c"))), F.lit(0)).alias(str(20 * p)) for p in range(1, 6))).unpivot([], [str(20 * p) for p in range(1, 6)], "percent", "edges").select(F.col("percent").cast("long").alias("percent"), "edges")


# SQL surface


def views(s: SparkSession, d: str, g: str = "G1") -> None:
    e = graphs.edges(s, d, g)
    e.createOrReplaceTempView("graph_edges")
    order.arcs_of(e).createOrReplaceTempView("graph_arcs")
    order.degrees(e).createOrReplaceTempView("graph_degrees")


@query(f"{E1} SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM a p JOIN a q ON p.d = q.s JOIN a z ON z.s = q.d AND z.d = p.s WHERE p.s = p_partkey)")
def sql_exists_triangle(s, d):
    views(s, d)
    table(s, d, "part").createOrReplaceTempView("part_rows")
    return s.sql("SELECT p_partkey FROM part_rows WHERE EXISTS (SELECT 1 FROM graph_arcs p JOIN graph_arcs q ON p.d = q.s JOIN graph_arcs z ON z.s = q.d AND z.d = p.s WHERE p.s = p_partkey)")


@query(oracle.count_sql("square", "G1"))
def sql_cte_square(s, d):
    views(s, d)
    return s.sql("WITH c AS (SELECT p.d AS x, q.d AS y, count(*) AS k FROM graph_arcs p JOIN graph_arcs q ON p.s = q.s AND p.d < q.d GROUP BY 1, 2) SELECT coalesce(sum(k * (k - 1) div 2) div 2, 0) AS n FROM c")


@query(f"{E1} SELECT id, deg FROM g WHERE deg > (SELECT avg(deg) FROM g)")
def sql_scalar_subquery(s, d):
    views(s, d)
    return s.sql("SELECT id, deg FROM graph_degrees WHERE deg > (SELECT avg(deg) FROM graph_degrees)")


# UDF surface


@query(_common)
def udf_intersect(s, d):
    return _met(s, d).select("u", "v", udfs.common_count("x", "y").alias("n"))


@query(f"{E1}, c AS ({_common.removeprefix(E1)}) SELECT c.u, c.v, round(n / (p.deg + q.deg - n), 6) AS jaccard FROM c JOIN g p ON p.id = c.u JOIN g q ON q.id = c.v")
def pudf_jaccard(s, d):
    return _met(s, d).select("u", "v", F.round(udfs.jaccard("x", "y"), 6).alias("jaccard"))


@query(f"{ARCS} SELECT (rk - 1) // 64 AS block, count(*) AS members FROM r GROUP BY 1")
def udaf_bitmap(s, d):
    """Which vertices of a block are candidates, as a bitmap: eight to a byte, and its cardinality."""
    r = order.rank_vertices(G1(s, d)).select(F.floor((F.col("rank") - 1) / 64).alias("block"), ((F.col("rank") - 1) % 64).alias("i"))
    return r.groupBy("block").agg(F.bitmap_count(F.bitmap_construct_agg("i")).alias("members"))


@query(sessions.with_sessions("chordal", "('edge', 1, 2), ('edge', 2, 3), ('edge', 3, 4), ('edge', 1, 4), ('edge', 1, 3), ('precedence', 1, 3), ('precedence', 2, 4)", "kind, a, b"))
def udtf_pattern_edges(s, d):
    """A table function over the pattern that sessions have."""
    s.udtf.register("match_pattern", udfs.PatternRows)
    found = sessions.planned(sessions.shapes(s, d), "chordal", lambda name: (name,), "spec string")
    return s.sql("SELECT kind, a, b, sessions FROM {found}, LATERAL match_pattern(spec) WHERE kind IN ('edge', 'precedence')", found=found)


@query(f"{oracle.ranked_arcs('G6')} SELECT count(*) AS n FROM x p JOIN x q ON p.d = q.s JOIN x z ON z.s = p.s AND z.d = q.d WHERE p.s < p.d AND q.s < q.d AND (p.s - 1) // 16 = (p.d - 1) // 16 AND (q.d - 1) // 16 = (p.s - 1) // 16")
def cogroup_resident(s, d):
    """Triangles within a slice, by any in-memory method: here one pair of Arrow tables for each slice."""
    e = graphs.edges(s, d, "G6")
    up = Store(order.relabel(e, order.rank_vertices(e)).toDF("s", "d")).up
    inside = up.filter(F.floor((F.col("s") - 1) / 16) == F.floor((F.col("d") - 1) / 16)).withColumn("slice", F.floor((F.col("s") - 1) / 16))
    return inside.groupBy("slice").cogroup(inside.toDF("s", "d", "part").groupBy("part")).applyInArrow(udfs.triangles_within, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
