"""What enumeration is used for: frequencies, motifs, kernels, evolution, clustering, communities."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators import engine
from .operators.order import Store, degrees, dense_ids, id_of, kept, store
from .plans.plan import prepare


def frequencies(st: Store, patterns: list[str]) -> DataFrame:
    """(pattern, n)"""
    return reduce(DataFrame.unionByName, (engine.count(prepare(p), st).select(F.lit(p).alias("pattern"), "n") for p in patterns))


def triangle_rows(st: Store) -> DataFrame:
    t = engine.triangles(st)
    return t.select(*(id_of(F.col(f"k{i}")).alias(x) for i, x in ((1, "a"), (2, "b"), (3, "c"))))


def support(st: Store, by: str = "vertex") -> DataFrame:
    """Triangles of each vertex (id, n), or of each edge that has some (u, v, n)."""
    t = triangle_rows(st)
    if by == "vertex":
        return t.select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    pairs = F.array(*(F.struct(F.least(x, y).alias("u"), F.greatest(x, y).alias("v")) for x, y in (("a", "b"), ("b", "c"), ("a", "c"))))
    return t.select(F.explode(pairs).alias("e")).select("e.*").groupBy("u", "v").agg(F.count(F.lit(1)).alias("n"))


def clustering_local(edges: DataFrame) -> DataFrame:
    """(id, deg, n, coefficient): triangles over pairs of neighbours; 0 for vertices with one neighbour."""
    d = degrees(edges)
    j = d.join(support(store(edges)), "id", "left").select("id", "deg", F.coalesce("n", F.lit(0)).cast("long").alias("n"))
    pairs = F.col("deg") * (F.col("deg") - 1) / 2
    return j.withColumn("coefficient", F.when(F.col("deg") > 1, F.round(F.col("n") / pairs, 6)).otherwise(F.lit(0.0)))


def clustering_global(edges: DataFrame) -> DataFrame:
    """One row: triangles, cherries, transitivity (three triangles a closed cherry), average of the local coefficients."""
    return clustering_local(edges).agg(
        engine.whole(F.sum("n"), 3).alias("triangles"), F.sum(engine.whole(F.col("deg") * (F.col("deg") - 1), 2)).alias("cherries"),
        F.round(F.sum("n") / F.sum(F.col("deg") * (F.col("deg") - 1) / 2), 6).alias("transitivity"), F.round(F.avg("coefficient"), 4).alias("average"),
    )


def _kept(df: DataFrame, folder: str | None, step: int) -> DataFrame:
    """Cut the lineage: in ``folder`` where one is given, else in the shared folder."""
    if folder is None:
        return kept(df, "step")
    path = f"{folder}/{step}"
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.parquet(path)


def truss(edges: DataFrame, k: int, folder: str | None = None, rounds: int = 100) -> DataFrame:
    """(u, v): the largest subgraph in which each edge lies in k - 2 triangles of it, by peeling."""
    if k <= 2:
        return edges
    cur, n = edges, None
    for step in range(rounds):
        nxt = support(store(cur, once=True), "edge").filter(F.col("n") >= k - 2).select("u", "v")
        if k == 3:
            return nxt  # an edge of a triangle keeps its triangle
        nxt = _kept(nxt, folder, step)
        now = nxt.count()
        if now == n:
            return nxt
        cur, n = nxt, now
    return cur


def label_propagation(edges: DataFrame, rounds: int = 3, folder: str | None = None) -> DataFrame:
    """(id, label): each vertex takes the label that most neighbours have, the smallest of equals."""
    arcs = edges.select(F.col("u").alias("id"), F.col("v").alias("o")).union(edges.select("v", "u"))
    labels = arcs.select("id", F.col("id").alias("label")).distinct()
    for step in range(rounds):
        votes = arcs.join(labels.toDF("o", "label"), "o").groupBy("id", "label").agg(F.count(F.lit(1)).alias("n"))
        labels = votes.groupBy("id").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("label"))
        if folder or step % 5 == 4:
            labels = _kept(labels, folder, step)
    return labels


def evolution(edges_with_period: DataFrame, pattern: str = "triangle") -> DataFrame:
    """(period, n) of a pattern in each period's graph; edges(period, u, v). One plan counts all periods.

    A vertex of a period gets a dense number of its own, whatever ids there are, and a match's period is that of any of its vertices.
    """
    ends = edges_with_period.select("period", F.explode(F.array("u", "v")).alias("id")).distinct()
    own = dense_ids(ends, ["period", "id"], "rank")
    apart = edges_with_period.join(own.toDF("period", "u", "ru"), ["period", "u"]).join(own.toDF("period", "v", "rv"), ["period", "v"]).select(F.col("ru").alias("u"), F.col("rv").alias("v"))
    st, plan = store(apart, once=True), prepare(pattern)
    n = engine.completions(plan, engine.core_matches(plan, st), st).select(id_of(F.col(f"k{plan.core[0]}")).alias("rank"), "n")
    return n.filter("n > 0").groupBy("rank").agg(F.sum("n").alias("n")).join(own, "rank").groupBy(F.col("period").cast("long").alias("period")).agg(F.sum("n").cast("long").alias("n"))


SMALL = {3: ("cherry", "triangle"), 4: ("path4", "star4", "square", "tailed", "chordal", "clique4")}


def graphlet_kernel(a: Store, b: Store, sizes: tuple[int, ...] = (3, 4)) -> DataFrame:
    """One row: cosine of the count vectors of two graphs."""
    names = [p for s in sizes for p in SMALL[s]]
    both = frequencies(a, names).withColumnRenamed("n", "x").join(frequencies(b, names).withColumnRenamed("n", "y"), "pattern")
    both = both.select(F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    return both.agg(F.round(F.sum(F.col("x") * F.col("y")) / F.sqrt(F.sum(F.col("x") * F.col("x")) * F.sum(F.col("y") * F.col("y"))), 6).alias("kernel"))


# fixed values: how often each 4-vertex pattern (second) lies in the induced one (first)
CONTAINED = {
    ("square", "path4"): 4, ("tailed", "path4"): 2, ("chordal", "path4"): 6, ("clique4", "path4"): 12,
    ("tailed", "star4"): 1, ("chordal", "star4"): 2, ("clique4", "star4"): 4,
    ("chordal", "square"): 1, ("clique4", "square"): 3,
    ("chordal", "tailed"): 4, ("clique4", "tailed"): 12,
    ("clique4", "chordal"): 6,
}


def induced4(counts: DataFrame) -> DataFrame:
    """(pattern, n) of induced 4-vertex subgraphs from those of all subgraphs, densest first."""
    names = list(reversed(SMALL[4]))
    wide = counts.groupBy().pivot("pattern", list(SMALL[4])).agg(F.first("n"))
    done: dict = {}
    for p in sorted(names, key=lambda x: -{"path4": 3, "star4": 3, "square": 4, "tailed": 4, "chordal": 5, "clique4": 6}[x]):
        done[p] = reduce(lambda acc, q: acc - CONTAINED.get((q, p), 0) * done[q], list(done), F.coalesce(F.col(p), F.lit(0)))
    return wide.select(F.explode(F.array(*(F.struct(F.lit(p).alias("pattern"), e.cast("long").alias("n")) for p, e in done.items()))).alias("r")).select("r.*")


def rewire(edges: DataFrame, seed: int, rounds: int = 3) -> DataFrame:
    """Degree-preserving random swaps: edges are paired at random, and a pair swaps ends where no loop or repeated edge arises."""
    from pyspark.sql import Window

    cur = edges
    for r in range(rounds):
        h = F.xxhash64("u", "v", F.lit(seed), F.lit(r))
        deal = cur.withColumns({"b": F.pmod(h, F.lit(64)), "h": h})
        seq = deal.withColumn("i", F.row_number().over(Window.partitionBy("b").orderBy("h", "u", "v")))
        pair = kept(seq.withColumn("pair", F.floor((F.col("i") + 1) / 2)), "pairs")
        duo = pair.groupBy("b", "pair").agg(F.sort_array(F.collect_list(F.struct("i", "u", "v"))).alias("e"))
        a, c = F.col("e")[0], F.col("e")[1]
        two = F.size("e") == 2
        new = duo.filter(two).select("b", "pair", F.least(a.u, c.v).alias("u1"), F.greatest(a.u, c.v).alias("v1"), F.least(c.u, a.v).alias("u2"), F.greatest(c.u, a.v).alias("v2")).filter("u1 != v1 and u2 != v2")
        flat = new.select("b", "pair", F.explode(F.array(F.struct(F.col("u1").alias("u"), F.col("v1").alias("v")), F.struct(F.col("u2").alias("u"), F.col("v2").alias("v")))).alias("e")).select("b", "pair", "e.u", "e.v")
        bad = flat.join(cur.select("u", "v"), ["u", "v"]).select("b", "pair").union(flat.join(flat.groupBy("u", "v").count().filter("count > 1"), ["u", "v"]).select("b", "pair")).distinct()
        good = kept(flat.join(bad, ["b", "pair"], "left_anti"), "swaps")
        swapped = good.select("b", "pair").distinct()
        cur = kept(pair.join(swapped, ["b", "pair"], "left_anti").select("u", "v").union(good.select("u", "v")), "rewired")
    return cur


def motif_scores(edges: DataFrame, patterns: list[str], samples: int = 4, seed: int = 7) -> DataFrame:
    """(pattern, n, mean, deviation, z) against rewired graphs of equal degrees."""
    real = frequencies(store(edges, once=True), patterns)
    rand = reduce(DataFrame.unionByName, (frequencies(store(rewire(edges, seed + i), once=True), patterns) for i in range(samples)))
    stats = rand.groupBy("pattern").agg(F.avg("n").alias("mean"), F.stddev_samp("n").alias("deviation"))
    return real.join(stats, "pattern").withColumn("z", F.when(F.col("deviation") > 0, (F.col("n") - F.col("mean")) / F.col("deviation")))
