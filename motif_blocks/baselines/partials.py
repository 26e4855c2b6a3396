"""How many rows the steps of a strategy make, on a graph of classes, without making them."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators import dense, engine
from ..operators.order import kept
from ..operators.twins import WIDE, Twins, before, closed, own_members, size_of
from ..plans import symmetry
from ..plans.pattern import Pattern
from ..plans.plan import prepare


def free_of_order(p: Pattern, prec) -> int | None:
    """In how many ways a match of ``p`` is laid so that ``prec`` holds, where that is the same for all orders of its vertices."""
    group, found = symmetry.automorphisms(p), set()
    for at in permutations(p.vertices):
        found.add(sum(all(at[g[a] - 1] < at[g[b] - 1] for a, b in prec) for g in group))
    return found.pop() if len(found) == 1 else None


def sides(store: Twins) -> DataFrame:
    """(up, down) of each vertex: its neighbours after and before it by degree, then id.

    Whole classes lie on one side unless they have the vertex's degree; only members of those are told apart by id.
    """
    arcs = store.arcs.filter("s != d").union(store.vertices.select("v", "v"))
    deg = arcs.groupBy("s").agg((F.sum(size_of(F.col("d"))) - 1).alias("deg"))
    both = arcs.join(deg, "s").join(deg.toDF("d", "other"), "d")
    apart = both.groupBy("s").agg(F.max("deg").alias("deg"), F.coalesce(F.sum(F.when(F.col("other") > F.col("deg"), size_of(F.col("d")))), F.lit(0)).alias("above"))
    own = store.members.join(store.classes, "rep").select(F.col("key"), "id")
    tied = both.filter("deg = other").select("s", "d")
    asks = tied.join(own.toDF("s", "id"), "s").withColumn("here", F.lit(True))
    there = tied.join(own.toDF("d", "id"), "d").select("d", "s", "id", F.lit(False).alias("here"))
    later = F.count_if(~F.col("here")).over(Window.partitionBy("s", "d").orderBy(F.col("id").desc()).rangeBetween(Window.unboundedPreceding, Window.currentRow))
    # a vertex meets itself in its own class only
    seen = asks.unionByName(there).withColumn("later", later).filter("here").groupBy("s", "id").agg((F.sum("later") - 1).alias("later"))
    return seen.join(apart, "s").select((F.col("above") + F.col("later")).alias("up"), (F.col("deg") - F.col("above") - F.col("later")).alias("down"))


def _two_leaves(centre: int, leaves: list[int], prec) -> Column | None:
    """Pairs of neighbours of a vertex for two leaves, as far as ``up`` and ``down`` tell them."""
    kind = ["up" if (centre, v) in prec else "down" if (v, centre) in prec else "any" for v in leaves]
    n = {"up": F.col("up"), "down": F.col("down"), "any": F.col("up") + F.col("down")}
    a, b = leaves
    if (a, b) in prec or (b, a) in prec:
        return engine.whole(n[kind[0]] * (n[kind[0]] - 1), 2).cast(WIDE) if kind[0] == kind[1] else None
    met = n[kind[0]] if kind[1] in (kind[0], "any") else n[kind[1]] if kind[0] == "any" else F.lit(0)
    return (n[kind[0]] * n[kind[1]] - met).cast(WIDE)


def _wide(a: str | Column, b: str | Column) -> Column:
    """A product that no long may hold."""
    return F.col(a).cast(WIDE) * F.col(b).cast(WIDE)


def tailed_rows(store: Twins) -> DataFrame:
    """(rows) of triangles 1 < 2 < 3 with a fourth vertex after 3 that is adjacent to 2, in the order of members by degree, then id.

    For 2 in class b and 3 in class c, the first vertex is one of the members before 2 that both have, the last one of those after 3 that b has. Where b and c differ in
    degree, sums over both classes are multiplied; where not, the members of b before each 3 are summed up in order.
    """
    arcs, own = closed(store), kept(own_members(store), "members")
    tied = kept(before(arcs, own), "before")
    last = Window.partitionBy("b").orderBy(F.col("deg").desc(), F.col("id").desc()).rowsBetween(Window.unboundedPreceding, -1)
    near = arcs.select(F.col("s").alias("b"), F.col("d").alias("c"), F.col("ds").alias("db"), F.col("dd").alias("deg"))
    after = kept(near.join(own.toDF("c", "id"), "c").withColumn("after", F.count(F.lit(1)).over(last)).filter("deg >= db"), "after")

    shared = arcs.select(F.col("d").alias("a"), F.col("s").alias("b"), F.col("dd").alias("da")).filter("dd <= ds").join(near.filter("deg >= db"), "b")
    shared = shared.join(arcs.select(F.col("s").alias("a"), F.col("d").alias("c")), ["a", "c"], "left_semi")
    pairs = tied.groupBy(F.col("d").alias("a"), F.col("s").alias("b")).agg(F.sum("n").alias("pairs"))
    lower = arcs.filter("dd <= ds").select(F.col("d").alias("a"), F.col("s").alias("b")).join(pairs, ["a", "b"], "left")
    lower = lower.withColumn("pairs", F.coalesce("pairs", size_of(F.col("a")) * size_of(F.col("b"))))
    first = shared.filter("db < deg").join(lower, ["a", "b"]).groupBy("b", "c").agg(F.sum("pairs").alias("x"))
    apart = first.join(after.filter("db < deg").groupBy("b", "c").agg(F.sum("after").alias("y")), ["b", "c"]).select(_wide("x", "y").alias("rows"))

    level = shared.filter("db = deg")
    whole = level.filter("da < db").groupBy("b", "c").agg(F.sum(size_of(F.col("a"))).alias("whole"))
    part = level.filter("da = db").join(tied.toDF("b", "a", "id", "n"), ["a", "b"]).groupBy("b", "c", "id").agg(F.sum("n").alias("n"))
    # each member of b that may stand at 2 with what may stand at 1, then each of c at 3
    second = part.join(whole, ["b", "c"], "left").select("b", "c", "id", (F.col("n") + F.coalesce("whole", F.lit(0))).cast(WIDE).alias("n"), F.lit(None).cast("long").alias("after"))
    third = after.filter("db = deg").select("b", "c", "id", F.lit(None).cast(WIDE).alias("n"), "after")
    sofar = F.sum("n").over(Window.partitionBy("b", "c").orderBy("id").rangeBetween(Window.unboundedPreceding, -1))
    even = second.unionByName(third).withColumn("n", sofar).filter("after IS NOT NULL AND n IS NOT NULL").select((F.col("n") * F.col("after")).cast(WIDE).alias("rows"))
    return apart.unionByName(even).agg(F.coalesce(F.sum("rows"), F.lit(0)).cast(WIDE).alias("rows"))


def step_rows(store: Twins | dense.Dense, vertices: list[int], edges, prec) -> DataFrame | None:
    """(rows) of one step, that holds ``edges`` between ``vertices``; None where it would have to be made."""
    bits = isinstance(store, dense.Dense)
    if not edges and bits:
        return store.spark.range(1).select(F.lit(store.n).cast("long").alias("rows"))
    if not edges:
        return store.vertices.agg(F.coalesce(F.sum(size_of(F.col("v"))), F.lit(0)).alias("rows"))
    number = {v: i for i, v in enumerate(sorted(vertices), 1)}
    p = Pattern("step", tuple(sorted((number[min(e)], number[max(e)]) for e in edges)))
    own = {(number[a], number[b]) for a, b in prec if a in number and b in number}
    times = free_of_order(p, own)
    if times is not None and not (bits and dense.shape(prepare(p)) is None):
        return engine.count(prepare(p), store).select((F.col("n").cast(WIDE) * times).alias("rows"))
    centre = next((v for v in p.vertices if len(p.edges) == 2 and len(p.neighbours[v]) == 2), None)
    if centre and (pairs := _two_leaves(centre, sorted(p.neighbours[centre]), own)) is not None:
        return (dense.sides if bits else sides)(store).agg(F.coalesce(F.sum(pairs), F.lit(0)).alias("rows"))
    if p.edges == ((1, 2), (1, 3), (2, 3), (2, 4)) and own >= {(1, 2), (2, 3), (3, 4)}:
        return (dense.tailed_rows if bits else tailed_rows)(store)
    return None
