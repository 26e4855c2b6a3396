"""Enumeration: class matches of the core, expansion to orderings, completion by adjacency lists.

What is joined is the core only, k vertices by k - 1 joins and the checks between them. All other
pattern vertices come from adjacency arrays of matched core vertices: an intersection where a vertex has several core
neighbours, a scan where it has one. Only the last step unfolds rows, and counting need not unfold the last vertices at all.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import symmetry, visit
from ..plans.orderings import ShapeClass
from ..plans.plan import MatchPlan
from . import cells, dense
from .order import Store, id_of
from .twins import WIDE, Twins, chosen, counted, inner, size_of, total, unfolded


def class_matches(cls: ShapeClass, order: tuple[int, ...], store: Store, by: int | None = None) -> DataFrame:
    """Columns p1..pk: rising keys of data vertices that carry the shape of ``cls``; in a graph of classes, neighbours may be equal.

    ``by``: a position of the first edge by which the rows of a graph of few classes are dealt, so that they can be combined by it where they are made.
    """
    ties = isinstance(store, Twins)
    df, done = store.vertices.select(F.col("v").alias(f"p{order[0]}")), [order[0]]
    fresh = True
    for pos in order[1:]:
        joined = [q for q in reversed(done) if cls.joined(q, pos)]
        if not joined:  # a Cartesian step: only the rank order limits it
            df = df.crossJoin(store.vertices.select(F.col("v").alias(f"p{pos}")))
        for k, q in enumerate(joined):
            lo, hi = min(q, pos), max(q, pos)
            up = store.up if not ties else store.next if not fresh else store.first if by is None else store.dealt("s" if by == lo else "d")
            arcs = up.select(F.col("s").alias(f"p{lo}"), F.col("d").alias(f"p{hi}"))
            if fresh:  # the first edge needs no join with the vertices
                df, fresh = arcs, False
            else:
                df = df.join(arcs, [f"p{q}"] if not k else [f"p{q}", f"p{pos}"])
        for q in done:
            a, b = sorted((q, pos))
            df = df.filter(F.col(f"p{a}") <= F.col(f"p{b}") if ties else F.col(f"p{a}") < F.col(f"p{b}"))
        fresh = False
        done.append(pos)
    return df.select(*(f"p{i}" for i in range(1, cls.size + 1)))


def expand(cls: ShapeClass, df: DataFrame) -> DataFrame:
    """Columns k<vertex> for each core vertex: a class match serves every ordering of the class."""
    ways = [F.struct(*(F.col(f"p{i}").alias(f"k{v}") for i, v in sorted(enumerate(s, 1), key=lambda x: x[1]))) for s in cls.sequences]
    rest = [c for c in df.columns if not c[:1] == "p" or not c[1:].isdigit()]
    if len(ways) == 1:
        return df.select(*rest, ways[0].alias("w")).select(*rest, "w.*")
    return df.select(*rest, F.explode(F.array(*ways)).alias("w")).select(*rest, "w.*")


def core_matches(plan: MatchPlan, store: Store) -> DataFrame:
    """Columns k<vertex> over all classes and orderings. Classes of members that stand in several places come in several orderings, and are taken once."""
    if not isinstance(store, Twins):
        return reduce(DataFrame.unionByName, (expand(c, class_matches(c, plan.order, store)) for c in plan.classes))
    every = [s for c in plan.classes for s in c.sequences]
    parts = []
    for c in plan.classes:
        found = class_matches(c, visit.best_order([c]), store)
        code = reduce(lambda a, b: a + b, (F.when(F.col(f"p{i}") == F.col(f"p{i + 1}"), 1 << i - 1).otherwise(0) for i in range(1, c.size)), F.lit(0))
        for s in c.sequences:
            once = [ties for ties in range(1 << c.size - 1) if s == min(o for o in every if _tied(o, ties) == _tied(s, ties))]
            parts.append(expand(replace(c, sequences=(s,)), found.filter(code.isin(once))))
    return reduce(DataFrame.unionByName, parts)


def _tied(s: tuple[int, ...], ties: int) -> list[frozenset[int]]:
    """Which vertices stand in equal classes, in order, where bit i of ``ties`` says that those at positions i + 1 and i + 2 are equal."""
    out = [{s[0]}]
    for i, v in enumerate(s[1:]):
        out[-1].add(v) if ties >> i & 1 else out.append({v})
    return [frozenset(b) for b in out]


def _order(plan: MatchPlan, a: int, x: Column, b: int, y: Column, ties: bool = False) -> Column | None:
    """What precedences ask; of classes (``ties``) no more than that, since members of one may come in any order."""
    if (a, b) in plan.precedences:
        return x <= y if ties else x < y
    if (b, a) in plan.precedences:
        return x >= y if ties else x > y
    return F.lit(True) if ties else None


def with_candidates(plan: MatchPlan, df: DataFrame, store: Store) -> DataFrame:
    """Adds for each vertex outside the core the array c<vertex> of what adjacency, precedences to the core and distinctness allow."""
    p, core = plan.pattern, plan.core
    fetched = [c for c in core if p.neighbours[c] & set(plan.outside)]
    for c in fetched:
        above = all((c, u) in plan.precedences for u in p.neighbours[c] & set(plan.outside))
        df = df.join((store.up_lists if above else store.lists).toDF(f"k{c}", f"l{c}"), f"k{c}")
    for u in plan.outside:
        own = [c for c in core if c in p.neighbours[u]]
        arr = reduce(F.array_intersect, (F.col(f"l{c}") for c in own))
        open_ = isinstance(store, Twins) and not any(u in pair for pair in plan.precedences)
        df = df.withColumn(f"c{u}", arr if open_ else F.filter(arr, _fits(plan, u, isinstance(store, Twins))))
    return df.drop(*(f"l{c}" for c in fetched))


def _fits(plan: MatchPlan, u: int, ties: bool = False) -> Callable[[Column], Column]:
    """Precedences to the core, and distinctness from core vertices that adjacency doesn't rule out."""

    def test(x: Column) -> Column:
        tests = [_order(plan, c, F.col(f"k{c}"), u, x, ties) for c in plan.core]
        tests += [x != F.col(f"k{c}") for c, t in zip(plan.core, list(tests), strict=True) if t is None and c not in plan.pattern.neighbours[u]]
        return reduce(lambda a, b: a & b, (t for t in tests if t is not None), F.lit(True))

    return test


def _between(plan: MatchPlan, u: int, done: list[int], ties: bool = False) -> Callable[[Column], Column]:
    """Precedences to, and distinctness from, vertices outside the core that are placed already."""
    before = list(done)

    def test(x: Column) -> Column:
        tests = [_order(plan, w, F.col(f"k{w}"), u, x, ties) for w in before]
        return reduce(lambda a, b: a & b, (x != F.col(f"k{w}") if t is None else t for w, t in zip(before, tests, strict=True)), F.lit(True))

    return test


def complete(plan: MatchPlan, df: DataFrame, store: Store) -> DataFrame:
    """Columns k1..kn: unfolds the candidates one vertex after the other."""
    if plan.outside:
        df = with_candidates(plan, df, store)
        done: list[int] = []
        for u in plan.outside:
            df = df.withColumn(f"k{u}", F.explode(F.filter(f"c{u}", _between(plan, u, done, isinstance(store, Twins))))).drop(f"c{u}")
            done.append(u)
    return df.select(*(c for c in df.columns if c[0] not in "kc"), *(f"k{v}" for v in plan.pattern.vertices))


def whole(a: Column, by: int) -> Column:
    """Integer division: counts go past 2^53, where doubles skip numbers."""
    return F.call_function("div", a, F.lit(by).cast("long"))


def completions(plan: MatchPlan, df: DataFrame, store: Store) -> DataFrame:
    """Adds n, the number of completions of each core match, without unfolding more than is needed.

    Twins, whose candidates are equal and in a fixed order, are counted by combinations; two vertices without an order
    by sizes and their common candidates; of more, all but the last are unfolded.
    """
    out = plan.outside
    if not out:
        return df.withColumn("n", F.lit(1).cast("long"))
    df = with_candidates(plan, df, store)
    size = lambda c: F.size(c).cast("long")
    ordered = all((a, b) in plan.precedences for a, b in combinations(out, 2))
    alike = len({(plan.pattern.neighbours[u], frozenset((c, (c, u) in plan.precedences, (u, c) in plan.precedences) for c in plan.core)) for u in out}) == 1
    if len(out) > 1 and ordered and alike:
        n, t = size(f"c{out[0]}"), len(out)
        ways = reduce(lambda a, i: whole(a * (n - i), i + 1), range(t), F.lit(1).cast("long"))
        return df.withColumn("n", ways).drop(*(f"c{u}" for u in out))
    if len(out) == 2 and not {(out[0], out[1]), (out[1], out[0])} & plan.precedences:
        a, b = (f"c{u}" for u in out)
        return df.withColumn("n", size(a) * size(b) - size(F.array_intersect(a, b))).drop(a, b)
    done: list[int] = []
    for u in out[:-1]:
        df = df.withColumn(f"k{u}", F.explode(F.filter(f"c{u}", _between(plan, u, done))))
        done.append(u)
    return df.withColumn("n", size(F.filter(f"c{out[-1]}", _between(plan, out[-1], done)))).drop(*(f"c{u}" for u in out))


def keyed(plan: MatchPlan, store: Store) -> DataFrame:
    """k1..kn in the store's keys, a row per occurrence."""
    return complete(plan, core_matches(plan, store), store)


def match(plan: MatchPlan, store: Store) -> DataFrame:
    """u1..un in original ids, a row per occurrence; triangles of a large store in cells. Of a graph of classes only rows of classes are joined."""
    if isinstance(store, Twins):
        return unfolded(keyed(plan, store), plan.pattern, store)
    if store.large and _is_triangle(plan):
        return cells.match_triangles(store)
    full = keyed(plan, store)
    return full.select(*(id_of(F.col(f"k{v}")).alias(f"u{v}") for v in plan.pattern.vertices))


def square_count(store: Store) -> DataFrame:
    """(n) for each pair of opposite vertices of squares, one of them the last of its square in rank order.

    The other two vertices are twins: wedges over them are combined by end points, map-side first, and of t wedges any two make a square. A middle
    is below the last vertex, so that the wedges are at most the edges times the square root of their number, and no list is held.
    """
    far = store.up.select(F.col("s").alias("m"), F.col("d").alias("top")).join(store.arcs.toDF("m", "end"), "m").filter("end < top")
    return far.groupBy("top", "end").agg(F.count(F.lit(1)).alias("t")).filter("t > 1").select(whole(F.col("t") * (F.col("t") - 1), 2).alias("n"))


def _is_square(plan: MatchPlan) -> bool:
    p = plan.pattern
    return p.n == len(p.edges) == 4 and all(len(p.neighbours[v]) == 2 for v in p.vertices) and plan.precedences == symmetry.precedences(p)


def _is_triangle(plan: MatchPlan) -> bool:
    return plan.pattern.n == len(plan.pattern.edges) == 3 and plan.precedences == {(1, 2), (1, 3), (2, 3)}


def combined(plan: MatchPlan, store: Twins) -> tuple[DataFrame, list[int]]:
    """k<vertex> with ``n``, the members that core matches of classes choose, and core vertices that are left out of the rows.

    Where all vertices outside the core have the same neighbours, a core vertex that is adjacent to each of these is always among the candidates,
    whoever it is: rows that differ in it only are taken together, and lists meet once for all of them.
    """
    near = [plan.pattern.neighbours[u] for u in plan.outside]
    met = [c for c in plan.core if near and c not in near[0] and near[0] <= plan.pattern.neighbours[c]] if all(n == near[0] for n in near) else []
    parts = []
    for c in plan.classes:
        order = visit.best_order([c])
        # each ordering of a class has its own vertices at a position
        by = next((i for i in order[:2] if not any(s[i - 1] in met for s in c.sequences)), None) if met and c.joined(*order[:2]) else None
        n = class_matches(c, order, store, by).withColumn("n", chosen([F.col(f"p{i}") for i in range(1, c.size + 1)])).filter("n > 0")
        rows = expand(c, n)
        parts.append(rows.groupBy(*(f"k{v}" for v in plan.core if v not in met)).agg(F.sum("n").alias("n")) if met else rows)
    return reduce(DataFrame.unionByName, parts), met


def count_classes(plan: MatchPlan, store: Twins) -> DataFrame:
    """(n) of a graph of classes: core matches of classes, the members that they choose, and the members left for each vertex outside the core."""
    inside, times = inner(plan)
    out, core = inside.outside, inside.core
    near = {u: inside.pattern.neighbours[u] for u in out}
    alike = len(set(near.values())) <= 1
    if len(out) > 2 and not alike:
        return counted(complete(plan, core_matches(plan, store), store), plan.pattern).select("n")
    df, met = combined(inside, store)
    if out:
        df = with_candidates(inside, df, store)

    def left(arr: Column) -> Column:
        all_ = F.aggregate(arr, F.lit(0).cast("long"), lambda a, x: a + size_of(x)) - len(met)
        return reduce(lambda a, c: a - F.array_contains(arr, F.col(f"k{c}")).cast("long"), (c for c in core if c not in met), all_)

    if len(out) == 2 and not alike:
        df = df.withColumns({"x": left(F.col(f"c{out[0]}")), "y": left(F.col(f"c{out[1]}")), "z": left(F.array_intersect(f"c{out[0]}", f"c{out[1]}"))}).withColumn("n", F.col("n").cast(WIDE) * (F.col("x") * F.col("y") - F.col("z")))
    elif out:
        df = df.withColumn("x", left(F.col(f"c{out[0]}")))
        df = df.withColumn("n", reduce(lambda a, i: a * (F.col("x") - i), range(len(out)), F.col("n").cast(WIDE)))
    return df.agg(F.sum("n").alias("n")).select((F.col("n") / times).cast(WIDE).alias("n"))


def square_classes(store: Twins) -> DataFrame:
    """(n) of a graph of classes: the members between each two opposite vertices of squares, of which any two make a square with them; each square is seen from both sides."""
    arcs = store.arcs.filter("s != d").union(store.vertices.select("v", "v"))
    far = arcs.toDF("m", "a").join(arcs.toDF("m", "b"), "m").filter("a <= b")
    t = far.groupBy("a", "b").agg((F.sum(size_of(F.col("m"))) - F.when(F.max(F.col("m") == F.col("a")), 2).otherwise(0)).alias("t"))
    both = t.select((F.col("t") * (F.col("t") - 1)).alias("twice"), chosen([F.col("a"), F.col("b")]).alias("pairs"))
    return both.agg(F.sum(F.col("twice").cast(WIDE) * F.col("pairs")).alias("n")).select((F.col("n") / 4).cast(WIDE).alias("n"))


def count(plan: MatchPlan, store: Store | dense.Dense, alias: str = "n", twins: bool = True) -> DataFrame:
    """One row with the number of occurrences; ``twins``: squares by combined wedges, without lists. Triangles of a large store are counted in cells."""
    if isinstance(store, dense.Dense):
        return total(dense.counts(plan, store, lists=not twins), alias)
    if isinstance(store, Twins):
        return total(square_classes(store) if twins and _is_square(plan) else count_classes(plan, store), alias)
    if store.large and _is_triangle(plan):
        return cells.count_triangles(store, alias)
    if twins and _is_square(plan):
        return square_count(store).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias(alias))
    return completions(plan, core_matches(plan, store), store).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias(alias))


def triangles(store: Store) -> DataFrame:
    """k1 < k2 < k3: each edge meets the upper lists of both ends."""
    from ..plans.plan import prepare

    plan = prepare("triangle")
    return complete(plan, core_matches(plan, store), store)
