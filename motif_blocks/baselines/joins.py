"""Join baselines: breadth-first expansion, wedge join, one-round multiway join, pairwise join, brute force."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations, product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..measures import PartialLimitExceeded
from ..operators.order import Store, id_of
from ..operators.twins import Twins, counted
from ..plans.pattern import Pattern
from ..plans.symmetry import precedences

Unit = tuple[tuple[int, int], ...]


def fit(df: DataFrame, p: Pattern, prec, fresh: list[int], seen: list[int], ties: bool = False) -> DataFrame:
    """Precedences, or else distinctness, between ``fresh`` vertices and all others so far. ``ties``: keys are classes, that may stand in several places."""
    for i, v in enumerate(fresh):
        for u in [*seen, *fresh[:i]]:
            ku, kv = F.col(f"k{u}"), F.col(f"k{v}")
            if (u, v) in prec:
                df = df.filter(ku <= kv if ties else ku < kv)
            elif (v, u) in prec:
                df = df.filter(kv <= ku if ties else kv < ku)
            elif not ties:
                df = df.filter(ku != kv)
    return df


def original(df: DataFrame, p: Pattern, store: Store) -> DataFrame:
    """u1..un in original ids; of a graph of classes rows k1..kn, with how many matches each stands for."""
    if isinstance(store, Twins):
        return counted(df, p)
    return df.select(*(id_of(F.col(f"k{v}")).alias(f"u{v}") for v in p.vertices))


def _guard(df: DataFrame, engine: str, step: int, limit: int | None) -> None:
    if limit is not None and (n := df.count()) > limit:
        raise PartialLimitExceeded(engine, step, n, limit)


# breadth-first expansion


def expansion_order(p: Pattern) -> list[int]:
    order = [1]
    while len(order) < p.n:
        order.append(min(v for v in p.vertices if v not in order and p.neighbours[v] & set(order)))
    return order


def bfs_levels(p: Pattern, store: Store, prec=None) -> Iterator[DataFrame]:
    """The partial matches after each expansion: one more pattern vertex at a time, all its edges checked at once."""
    prec = precedences(p) if prec is None else prec
    order = expansion_order(p)
    df = store.vertices.select(F.col("v").alias("k1"))
    yield df
    for i, v in enumerate(order[1:], 1):
        near = [u for u in order[:i] if p.adjacent(u, v)]
        lists = store.lists.select(F.col("v").alias(f"k{near[0]}"), "nbrs")
        df = df.join(lists, f"k{near[0]}").withColumn(f"k{v}", F.explode("nbrs")).drop("nbrs")
        df = fit(df, p, prec, [v], order[:i], isinstance(store, Twins))
        for u in near[1:]:
            df = df.join(store.arcs.toDF(f"k{u}", f"k{v}"), [f"k{u}", f"k{v}"], "left_semi")
        yield df


def bfs_expand(p: Pattern, store: Store, limit: int | None = None) -> DataFrame:
    for step, df in enumerate(bfs_levels(p, store), 1):
        _guard(df, "bfs", step, limit)
    return original(df, p, store)


# wedge join


def cherry_plan(p: Pattern) -> list[Unit]:
    """The fewest units (an edge, or two edges at a vertex) that hold each edge once, each joined to those before it.

    Of equally long plans the one that closes edges between known vertices earliest.
    """
    every = [(e,) for e in p.edges] + [(e, f) for e, f in combinations(p.edges, 2) if set(e) & set(f)]

    def extend(done: tuple[Unit, ...], left: frozenset) -> Iterator[tuple[Unit, ...]]:
        if not left:
            yield done
            return
        seen = {v for u in done for e in u for v in e}
        for u in every:
            if set(u) <= left and (not done or seen & {v for e in u for v in e}):
                if 2 * (best[0] - len(done)) >= len(left):
                    yield from extend((*done, u), left - set(u))

    best = [-(-len(p.edges) // 2)]

    def closing(plan: tuple[Unit, ...]) -> tuple:
        seen, out = set(), []
        for u in plan:
            out.append(-sum(set(e) <= seen for e in u))
            seen |= {v for e in u for v in e}
        return tuple(-len(u) for u in plan), tuple(out), plan

    while not (plans := list(extend((), frozenset(p.edges)))):
        best[0] += 1
    return list(min(plans, key=closing))


def unit_matches(u: Unit, p: Pattern, prec, store: Store, hint: str | None = None) -> DataFrame:
    arcs, ties = store.arcs, isinstance(store, Twins)
    (a, b), *more = u
    df = fit(arcs.toDF(f"k{a}", f"k{b}"), p, prec, [a, b], [], ties)
    for c, d in more:
        other = arcs.toDF(f"k{c}", f"k{d}")
        df = df.join(other.hint(hint) if hint else other, f"k{c}" if c in (a, b) else f"k{d}")
        df = fit(df, p, prec, [d if c in (a, b) else c], [a, b], ties)
    return df


def wedge_steps(p: Pattern, store: Store, hint: str | None = None, partitions: int | None = None) -> Iterator[DataFrame]:
    prec, df, seen = precedences(p), None, []
    for u in cherry_plan(p):
        own = sorted({v for e in u for v in e})
        unit = unit_matches(u, p, prec, store, hint)
        if df is None:
            df = unit
        else:
            on = [f"k{v}" for v in own if v in seen]
            df = (df.repartition(partitions, *on) if partitions else df).join(unit.hint(hint) if hint else unit, on)
            df = fit(df, p, prec, [v for v in own if v not in seen], seen, isinstance(store, Twins))
        seen += [v for v in own if v not in seen]
        yield df


def wedge_join(p: Pattern, store: Store, hint: str | None = None, partitions: int | None = None, limit: int | None = None) -> DataFrame:
    """Left-deep; ``hint`` is merge for sort-merge joins, shuffle_hash for hash joins."""
    for step, df in enumerate(wedge_steps(p, store, hint, partitions), 1):
        _guard(df, "wedge", step, limit)
    return original(df, p, store)


# one round


def replicated(p: Pattern, store: Store, buckets: int) -> DataFrame:
    """(cell, slot, a, b): each arc for each pattern edge in all cells that agree with its two buckets."""
    n = p.n
    arcs = store.arcs.withColumns({"hs": F.pmod(F.xxhash64("s"), F.lit(buckets)), "hd": F.pmod(F.xxhash64("d"), F.lit(buckets))})
    parts = []
    for slot, (a, b) in enumerate(p.edges):
        free = [v for v in p.vertices if v not in (a, b)]
        offsets = [sum(x * buckets ** (v - 1) for v, x in zip(free, xs, strict=True)) for xs in product(range(buckets), repeat=n - 2)]
        cell = F.explode(F.array(*(F.lit(o).cast("long") for o in offsets))) if offsets else F.lit(0).cast("long")
        own = F.col("hs") * buckets ** (a - 1) + F.col("hd") * buckets ** (b - 1)
        parts.append(arcs.select(cell.alias("o"), own.alias("own"), "s", "d").select((F.col("o") + F.col("own")).alias("cell"), F.lit(slot).alias("slot"), F.col("s").alias("a"), F.col("d").alias("b")))
    return reduce(DataFrame.unionByName, parts)


def one_round(p: Pattern, store: Store, buckets: int = 2) -> DataFrame:
    """Each cell has all it needs, and each match lies in one cell; all joins agree in the cell."""
    prec, rep = precedences(p), replicated(p, store, buckets)
    df, seen, left = None, [], list(enumerate(p.edges))
    while left:
        slot, (a, b) = min(left, key=lambda t: (-len({*t[1]} & {*seen}), t[0]))
        left.remove((slot, (a, b)))
        rel = rep.filter(F.col("slot") == slot).select("cell", F.col("a").alias(f"k{a}"), F.col("b").alias(f"k{b}"))
        df = rel if df is None else df.join(rel, ["cell", *(f"k{v}" for v in (a, b) if v in seen)])
        df = fit(df, p, prec, [v for v in (a, b) if v not in seen], seen, isinstance(store, Twins))
        seen += [v for v in (a, b) if v not in seen]
    return original(df, p, store)


# plain joins


def edge_join(p: Pattern, store: Store) -> DataFrame:
    """Pattern edges joined one after the other in their declared order, as far as they hang together."""
    prec, df, seen, left = precedences(p), None, [], list(p.edges)
    while left:
        a, b = next((e for e in left if not seen or set(e) & set(seen)), left[0])
        left.remove((a, b))
        rel = store.arcs.toDF(f"k{a}", f"k{b}")
        df = rel if df is None else df.join(rel, [f"k{v}" for v in (a, b) if v in seen])
        df = fit(df, p, prec, [v for v in (a, b) if v not in seen], seen, isinstance(store, Twins))
        seen += [v for v in (a, b) if v not in seen]
    return original(df, p, store)


def brute_force(p: Pattern, store: Store) -> DataFrame:
    """All embeddings first, precedences last."""
    ties = isinstance(store, Twins)
    df, seen, left = None, [], list(p.edges)
    while left:
        a, b = next((e for e in left if not seen or set(e) & set(seen)), left[0])
        left.remove((a, b))
        rel = store.arcs.toDF(f"k{a}", f"k{b}")
        df = rel if df is None else df.join(rel, [f"k{v}" for v in (a, b) if v in seen])
        seen += [v for v in (a, b) if v not in seen]
        for u, v in combinations(seen, 2) if not ties else ():
            df = df.filter(F.col(f"k{u}") != F.col(f"k{v}"))
    for a, b in precedences(p):
        df = df.filter(F.col(f"k{a}") <= F.col(f"k{b}") if ties else F.col(f"k{a}") < F.col(f"k{b}"))
    return original(df, p, store)
