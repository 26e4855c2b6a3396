"""The held-blocks walk: level-1 slices in a loop or as a column, resident and crossing matches, block tuples, block reads."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.plan import MatchPlan
from . import engine
from .order import Store
from .twins import Twins


def with_slices(plan: MatchPlan, store: Store, slice_of: Callable[[Column], Column]) -> DataFrame:
    """Core matches with ``slice``, that of the vertex visited first, and ``resident``, whether all others lie in it too.

    All classes share the visit order, so each match has one first vertex and lies in one slice.
    """
    first = plan.order[0]
    parts = []
    for c in plan.classes:
        m = engine.class_matches(c, plan.order, store)
        at = {i: slice_of(F.col(f"p{i}")) for i in range(1, c.size + 1)}
        same = reduce(lambda a, b: a & b, (at[i] == at[first] for i in at), F.lit(True))
        parts.append(engine.expand(c, m.withColumns({"slice": at[first], "resident": same})))
    return reduce(DataFrame.unionByName, parts)


def resident(plan: MatchPlan, store: Store, slice_of) -> DataFrame:
    """Core matches within one level-1 slice."""
    return with_slices(plan, store, slice_of).filter("resident")


def crossing(plan: MatchPlan, store: Store, slice_of) -> DataFrame:
    """Core matches with a vertex outside the slice of the first."""
    return with_slices(plan, store, slice_of).filter("NOT resident")


def walk(plan: MatchPlan, store: Store, slices: list[tuple[int, int]], block_of: Callable[[Column], Column]) -> Iterator[tuple[int, DataFrame]]:
    """Slice by slice, the matches whose first vertex lies in it: a bounded state, and a unit of restart, for each slice.

    Each yields a DataFrame that reads only arcs around the slice at its first join.
    """
    first = plan.order[0]
    for number, (lo, hi) in enumerate(slices, 1):
        parts = []
        for c in plan.classes:
            b = block_of(F.col(f"p{first}"))
            parts.append(engine.expand(c, engine.class_matches(c, plan.order, store).filter((b >= lo) & (b <= hi))))
        df = reduce(DataFrame.unionByName, parts)
        yield number, engine.complete(plan, df.distinct() if isinstance(store, Twins) else df, store)


def looped(plan: MatchPlan, store: Store, slices, block_of) -> DataFrame:
    """The union of ``walk``: the same rows as ``engine.match`` with k columns."""
    return reduce(DataFrame.unionByName, (df for _, df in walk(plan, store, slices, block_of)))


def block_tuples(plan: MatchPlan, blocks: DataFrame, k: int = 0) -> DataFrame:
    """(b1..bk) that can hold class ``k``: blocks in rising order along the positions, joined where the shape has an edge."""
    cls = plan.classes[k]
    df, done = None, []
    for pos in plan.order:
        joined = [q for q in reversed(done) if cls.joined(q, pos)]
        if df is None:
            df = blocks.select(F.explode(F.array("b1", "b2")).alias(f"b{pos}")).distinct()
        elif not joined:
            df = df.crossJoin(blocks.select(F.explode(F.array("b1", "b2")).alias(f"b{pos}")).distinct())
        for i, q in enumerate(joined):
            lo, hi = min(q, pos), max(q, pos)
            df = df.join(blocks.select(F.col("b1").alias(f"b{lo}"), F.col("b2").alias(f"b{hi}")), [f"b{q}"] if not i else [f"b{q}", f"b{pos}"])
        for q in done:
            a, b = sorted((q, pos))
            df = df.filter(F.col(f"b{a}") <= F.col(f"b{b}"))
        done.append(pos)
    return df.select(*(f"b{i}" for i in range(1, cls.size + 1))).distinct()


def read_counts(plan: MatchPlan, edges: DataFrame, slices: list[Callable[[Column], Column]], block_of: Callable[[Column], Column]) -> DataFrame:
    """(level, reads): level 1 reads each block once; level 2, for each level-1 slice, the blocks of its frontier that the slice lacks; and so on.

    ``edges(u, v)`` are between ranks, u < v; ``slices[l]`` maps a vertex to its slice at a level. Deeper levels count a block for each
    combination of slices above it, and none that one of these holds. Frontiers here are those without order pruning.
    """
    arcs = edges.select(F.col("u").alias("s"), F.col("v").alias("d")).union(edges.select("v", "u"))
    own = lambda path: ~F.exists(F.array(*(slices[i](F.col("v")) == path[i] for i in range(level - 1))), lambda x: x)
    held = arcs.select(F.col("s").alias("v")).distinct()
    parts = [held.select(block_of(F.col("v")).alias("b")).distinct().agg(F.count(F.lit(1)).alias("reads")).select(F.lit(1).alias("level"), "reads")]
    held = held.select("v", F.array(slices[0](F.col("v"))).alias("path"))
    for level in range(2, len(plan.core) + 1):
        near = held.join(arcs.withColumnRenamed("s", "v"), "v").select(F.col("d").alias("v"), "path").distinct()
        parts.append(near.filter(own(F.col("path"))).select("path", block_of(F.col("v")).alias("b")).distinct().agg(F.count(F.lit(1)).alias("reads")).select(F.lit(level).alias("level"), "reads"))
        held = near.select("v", F.concat("path", F.array(slices[level - 1](F.col("v")))).alias("path"))
    return reduce(DataFrame.unionByName, parts)
