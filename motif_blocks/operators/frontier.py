"""Frontiers: for each class and level the vertices that may stand there."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.plan import MatchPlan


def initial(vertices: DataFrame, plan: MatchPlan) -> DataFrame:
    """(class, level, v) for the roots of all forests; every vertex may stand there."""
    roots = [(k + 1, level) for k in range(len(plan.classes)) for level, _, parent in plan.forest(k) if parent is None]
    marks = F.array(*(F.struct(F.lit(c).alias("class"), F.lit(lv).alias("level")) for c, lv in roots))
    return vertices.select(F.explode(marks).alias("m"), "v").select("m.class", "m.level", "v")


def children(held: DataFrame, plan: MatchPlan, arcs: DataFrame, level: int, use_order: bool = True) -> DataFrame:
    """(class, level, v) one level further: neighbours of what is held at the parent's level, of the right side in rank order."""
    out = []
    for k in range(len(plan.classes)):
        for lv, pos, parent in plan.forest(k):
            if lv == level and parent is not None:
                above = plan.order[parent - 1] < pos
                near = held.filter((F.col("class") == k + 1) & (F.col("level") == parent)).select(F.col("v").alias("s")).join(arcs, "s")
                if use_order:
                    near = near.filter(F.col("d") > F.col("s") if above else F.col("d") < F.col("s"))
                out.append(near.select(F.lit(k + 1).alias("class"), F.lit(lv).alias("level"), F.col("d").alias("v")).distinct())
    return reduce(DataFrame.unionByName, out) if out else held.limit(0).select("class", "level", "v")


def merge(frontier: DataFrame) -> DataFrame:
    """(level, v, classes): one entry for a vertex that several classes ask for, so that it is fetched once."""
    return frontier.groupBy("level", "v").agg(F.sort_array(F.collect_set("class")).alias("classes"))


def walk(plan: MatchPlan, vertices: DataFrame, arcs: DataFrame, use_order: bool = True) -> DataFrame:
    """All frontiers of a walk that holds everything: (class, level, v), at most k * n entries a class."""
    out = initial(vertices, plan)
    for level in range(2, len(plan.core) + 1):
        out = out.unionByName(children(out, plan, arcs, level, use_order))
    return out
