"""Graphs that grow: appended vertices keep the stored order, or all is sorted anew."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from .large_degree import matches_by_edge
from .order import Store, dense_ids, degrees, relabel


def append(old_ranks: DataFrame, new_edges: DataFrame, top: int) -> DataFrame:
    """(id, rank): vertices that are new go after ``top``, the highest rank so far, in order of id."""
    fresh = degrees(new_edges).select("id").join(old_ranks.select("id"), "id", "left_anti")
    return old_ranks.select("id", "rank").unionByName(dense_ids(fresh, ["id"], "rank").select("id", (F.col("rank") + top).alias("rank")))


def appended_store(base: DataFrame, new: DataFrame) -> Store:
    """The base graph sorted by itself, with ``new`` edges appended unsorted."""
    ranks = dense_ids(degrees(base), ["deg", "id"], "rank")
    top = ranks.agg(F.max("rank")).first()[0] or 0
    return Store(relabel(base.union(new), append(ranks, new, top)).toDF("s", "d"))


def resort(edges: DataFrame) -> Store:
    return Store(relabel(edges, dense_ids(degrees(edges), ["deg", "id"], "rank")).toDF("s", "d"))


def decide(core_size: int, changed: float) -> str:
    """Cheap patterns tolerate an unsorted tail; expensive ones repay the sort sooner."""
    return "resort" if changed > 0.2 or (core_size > 2 and changed > 0.05) else "append"


def new_matches(p: Pattern, edges: DataFrame, seq: str, after: int) -> DataFrame:
    """Matches that need at least one edge with a sequence over ``after``."""
    return matches_by_edge(p, edges, seq, F.col("q") > after)
