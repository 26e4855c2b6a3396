"""Cutting a frontier of blocks into slices that fit the budget of a level."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def cut(frontier: list[int], budget: int, resident=frozenset()) -> list[list[int]]:
    """Disjoint slices in block order; blocks that are resident already cost nothing."""
    out: list[list[int]] = []
    used = 0
    for b in frontier:
        cost = b not in resident
        if not out or used + cost > budget:
            out.append([])
            used = 0
        out[-1].append(b)
        used += cost
    return out


def cut_rows(frontier: DataFrame, budget: int, by: list[str] | None = None) -> DataFrame:
    """As ``cut`` for rows (block, resident): adds ``slice`` from 1, separately for each key of ``by``."""
    w = Window.partitionBy(*(by or [F.lit(0)])).orderBy("block").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    new = F.sum((~F.col("resident")).cast("long")).over(w)
    return frontier.withColumn("slice", F.greatest(F.ceil(new / budget), F.lit(1)).cast("long"))


def ranges(n_blocks: int, budget: int) -> list[tuple[int, int]]:
    """Level-1 slices of all blocks: (first, last)."""
    return [(a, min(n_blocks, a + budget) - 1) for a in range(0, n_blocks, budget)]
