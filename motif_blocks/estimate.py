"""Estimates of intermediate results, with the assumptions that make them unreliable kept as they are."""

from __future__ import annotations

from math import factorial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.order import degrees
from .plans.pattern import Pattern
from .plans.symmetry import automorphisms


def moments(edges: DataFrame, top: int = 4) -> DataFrame:
    """One row: n, m, s1..s<top> = sums of powers of degrees."""
    powers = [F.sum(F.expr("*".join(["cast(deg as decimal(38,0))"] * j))).cast("double").alias(f"s{j}") for j in range(1, top + 1)]
    return degrees(edges).agg(F.count(F.lit(1)).alias("n"), F.call_function("div", F.sum("deg"), F.lit(2).cast("long")).alias("m"), *powers)


def expansion(mom: dict, p: Pattern) -> list[float]:
    """Rows after each expansion when any neighbour may take any open neighbour of the vertex that is expanded.

    Expanding a vertex with c open neighbours multiplies by d^c: over all vertices at first, later over vertices met through an edge.
    """
    placed, out, rows = {1}, [], 0.0
    for v in p.vertices:
        if v not in placed:
            continue
        open_ = len(p.neighbours[v] - placed)
        if open_:
            rows = mom[f"s{open_}"] if not out else rows * (mom[f"s{open_ + 1}"] / mom["s1"] if mom["s1"] else 0)
            placed |= p.neighbours[v]
            out.append(rows)
    return out


def uniform_random(n: int, m: int, vertices: int, edges: int) -> float:
    """Expected embeddings of a sub-pattern in a uniform random graph."""
    if n < 2:
        return 0.0
    ways = 1.0
    for i in range(vertices):
        ways *= max(0, n - i)
    return ways * (2 * m / (n * (n - 1))) ** edges


def uniform_steps(n: int, m: int, p: Pattern, units: list[tuple[tuple[int, int], ...]], distinct: bool = False) -> list[float]:
    """The estimate for each prefix of a join plan of ``units``."""
    out, edges = [], set()
    for u in units:
        edges |= set(u)
        out.append(uniform_random(n, m, len({v for e in edges for v in e}), len(edges)) / (len(automorphisms(p)) if distinct else 1))
    return out


def exact_star(degs: list[int], leaves: int) -> int:
    total = 0
    for d in degs:
        ways = 1
        for i in range(leaves):
            ways *= max(0, d - i)
        total += ways // factorial(leaves)
    return total
