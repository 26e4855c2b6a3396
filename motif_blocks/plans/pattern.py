"""Patterns: small connected simple graphs on vertices 1..n."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import cached_property

# fixed values: the patterns of the experiments and a few more, as edge lists
CATALOG = {
    "edge": "1-2",
    "cherry": "1-2,1-3",
    "triangle": "1-2,2-3,1-3",
    "square": "1-2,2-3,3-4,1-4",
    "chordal": "1-2,2-3,3-4,1-4,1-3",
    "clique4": "1-2,1-3,1-4,2-3,2-4,3-4",
    "house": "1-2,2-3,3-4,1-4,1-5,2-5",
    "path4": "1-2,2-3,3-4",
    "star4": "1-2,1-3,1-4",
    "tailed": "1-2,2-3,1-3,3-4",
    "clique5": "1-2,1-3,1-4,1-5,2-3,2-4,2-5,3-4,3-5,4-5",
    "cycle5": "1-2,2-3,3-4,4-5,1-5",
}
EXPERIMENT = {"q1": "triangle", "q2": "square", "q3": "chordal", "q4": "clique4", "q5": "house"}


@dataclass(frozen=True)
class Pattern:
    name: str
    edges: tuple[tuple[int, int], ...]

    def __post_init__(self):
        verts = {v for e in self.edges for v in e}
        if not self.edges or verts != set(range(1, len(verts) + 1)):
            raise ValueError("vertices must be 1..n, each in an edge")
        if any(a == b for a, b in self.edges) or len({frozenset(e) for e in self.edges}) != len(self.edges):
            raise ValueError("loops and repeated edges are not allowed")
        if not connected(verts, self.edges):
            raise ValueError("a pattern must be connected")

    @cached_property
    def n(self) -> int:
        return max(v for e in self.edges for v in e)

    @property
    def vertices(self) -> range:
        return range(1, self.n + 1)

    @cached_property
    def neighbours(self) -> dict[int, frozenset[int]]:
        return {v: frozenset(b if a == v else a for a, b in self.edges if v in (a, b)) for v in self.vertices}

    def adjacent(self, a: int, b: int) -> bool:
        return b in self.neighbours[a]


def connected(verts, edges) -> bool:
    verts = set(verts)
    if not verts:
        return False
    reached, todo = set(), [min(verts)]
    while todo:
        if (v := todo.pop()) not in reached:
            reached.add(v)
            todo += [b if a == v else a for a, b in edges if v in (a, b) and {a, b} <= verts]
    return reached == verts


def parse(spec: str, name: str | None = None) -> Pattern:
    """A catalog name, or edges such as ``"1-2,2-3,1-3"``."""
    if spec in EXPERIMENT:
        spec = EXPERIMENT[spec]
    if spec in CATALOG:
        return Pattern(name or spec, parse(CATALOG[spec]).edges)
    if not re.fullmatch(r"\s*\d+\s*-\s*\d+\s*(,\s*\d+\s*-\s*\d+\s*)*", spec):
        raise ValueError(f"not a pattern: {spec!r}")
    pairs = [tuple(map(int, e.split("-"))) for e in spec.split(",")]
    return Pattern(name or spec, tuple(sorted((min(e), max(e)) for e in pairs)))


def catalog(name: str) -> Pattern:
    return parse(name)
