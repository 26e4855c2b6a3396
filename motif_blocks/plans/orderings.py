"""Orders in which a core can lie in rank order, and their classes of equal shape."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations, permutations


@dataclass(frozen=True)
class ShapeClass:
    """Orderings whose positions are joined by the same edges: one search serves them all."""

    topology: tuple[tuple[int, int], ...]  # pairs of positions, 1-based, lower first
    sequences: tuple[tuple[int, ...], ...]

    @property
    def size(self) -> int:
        return len(self.sequences[0])

    def joined(self, i: int, j: int) -> bool:
        return (min(i, j), max(i, j)) in self.topology


def enumerate_orderings(core, prec) -> list[tuple[int, ...]]:
    inside = [(a, b) for a, b in prec if a in core and b in core]
    return [s for s in permutations(sorted(core)) if all(s.index(a) < s.index(b) for a, b in inside)]


def topology(seq, edges) -> tuple[tuple[int, int], ...]:
    joined = {frozenset(e) for e in edges}
    return tuple((i, j) for i, j in combinations(range(1, len(seq) + 1), 2) if frozenset((seq[i - 1], seq[j - 1])) in joined)


def shape_classes(seqs, edges, group: bool = True) -> list[ShapeClass]:
    """Classes in order of their first member; ``group=False`` gives each ordering a class of its own."""
    found: dict = {}
    for k, s in enumerate(seqs):
        t = topology(s, edges)
        found.setdefault(t if group else (t, k), []).append(s)
    return [ShapeClass(t if group else t[0], tuple(v)) for t, v in found.items()]
