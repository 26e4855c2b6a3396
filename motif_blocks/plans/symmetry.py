"""Automorphisms, and precedences between pattern vertices that leave one of all symmetric matches."""

from __future__ import annotations

from collections.abc import Iterator

from .pattern import Pattern


def automorphisms(p: Pattern) -> list[dict[int, int]]:
    """All relabellings that keep the edges, by extension of partial ones between vertices of one degree."""

    def extend(done: dict[int, int]) -> Iterator[dict[int, int]]:
        v = len(done) + 1
        if v > p.n:
            yield dict(done)
            return
        for w in p.vertices:
            if w not in done.values() and len(p.neighbours[v]) == len(p.neighbours[w]) and all(p.adjacent(v, u) == p.adjacent(w, x) for u, x in done.items()):
                yield from extend(done | {v: w})

    return list(extend({}))


def precedences(p: Pattern) -> frozenset[tuple[int, int]]:
    """Pairs (a, b): the match of a comes before that of b.

    Orbit by orbit: the first vertex that some remaining symmetry moves goes before all its images, and
    only symmetries that fix it remain.
    """
    group, out = automorphisms(p), set()
    for v in p.vertices:
        orbit = {g[v] for g in group}
        out |= {(v, w) for w in orbit - {v}}
        group = [g for g in group if g[v] == v]
    return frozenset(out)
