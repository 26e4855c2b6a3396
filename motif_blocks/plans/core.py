"""Cores: the vertices whose adjacency is fetched, and the roles of the others."""

from __future__ import annotations

from itertools import combinations

from .pattern import Pattern, connected

CORE, MEET, HANG = "core", "meet", "hang"


def is_cover(p: Pattern, verts) -> bool:
    return all(a in verts or b in verts for a, b in p.edges)


def inside_edges(p: Pattern, verts) -> list[tuple[int, int]]:
    return [(a, b) for a, b in p.edges if a in verts and b in verts]


def vertex_covers(p: Pattern, connected_only: bool = False) -> list[tuple[int, ...]]:
    found = (c for k in range(1, p.n + 1) for c in combinations(p.vertices, k) if is_cover(p, c))
    return [c for c in found if not connected_only or connected(c, inside_edges(p, c))]


def minimum(p: Pattern, connected_only: bool = True) -> list[tuple[int, ...]]:
    covers = vertex_covers(p, connected_only)
    return [c for c in covers if len(c) == len(covers[0])]


def approximate(p: Pattern, connected_only: bool = True) -> tuple[int, ...]:
    """For patterns too large to try all subsets: both ends of a maximal matching, or the inner vertices of a search tree."""
    if connected_only:
        parent, order = {1: 0}, [1]
        for v in order:
            for w in sorted(p.neighbours[v] - parent.keys()):
                parent[w] = v
                order.append(w)
        # a depth-first tree has no edges between leaves, so its inner vertices cover all and hang together
        inner: set[int] = set()
        seen: set[int] = set()

        def down(v: int) -> bool:
            seen.add(v)
            grew = False
            for w in sorted(p.neighbours[v]):
                if w not in seen:
                    grew = True
                    down(w)
            if grew:
                inner.add(v)
            return grew

        down(1)
        return tuple(sorted(inner))
    cover: set[int] = set()
    for a, b in p.edges:
        if a not in cover and b not in cover:
            cover |= {a, b}
    return tuple(sorted(cover))


def choose(p: Pattern, prec, rules: tuple[str, ...] = ("inside", "dense"), connected_only: bool = True, limit: int = 12) -> tuple[int, ...]:
    """The smallest cover with most precedences inside, then most edges inside, then the first in order."""
    if p.n > limit:
        return approximate(p, connected_only)
    keys = {"inside": lambda c: -sum(a in c and b in c for a, b in prec), "dense": lambda c: -len(inside_edges(p, c))}
    return min(minimum(p, connected_only), key=lambda c: (*(keys[r](c) for r in rules), c))


def roles(p: Pattern, core) -> dict[int, str]:
    return {v: CORE if v in core else MEET if len(p.neighbours[v] & set(core)) > 1 else HANG for v in p.vertices}
