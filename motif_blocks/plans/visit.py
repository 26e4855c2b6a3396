"""The order in which positions are visited, shared by all shape classes, and each class's forest."""

from __future__ import annotations

from itertools import permutations

from .orderings import ShapeClass


def forest(cls: ShapeClass, order: tuple[int, ...]) -> list[tuple[int, int, int | None]]:
    """(level, position, parent level): the parent is the latest earlier level joined to it; none starts a new tree."""
    out = []
    for level, pos in enumerate(order, 1):
        earlier = [k for k in range(1, level) if cls.joined(order[k - 1], pos)]
        out.append((level, pos, max(earlier, default=None)))
    return out


def cartesian_steps(cls: ShapeClass, order: tuple[int, ...]) -> int:
    """Levels after the first at which nothing visited is joined to the next position."""
    return sum(parent is None for _, _, parent in forest(cls, order)) - 1


def best_order(classes: list[ShapeClass], pick: str = "best") -> tuple[int, ...]:
    orders = list(permutations(range(1, classes[0].size + 1)))
    cost = lambda o: sum(cartesian_steps(c, o) for c in classes)
    return min(orders, key=lambda o: (cost(o), o)) if pick == "best" else max(orders, key=lambda o: (cost(o), o))
