"""All that is decided about a pattern before data is read."""

from __future__ import annotations

from dataclasses import dataclass

from . import core as cores
from . import orderings, symmetry, visit
from .orderings import ShapeClass
from .pattern import Pattern, parse


@dataclass(frozen=True)
class MatchPlan:
    pattern: Pattern
    precedences: frozenset[tuple[int, int]]
    core: tuple[int, ...]
    classes: tuple[ShapeClass, ...]
    order: tuple[int, ...]

    @property
    def roles(self) -> dict[int, str]:
        return cores.roles(self.pattern, self.core)

    @property
    def outside(self) -> list[int]:
        return [v for v in self.pattern.vertices if v not in self.core]

    @property
    def cartesian_steps(self) -> int:
        return sum(visit.cartesian_steps(c, self.order) for c in self.classes)

    def forest(self, k: int) -> list[tuple[int, int, int | None]]:
        return visit.forest(self.classes[k], self.order)

    def rows(self) -> list[tuple]:
        """(pattern, class, sequence, level, position, parent level)"""
        return [(self.pattern.name, k + 1, list(s), *node) for k, c in enumerate(self.classes) for s in c.sequences for node in self.forest(k)]

    def explain(self) -> str:
        lines = [f"pattern {self.pattern.name}: {self.pattern.edges}", f"precedences: {sorted(self.precedences)}", f"core: {self.core}", f"roles: {self.roles}", f"visit order: {self.order} ({self.cartesian_steps} Cartesian steps)"]
        return "\n".join([*lines, *(f"class {k + 1}: {c.sequences} over {c.topology}" for k, c in enumerate(self.classes))])


def prepare(pattern: Pattern | str, precedences=None, core=None, order=None, rules=("inside", "dense"), connected: bool = True, group: bool = True, pick: str = "best") -> MatchPlan:
    """Plan a pattern. Each argument after the first replaces a decision, for ablations."""
    p = parse(pattern) if isinstance(pattern, str) else pattern
    prec = symmetry.precedences(p) if precedences is None else frozenset(precedences)
    chosen = cores.choose(p, prec, tuple(rules), connected) if core is None else tuple(core)
    classes = orderings.shape_classes(orderings.enumerate_orderings(chosen, prec), cores.inside_edges(p, chosen), group)
    return MatchPlan(p, prec, chosen, tuple(classes), tuple(order) if order else visit.best_order(classes, pick))
