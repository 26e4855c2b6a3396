"""The planner against worked examples."""

import itertools

import pytest

from motif_blocks.plans import core, orderings, symmetry, visit
from motif_blocks.plans.pattern import CATALOG, Pattern, parse
from motif_blocks.plans.plan import prepare

WORKED = {
    "triangle": (6, {(1, 2), (1, 3), (2, 3)}, (1, 2), 1, 1, 0),
    "square": (8, {(1, 2), (1, 3), (1, 4), (2, 4)}, (1, 2, 4), 1, 1, 0),
    "chordal": (4, {(1, 3), (2, 4)}, (1, 3), 1, 1, 0),
    "clique4": (24, {(1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)}, (1, 2, 3), 1, 1, 0),
    "house": (2, {(1, 2)}, (1, 2, 3), 3, 2, 0),
    "path4": (2, {(1, 4)}, (2, 3), 2, 1, 0),
    "star4": (6, {(2, 3), (2, 4), (3, 4)}, (1,), 1, 1, 0),
    "tailed": (2, {(1, 2)}, (1, 3), 2, 1, 0),
    "clique5": (120, {(a, b) for a in range(1, 6) for b in range(a + 1, 6)}, (1, 2, 3, 4), 1, 1, 0),
    "cycle5": (10, {(1, 2), (1, 3), (1, 4), (1, 5), (2, 5)}, (1, 2, 3, 5), 3, 3, 1),
    "edge": (2, {(1, 2)}, (1,), 1, 1, 0),
    "cherry": (2, {(2, 3)}, (1,), 1, 1, 0),
}


@pytest.mark.parametrize("name", WORKED)
def test_worked(name):
    n_aut, prec, chosen, n_seq, n_cls, steps = WORKED[name]
    p, plan = parse(name), prepare(name)
    assert len(symmetry.automorphisms(p)) == n_aut
    assert plan.precedences == prec and plan.core == chosen
    assert sum(len(c.sequences) for c in plan.classes) == n_seq and len(plan.classes) == n_cls and plan.cartesian_steps == steps


@pytest.mark.parametrize("name", CATALOG)
def test_covers(name):
    p = parse(name)
    for c in core.vertex_covers(p):
        assert all(a in c or b in c for a, b in p.edges)
    smallest = min(len(c) for k in range(1, p.n + 1) for c in itertools.combinations(p.vertices, k) if core.is_cover(p, c))
    assert {len(c) for c in core.minimum(p, False)} == {smallest}
    rough = core.approximate(p, True)
    assert core.is_cover(p, rough) and core.connected(rough, core.inside_edges(p, rough))
    assert core.is_cover(p, core.approximate(p, False)) and len(core.approximate(p, False)) <= 2 * smallest


def test_one_match_of_each_orbit():
    for name in CATALOG:
        p = parse(name)
        prec = symmetry.precedences(p)
        n = p.n
        kept = sum(all(perm[a - 1] < perm[b - 1] for a, b in prec) for perm in itertools.permutations(range(n)))
        total = len(list(itertools.permutations(range(n))))
        assert kept * len(symmetry.automorphisms(p)) == total, name


def test_path_core_with_apexes():
    p = Pattern("example", ((1, 2), (2, 3), (1, 5), (2, 5), (1, 4), (3, 4)))
    plan = prepare(p, precedences={(2, 1)}, core=(1, 2, 3))
    seqs = orderings.enumerate_orderings((1, 2, 3), {(2, 1)})
    assert set(seqs) == {(2, 1, 3), (2, 3, 1), (3, 2, 1)}
    by = {c.sequences: c for c in plan.classes}
    fork, chain = by[((2, 1, 3), (2, 3, 1))], by[((3, 2, 1),)]
    assert fork.topology == ((1, 2), (1, 3)) and chain.topology == ((1, 2), (2, 3))
    assert visit.cartesian_steps(fork, (3, 2, 1)) == 1 and visit.cartesian_steps(chain, (3, 2, 1)) == 0
    assert all(visit.cartesian_steps(c, (1, 2, 3)) == 0 for c in plan.classes)


def test_square_covers():
    p = Pattern("sq", ((1, 2), (2, 4), (3, 4), (1, 3)))
    assert set(core.vertex_covers(p)) == {(1, 4), (2, 3), *itertools.combinations(range(1, 5), 3), (1, 2, 3, 4)}
    assert len(core.minimum(p, True)[0]) == 3


def test_roles_and_ablations():
    assert prepare("tailed").roles == {1: "core", 2: "meet", 3: "core", 4: "hang"}
    assert len(prepare("house", group=False).classes) == 3
    assert prepare("house", pick="worst").cartesian_steps == 1
    assert prepare("square", connected=False).core == (1, 3)
    assert "core" in prepare("house").explain()


@pytest.mark.parametrize("bad", ["1-1", "1-2,3-4", "1-2,2-1", "", "1-3", "a-b"])
def test_bad_patterns(bad):
    with pytest.raises(ValueError):
        parse(bad)
