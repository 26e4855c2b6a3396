"""DuckDB SQL for patterns on graphs: one join per pattern edge, each precedence as a predicate."""

from __future__ import annotations

from .plans.pattern import parse
from .plans.symmetry import precedences
from .sources.graphs import SQL


def ranked_arcs(graph: str) -> str:
    """CTEs: e edges, a arcs, g degrees, r ranks (degree, then id), x arcs between ranks."""
    return f"""WITH e AS ({SQL[graph]}),
a AS (SELECT u AS s, v AS d FROM e UNION ALL SELECT v, u FROM e),
g AS (SELECT s AS id, count(*) AS deg FROM a GROUP BY s),
r AS (SELECT id, deg, row_number() OVER (ORDER BY deg, id) AS rk FROM g),
x AS (SELECT p.rk AS s, q.rk AS d FROM a JOIN r p ON a.s = p.id JOIN r q ON a.d = q.id)"""


def edge_order(edges) -> list[tuple[int, int]]:
    """Pattern edges so that each after the first has an end seen before, those between two seen ends first."""
    left, seen, out = list(edges), set(), []
    while left:
        e = min(left, key=lambda e: (-len(seen & set(e)), e))
        left.remove(e)
        out.append(e if not seen or e[0] in seen else (e[1], e[0]))
        seen |= set(e)
    return out


def joined(edges, prec, x: str = "x", extra: str = "") -> tuple[str, dict[int, str]]:
    """FROM and WHERE of all matches of ``edges``, and the column of each vertex; ``extra``: a column that all arcs must share."""
    present = {frozenset(e) for e in edges}
    at: dict[int, str] = {}
    tables, where, done = [], [], set()
    for k, (a, b) in enumerate(edge_order(edges)):
        on = [f"t{k}.{extra} = t0.{extra}"] if extra and k else []
        for v, c in ((a, f"t{k}.s"), (b, f"t{k}.d")):
            if v in at:
                on.append(f"{at[v]} = {c}")
            else:
                at[v] = c
        for u in sorted(at):
            for v in sorted(at):
                if u < v and (u, v) not in done:
                    done.add((u, v))
                    if (u, v) in prec:
                        on.append(f"{at[u]} < {at[v]}")
                    elif (v, u) in prec:
                        on.append(f"{at[v]} < {at[u]}")
                    elif frozenset((u, v)) not in present:
                        on.append(f"{at[u]} <> {at[v]}")
        if k:
            tables.append(f" JOIN {x} t{k} ON {' AND '.join(on)}")
        else:
            tables.append(f" FROM {x} t0")
            where = on
    return "".join(tables) + (f" WHERE {' AND '.join(where)}" if where else ""), at


def count_of(edges, prec) -> str:
    return f"SELECT count(*){joined(edges, prec)[0]}"


def count_sql(pattern: str, graph: str, alias: str = "n") -> str:
    p = parse(pattern)
    return f"{ranked_arcs(graph)} SELECT count(*) AS {alias}{joined(p.edges, precedences(p))[0]}"


def match_sql(pattern: str, graph: str) -> str:
    p = parse(pattern)
    text, at = joined(p.edges, precedences(p))
    names = "".join(f" JOIN r r{v} ON r{v}.rk = {at[v]}" for v in p.vertices)
    head, _, where = text.partition(" WHERE ")
    return f"{ranked_arcs(graph)} SELECT {', '.join(f'r{v}.id AS u{v}' for v in p.vertices)}{head}{names}{' WHERE ' + where if where else ''}"
