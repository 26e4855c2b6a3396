"""Patterns that occur in the events table: which event types follow one another within a session."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import permutations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.pattern import Pattern, parse
from ..session import table

SESSION = 10  # events of a user in a session


def shapes(spark: SparkSession, d: str, size: int = SESSION) -> DataFrame:
    """(spec, sessions): the pattern of each session, its event types numbered by name, and how many sessions have it.

    A session is a run of ``size`` events of one user; an edge joins two types that follow one another in it. Sessions without an edge are left out.
    """
    ev = table(spark, d, "events").select("user_id", "event_type", "ts", "event_id").filter("user_id IS NOT NULL AND event_type IS NOT NULL")
    at = ev.withColumn("i", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")) - 1).withColumn("s", F.floor(F.col("i") / size))
    step = at.withColumn("next", F.lead("event_type").over(Window.partitionBy("user_id", "s").orderBy("i"))).filter("next <> event_type")
    edges = step.groupBy("user_id", "s").agg(F.array_sort(F.collect_set(F.struct(F.least("event_type", "next").alias("a"), F.greatest("event_type", "next").alias("b")))).alias("e"))
    named = edges.select("e", F.array_sort(F.array_distinct(F.concat("e.a", "e.b"))).alias("t"))
    spec = F.array_join(F.transform("e", lambda x: F.concat_ws("-", F.array_position("t", x.a), F.array_position("t", x.b))), ",")
    return named.groupBy(spec.alias("spec")).agg(F.count(F.lit(1)).alias("sessions"))


def same_shape(p: Pattern, q: Pattern) -> bool:
    if p.n != q.n or len(p.edges) != len(q.edges):
        return False
    have = {frozenset(e) for e in q.edges}
    return any(all(frozenset((m[a - 1], m[b - 1])) in have for a, b in p.edges) for m in permutations(q.vertices))


def planned(found: DataFrame, wanted: str, row: Callable[[str], tuple], schema: str) -> DataFrame:
    """``row(wanted)`` in the columns of ``schema`` and sessions, for the shapes found that are ``wanted``: nothing where none is.

    Shapes are compared, and the pattern is planned, where they are read.
    """
    names = [c.split()[0] for c in schema.split(", ")]

    def plan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pattern = parse(wanted)
        for batch in batches:
            n = [s for spec, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) if same_shape(parse(spec), pattern)]
            if n:
                yield pa.RecordBatch.from_arrays([*(pa.array([v]) for v in row(wanted)), pa.array([sum(n)])], [*names, "sessions"])

    out = found.select("spec", "sessions").mapInArrow(plan, f"{schema}, sessions long")
    return out.groupBy(*names).agg(F.sum("sessions").alias("sessions"))


# the degrees of each pattern's vertices; a house is told from the other pattern with its degrees by the edge between the vertices of degree 3
_DEGREES = {"triangle": "222", "square": "2222", "chordal": "2233", "clique4": "3333", "house": "22233"}
_HEADS = f"""WITH o AS (SELECT user_id, event_type AS t, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS i FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL),
st AS (SELECT user_id, i // {SESSION} AS s, t, lead(t) OVER (PARTITION BY user_id, i // {SESSION} ORDER BY i) AS n FROM o),
se AS (SELECT DISTINCT user_id, s, least(t, n) AS a, greatest(t, n) AS b FROM st WHERE n <> t),
dg AS (SELECT user_id, s, v, count(*) AS deg FROM (SELECT user_id, s, a AS v FROM se UNION ALL SELECT user_id, s, b FROM se) GROUP BY 1, 2, 3),
sh AS (SELECT user_id, s, string_agg(deg, '' ORDER BY deg) AS degs FROM dg GROUP BY 1, 2),
mid AS (SELECT DISTINCT se.user_id, se.s FROM se JOIN dg p ON p.user_id = se.user_id AND p.s = se.s AND p.v = se.a AND p.deg = 3 JOIN dg q ON q.user_id = se.user_id AND q.s = se.s AND q.v = se.b AND q.deg = 3)"""


def with_sessions(name: str, values: str, columns: str) -> str:
    """SQL of fixed rows, with the number of sessions of the named pattern; no rows where there is none."""
    sure = " SEMI JOIN mid USING (user_id, s)" if name == "house" else ""
    return f"{_HEADS} SELECT v.*, n.sessions FROM (VALUES {values}) v({columns}), (SELECT count(*) AS sessions FROM sh{sure} WHERE degs = '{_DEGREES[name]}') n WHERE n.sessions > 0"
