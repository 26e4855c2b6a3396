"""Graphs whose lists don't fit: rounds that hold a part of each long list, report what uses it, and drop it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from ..plans.plan import prepare
from ..plans.symmetry import precedences
from ..session import exists, scratch
from . import engine
from .order import Store, arcs_of, dense_ids, kept


def rounds_of(arcs_up: DataFrame, cap: int) -> DataFrame:
    """(s, d, owner, round): in each round at most ``cap`` edges that a long list owns are held; null where neither list is long.

    A list of more than ``cap`` entries is long. An edge between two long ones is owned by that of the smaller key. Places in a list come from dense
    numbers over all owned edges, so that no task sorts a whole list.
    """
    long = arcs_of(arcs_up.select(F.col("s").alias("u"), F.col("d").alias("v"))).groupBy("s").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > cap).select(F.col("s").alias("long"))
    long = kept(long, "long")
    marked = arcs_up.select("s", "d").join(long.toDF("s").withColumn("a", F.lit(True)), "s", "left").join(long.toDF("d").withColumn("b", F.lit(True)), "d", "left")
    marked = marked.select("s", "d", F.when(F.col("a"), F.col("s")).when(F.col("b"), F.col("d")).alias("owner"))
    placed = kept(dense_ids(marked.filter("owner is not null"), ["owner", "s", "d"], "place"), "placed")
    first = placed.groupBy("owner").agg(F.min("place").alias("first"))
    rounds = placed.join(first, "owner").select("s", "d", "owner", F.floor((F.col("place") - F.col("first")) / cap).cast("long").alias("round"))
    return rounds.unionByName(marked.filter("owner is null").withColumn("round", F.lit(None).cast("long")))


def matches_by_edge(p: Pattern, edges: DataFrame, seq: str, keep: Column | None = None) -> DataFrame:
    """Matches (k1..kn) of ``edges(s, d, seq)``, s < d, each from its latest edge only: ``last`` is its sequence.

    ``keep`` limits the latest edge, so that a round or a batch of new edges gives just the matches that need it. For each
    pattern edge as the latest one the others come strictly before it, or, at the same sequence, later in the pattern's own order.
    """
    prec = precedences(p)
    both = edges.select("s", "d", F.col(seq).alias("q")).union(edges.select("d", "s", F.col(seq).alias("q")))
    parts = []
    for slot, (a, b) in enumerate(p.edges):
        start = both.filter(keep) if keep is not None else both
        df, seen = start.select(F.col("s").alias(f"k{a}"), F.col("d").alias(f"k{b}"), F.col("q").alias("last")), [a, b]
        df = _fit(df, prec, [(a, b)])
        left = [(i, e) for i, e in enumerate(p.edges) if i != slot]
        while left:
            i, (x, y) = min(left, key=lambda t: (-len({*t[1]} & {*seen}), t[0]))
            left.remove((i, (x, y)))
            on = [f"k{v}" for v in (x, y) if v in seen]
            df = df.join(both.select(F.col("s").alias(f"k{x}"), F.col("d").alias(f"k{y}"), F.col("q").alias("__q")), on)
            df = df.filter(F.col("__q") < F.col("last") if i < slot else F.col("__q") <= F.col("last")).drop("__q")
            fresh = [v for v in (x, y) if v not in seen]
            df = _fit(df, prec, [(u, v) for v in fresh for u in seen])
            seen += fresh
        parts.append(df.select(*(f"k{v}" for v in p.vertices), "last"))
    return reduce(DataFrame.unionByName, parts)


def _fit(df: DataFrame, prec, pairs) -> DataFrame:
    for a, b in pairs:
        ka, kb = F.col(f"k{a}"), F.col(f"k{b}")
        df = df.filter(ka < kb if (a, b) in prec else ka > kb if (b, a) in prec else ka != kb)
    return df


def rounds(p: Pattern, arcs_up: DataFrame, cap: int, sink: str | None = None) -> DataFrame:
    """(k1..kn, round): every match once, in the round that drops the first of its edges; the last round is for what has no long list.

    Round after round is written to ``sink``: the edges that are held start the joins, and edges of earlier rounds are gone. A round that
    an earlier run has finished is not run again.
    """
    spark = arcs_up.sparkSession
    sink = sink or scratch(spark, "rounds")
    edges = kept(rounds_of(arcs_up, cap), "edges")
    last = edges.agg(F.max("round")).first()[0]
    count = 0 if last is None else last + 1
    schema = ", ".join([f"k{v} long" for v in p.vertices] + ["round int"])
    for r in range(count):
        if not exists(spark, f"{sink}/round={r}/_SUCCESS"):
            left = edges.filter((F.col("round") >= r) | F.col("round").isNull()).select("s", "d", F.when(F.col("round") == r, 1).otherwise(0).alias("held"))
            matches_by_edge(p, left, "held", F.col("q") == 1).drop("last").write.mode("overwrite").parquet(f"{sink}/round={r}")
    if not exists(spark, f"{sink}/round={count}/_SUCCESS"):
        rest = engine.keyed(prepare(p), Store(edges.filter("round is null").select("s", "d")))
        rest.write.mode("overwrite").parquet(f"{sink}/round={count}")
    return spark.read.schema(schema).parquet(sink)
