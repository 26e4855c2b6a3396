"""Graphs of shared groups (minutes, targets) with members that have the same groups taken together.

Members with equal groups are adjacent and have the same neighbours, so that a class of them stands in any place of a match where one of them can
stand. A graph of classes holds an edge for each pair of classes and a loop for each class of two or more; a row of classes stands for as many rows of members
as ``ways`` says. Nothing is left out: members are counted, not listed, and ``members`` lists them where rows are asked for.

The order of members is that of classes by degree and smallest member, within a class by id. A class has the key ``rank * 2^24 + members``, so that
sorted lists of keys hold the sizes too.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import reduce
from itertools import permutations, product
from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans import core as cores
from ..plans import symmetry, visit
from ..plans.orderings import enumerate_orderings, shape_classes
from ..plans.pattern import Pattern
from ..plans.plan import MatchPlan
from ..sources.graphs import pairs_in_groups
from .order import ID_BITS, Store, dense_ids, id_of, kept, key_of

SIZE_BITS = 24
WIDE = "decimal(38,0)"
FEW = 1 << 20  # edges between classes that are broadcast, as are their lists


def size_of(key: Column) -> Column:
    return key.bitwiseAND((1 << SIZE_BITS) - 1)


def rank_of(key: Column) -> Column:
    return F.shiftright(key, SIZE_BITS)


@dataclass(frozen=True)
class Twins(Store):
    """``up(s, d)`` between keys of classes, s <= d, with loops; ``classes(key, rep)`` and ``members(id, rep)``."""

    classes: DataFrame | None = None
    members: DataFrame | None = None
    few: bool = False

    @property
    def first(self) -> DataFrame:
        """The edges that rows start from, dealt evenly, since each may lead to many rows."""
        return self.up.repartition(4 * self.up.sparkSession.sparkContext.defaultParallelism) if self.few else self.up

    def dealt(self, end: str) -> DataFrame:
        """The edges that rows start from, those of an end together."""
        return self.up.repartition(4 * self.up.sparkSession.sparkContext.defaultParallelism, end) if self.few else self.up

    def _sent(self, df: DataFrame) -> DataFrame:
        return F.broadcast(df) if self.few else df

    @property
    def next(self) -> DataFrame:
        return self._sent(self.up)

    @property
    def arcs(self) -> DataFrame:
        return self.up.union(self.up.filter("s < d").select("d", "s"))

    def _closed(self, arcs: DataFrame) -> DataFrame:
        """A class of one has no loop, but its list holds it as any other does: who stands in a match is taken off there."""
        all_ = arcs.filter("s != d").union(self.vertices.select("v", "v"))
        return self._sent(all_.groupBy(F.col("s").alias("v")).agg(F.sort_array(F.collect_list("d")).alias("nbrs")))

    @property
    def lists(self) -> DataFrame:
        return self._closed(self.arcs)

    @property
    def up_lists(self) -> DataFrame:
        return self._closed(self.up)


def grouped(held: DataFrame, group: str, member: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rep, size), (id, rep), and (rep, g), the groups of each class. Sets of groups are compared by their size and two 64-bit hashes."""
    held = kept(held.select(F.col(group).alias("g"), F.col(member).alias("id")).dropna().distinct(), "groups")
    sets = kept(held.groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("g")).alias("h"), F.bit_xor(F.xxhash64(F.lit(1), "g")).alias("i")), "sets")
    classes = kept(sets.groupBy("n", "h", "i").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("size")), "classes")
    members = sets.join(classes, ["n", "h", "i"]).select("id", "rep")
    return classes.select("rep", "size"), members, held.join(classes.select(F.col("rep").alias("id")), "id").select(F.col("id").alias("rep"), "g")


def store(held: DataFrame, group: str, member: str, worth: float = 0.5) -> Twins | None:
    """The graph of classes, or None where there are more classes than ``worth`` of the members."""
    classes, members, groups = grouped(held, group, member)
    n = classes.agg(F.count(F.lit(1)), F.sum("size")).first()
    if n[0] > worth * (n[1] or 0):
        return None
    pairs = kept(pairs_in_groups(groups, ["g"], "rep").distinct(), "pairs")
    sized = classes.toDF("v", "size")
    near = pairs.union(pairs.select("v", "u")).join(sized, "v").groupBy(F.col("u").alias("rep")).agg(F.sum("size").alias("near"))
    deg = classes.join(near, "rep", "left").withColumn("deg", F.coalesce("near", F.lit(0)) + F.col("size") - 1).filter("deg > 0")
    fits = (F.col("size") < (1 << SIZE_BITS)) & (F.col("rank") < (1 << (62 - SIZE_BITS)))
    key = F.when(fits, F.shiftleft(F.col("rank"), SIZE_BITS) + F.col("size")).otherwise(F.raise_error(F.lit("a class has 2^24 members")).cast("long"))
    keys = kept(dense_ids(deg.select("deg", "rep", "size"), ["deg", "rep"], "rank").select("rep", "size", key.alias("key")), "keys")
    k = keys.select("rep", "key")
    both = pairs.join(k.toDF("u", "a"), "u").join(k.toDF("v", "b"), "v").select(F.least("a", "b").alias("s"), F.greatest("a", "b").alias("d"))
    up = kept(both.union(keys.filter("size > 1").select("key", "key")), "twins")
    return Twins(up, False, keys.select("key", "rep"), members, up.count() <= FEW)


def closed(st: Twins) -> DataFrame:
    """(s, d, ds, dd): classes that are adjacent, each to itself too, with the degrees of their members."""
    arcs = st.arcs.filter("s != d").union(st.vertices.select("v", "v"))
    deg = arcs.groupBy("s").agg((F.sum(size_of(F.col("d"))) - 1).alias("deg"))
    return kept(arcs.join(deg.toDF("s", "ds"), "s").join(deg.toDF("d", "dd"), "d").select("s", "d", "ds", "dd"), "closed")


def own_members(st: Twins) -> DataFrame:
    """(key, id)"""
    return st.members.join(st.classes, "rep").select("key", "id")


def before(arcs: DataFrame, own: DataFrame) -> DataFrame:
    """(s, d, id, n): how many members of ``d`` come before the member ``id`` of ``s``, for adjacent classes of one degree, where ids decide."""
    tied = arcs.filter("ds = dd").select("s", "d")
    rest = [c for c in own.columns if c not in ("key", "id")]
    asks = tied.join(own.withColumnRenamed("key", "s"), "s").withColumn("here", F.lit(True))
    there = tied.join(own.withColumnRenamed("key", "d"), "d").withColumn("here", F.lit(False))
    at = Window.partitionBy("s", "d", *rest).orderBy("id").rangeBetween(Window.unboundedPreceding, -1)
    return asks.unionByName(there).withColumn("n", F.count_if(~F.col("here")).over(at)).filter("here").select("s", "d", *rest, "id", "n")


def chosen(keys: list[Column]) -> Column:
    """In how many ways classes give their places different members, whose order in a class is left open; a decimal from three places on."""
    n = size_of(keys[0])
    for i, k in enumerate(keys[1:], 1):
        same = reduce(lambda a, b: a + b, ((keys[j] == k).cast("long") for j in range(i)))
        n = F.call_function("div", n * (size_of(k) - same), same + 1) if i == 1 else (n.cast(WIDE) * (size_of(k) - same) / (same + 1)).cast(WIDE)
    return n


def total(df: DataFrame, alias: str) -> DataFrame:
    """One row, the sum of ``n``: a long where it fits, else a decimal, since classes count past 2^63."""
    got = kept(df.agg(F.coalesce(F.sum(F.col("n").cast(WIDE)), F.lit(0)).cast(WIDE).alias(alias)), "total")
    return got.select(F.col(alias).cast("long" if got.first()[0] < 1 << 63 else WIDE).alias(alias))


def _blocks(n: int) -> Iterator[tuple[int, ...]]:
    """For each way to part n places, the first place of each one's block."""
    for at in product(*(range(i + 1) for i in range(n))):
        if all(at[at[i]] == at[i] for i in range(n)):
            yield at


def _linear(block: list[int], prec) -> int:
    own = [(a, b) for a, b in prec if a in block and b in block]
    return sum(all(s.index(a) < s.index(b) for a, b in own) for s in permutations(block))


def ways(vertices: list[int], prec) -> Column:
    """How many rows of members a row k<vertex> of classes stands for, with ``prec`` between members."""
    keys = [F.col(f"k{v}") for v in vertices]
    orders: dict[int, int] = {}
    for at in _blocks(len(vertices)):
        own = reduce(lambda x, y: x * y, (_linear([v for v, b in zip(vertices, at, strict=True) if b == first], prec) for first in set(at)))
        orders[sum((b + 1) * 10**i for i, b in enumerate(at))] = own
    code = reduce(lambda a, b: a + b, (F.array_position(F.array(*keys), k) * 10**i for i, k in enumerate(keys)))
    return chosen(keys).cast(WIDE) * F.element_at(F.create_map(*(F.lit(x).cast("long") for kv in orders.items() for x in kv)), code)


def counted(df: DataFrame, p: Pattern) -> DataFrame:
    """Rows k1..kn of classes with ``n``, the matches of ``p`` that each stands for; rows that stand for none go."""
    return df.select(*(f"k{v}" for v in p.vertices)).withColumn("n", ways(list(p.vertices), symmetry.precedences(p))).filter("n > 0")


def listed(df: DataFrame, p: Pattern, st: Twins) -> DataFrame:
    """u1..un in original ids: the members that rows of classes stand for."""
    own = st.members.join(st.classes, "rep").select("key", "id")
    prec, done = symmetry.precedences(p), []
    for v in p.vertices:
        df = df.join(own.toDF(f"k{v}", f"u{v}"), f"k{v}")
        for u in done:
            a, b, same = F.col(f"u{u}"), F.col(f"u{v}"), F.col(f"k{u}") == F.col(f"k{v}")
            df = df.filter(~same | (a < b if (u, v) in prec else b < a if (v, u) in prec else a != b))
        done.append(v)
    return df.select(*(f"u{v}" for v in p.vertices))


ROWS = 1 << 16  # rows that are unfolded at once


def _pieces(own: list[np.ndarray]) -> Iterator[list[np.ndarray]]:
    """Lists of candidates cut until their product is small."""
    if prod(map(len, own)) <= ROWS:
        yield own
        return
    i = max(range(len(own)), key=lambda i: len(own[i]))
    half = len(own[i]) // 2
    for part in (own[i][:half], own[i][half:]):
        yield from _pieces([*own[:i], part, *own[i + 1 :]])


def _rows(own: list[np.ndarray], keys: list[int], p: Pattern, prec, group: list[dict[int, int]]) -> Iterator[np.ndarray]:
    """Members that a row of classes stands for, a column for each vertex, so that ``prec`` holds in the order of members."""
    pairs = [(u, v) for u in range(p.n) for v in range(u + 1, p.n) if keys[u] == keys[v]]
    mixed = any(keys[u] != keys[v] and own[u][0] >> ID_BITS == own[v][0] >> ID_BITS for u in range(p.n) for v in range(u))
    for part in _pieces(own):
        at = np.unravel_index(np.arange(prod(map(len, part))), [len(a) for a in part])
        rows = np.stack([a[i] for a, i in zip(part, at, strict=True)])
        for u, v in pairs:
            a, b = rows[u], rows[v]
            rows = rows[:, a < b if (u + 1, v + 1) in prec else b < a if (v + 1, u + 1) in prec else a != b]
        if mixed and len(group) > 1:  # ids decide between classes of one degree: the same match as another of its symmetric rows
            turned = [rows[[g[v] - 1 for v in p.vertices]] for g in group]
            fit = [reduce(np.logical_and, (t[a - 1] < t[b - 1] for a, b in prec)) for t in turned]
            rows = np.select(fit, turned)
        if rows.shape[1]:
            yield rows


def _joined(df: DataFrame, own: DataFrame, p: Pattern) -> DataFrame:
    """``unfolded`` by joins with ``own(key, own)``, which is sent to all."""
    prec, group = symmetry.precedences(p), symmetry.automorphisms(p)
    for v in p.vertices:
        df = df.join(F.broadcast(own.toDF(f"k{v}", f"m{v}")), f"k{v}")
        for u in range(1, v):
            a, b = F.col(f"m{u}"), F.col(f"m{v}")
            df = df.filter((F.col(f"k{u}") != F.col(f"k{v}")) | (a < b if (u, v) in prec else b < a if (v, u) in prec else a != b))
    turned = [F.struct(*(id_of(F.col(f"m{g[v]}")).alias(f"u{v}") for v in p.vertices)) for g in group]
    fit = [reduce(lambda a, b: a & b, (F.col(f"m{g[a]}") < F.col(f"m{g[b]}") for a, b in prec), F.lit(True)) for g in group]
    return df.select(F.coalesce(*(F.when(f, t) for f, t in zip(fit, turned, strict=True))).alias("u")).select("u.*")


def unfolded(df: DataFrame, p: Pattern, st: Twins) -> DataFrame:
    """u1..un in original ids, a row for each match that rows k1..kn of classes stand for, as ``engine.match`` has them.

    Only rows of classes travel, with the members of each class; matches are made batch by batch where they are read. Small classes are unfolded by
    Spark's own joins, which make all matches of a row of classes at once.
    """
    deg = closed(st).select(F.col("s").alias("key"), "ds").distinct()
    single = kept(own_members(st).join(deg, "key").select("key", key_of(F.col("ds"), F.col("id")).alias("own")), "members")
    most = single.agg(F.max(size_of(F.col("key")))).first()[0] or 0
    if st.few and most**p.n <= ROWS:
        return _joined(df, single, p)
    own = kept(single.groupBy("key").agg(F.sort_array(F.collect_list("own")).alias("own")), "members")
    for v in p.vertices:
        df = df.join(F.broadcast(own.toDF(f"k{v}", f"m{v}")) if st.few else own.toDF(f"k{v}", f"m{v}"), f"k{v}")
    prec, group, names = symmetry.precedences(p), symmetry.automorphisms(p), [f"u{v}" for v in p.vertices]

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            for i in range(batch.num_rows):
                keys = [batch.column(f"k{v}")[i].as_py() for v in p.vertices]
                for rows in _rows([batch.column(f"m{v}")[i].values.to_numpy() for v in p.vertices], keys, p, prec, group):
                    held.append(rows)
                    n += rows.shape[1]
                    if n >= ROWS:
                        yield pa.RecordBatch.from_arrays([pa.array(c & ((1 << ID_BITS) - 1)) for c in np.concatenate(held, axis=1)], names)
                        held, n = [], 0
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(c & ((1 << ID_BITS) - 1)) for c in np.concatenate(held, axis=1)], names)

    return df.select(*(f"k{v}" for v in p.vertices), *(f"m{v}" for v in p.vertices)).mapInArrow(make, ", ".join(f"{u} long" for u in names))


def inner(plan: MatchPlan) -> tuple[MatchPlan, int]:
    """The plan with precedences inside its core only, and how often it finds each match."""
    p, core = plan.pattern, set(plan.core)
    if all(a in core and b in core for a, b in plan.precedences):
        return plan, 1
    every = symmetry.automorphisms(p)
    fixed = group = [g for g in every if all(g[u] == u for u in plan.outside)]
    prec = set()
    for v in p.vertices:
        prec |= {(v, w) for w in {g[v] for g in group} - {v}}
        group = [g for g in group if g[v] == v]
    classes = shape_classes(enumerate_orderings(plan.core, prec), cores.inside_edges(p, plan.core))
    return replace(plan, precedences=frozenset(prec), classes=tuple(classes), order=tuple(visit.best_order(classes))), len(every) // len(fixed)
