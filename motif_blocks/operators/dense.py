"""Dense graphs of shared groups, as rows of bits that tasks make from the groups.

Where members share so many groups that a row of bits is no longer than a few lists, no edge is written or shuffled. The groups (4 bytes for each
member of a group) are sent to all tasks, and each makes the rows that it needs: members of a group are neighbours. Strips of rows are combined by
products of matrices and by intersections of rows of bits, all over exact integers: floats are used only as far as they hold each integer. Members are
numbered from 0 by degree, then id; those without a neighbour have no number.

In formulae ``A`` is the adjacency matrix, ``C = A A`` the common neighbours of two vertices, ``D`` is ``C`` where there is an edge, else 0, and ``d`` the degrees.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.pattern import connected, parse
from ..plans.plan import MatchPlan, prepare
from ..session import exists, scratch
from . import budget, slices
from .order import dense_ids, kept

WIDE = "decimal(38,0)"
HELD = 1 << 23  # members of groups, over all groups, that are sent to all tasks (4 bytes each)
PAIRS = 1 << 20  # pairs of members, over all groups, from which rows of bits are made
SHARE = 256  # and one for so many places of the matrix at least
ROWS = 1 << 17  # vertices, at most, of a graph whose triangles are counted
WHOLE = 1 << 15  # vertices, at most, where a task holds all rows of bits (128 MB)
BYTES = 1 << 24  # of a strip of a matrix
CELL = 1 << 26  # bytes of a strip of rows of bits

SHAPES = {
    (2, (1, 1)): "edge", (3, (1, 1, 2)): "cherry", (3, (2, 2, 2)): "triangle", (4, (1, 1, 2, 2)): "path4", (4, (1, 1, 1, 3)): "star4", (4, (2, 2, 2, 2)): "square",
    (4, (1, 2, 2, 3)): "tailed", (4, (2, 2, 3, 3)): "chordal", (4, (3, 3, 3, 3)): "clique4",
}


def shape(plan: MatchPlan) -> str | None:
    """The name of a pattern that is counted here; the house by its core of three vertices."""
    p = plan.pattern
    if p.edges == parse("house").edges:
        return "house" if set(plan.core) == {1, 2, 3} and plan.precedences == prepare("house").precedences else None
    name = SHAPES.get((p.n, tuple(sorted(len(p.neighbours[v]) for v in p.vertices))))
    return name if name and (p.n < 4 or connected(p.vertices, p.edges)) else None


class Rows:
    """The graph in a task: rows of bits and of numbers, made from the groups."""

    def __init__(self, members: np.ndarray, ends: np.ndarray, deg: np.ndarray):
        self.members, self.ends, self.deg, self.n = members, ends, deg, len(deg)

    @cached_property
    def group(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.ends) - 1, dtype=np.int32), np.diff(self.ends))

    def strip(self, lo: int, hi: int, first: int = 0, upper: bool = False) -> np.ndarray:
        """Rows ``lo`` to ``hi`` of the matrix from column ``first`` on, as truth values; ``upper``: of each row what comes after the vertex."""
        wide = self.n - first
        out = np.zeros((hi - lo) * wide, bool)
        own = np.flatnonzero((self.members >= lo) & (self.members < hi))
        below = np.concatenate([[0], np.cumsum(self.members < first)])
        start = self.ends[:-1] + below[self.ends[1:]] - below[self.ends[:-1]]  # groups are sorted
        size = (self.ends[1:] - start)[self.group[own]]
        own, size = own[size > 0], size[size > 0]
        total = np.cumsum(size)
        at = 0
        while at < len(own):
            done = total[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(total, done + (1 << 21), "right")))
            some, n = own[at:to], size[at:to]
            where = np.arange(total[to - 1] - done) + np.repeat(start[self.group[some]] - (total[at:to] - n - done), n)
            out[np.repeat((self.members[some].astype(np.int64) - lo) * wide - first, n) + self.members[where]] = True
            at = to
        out = out.reshape(hi - lo, wide)
        own = np.arange(max(lo, first), hi)
        out[own - lo, own - first] = False
        if upper:
            out[:, : max(0, lo - first)] = False
            out[:, max(0, lo - first) : hi - first] &= np.arange(max(lo, first), hi) > np.arange(lo, hi)[:, None]
        return out

    def bits(self, lo: int, hi: int, first: int = 0, upper: bool = False) -> np.ndarray:
        """The same in words of 64 bits."""
        step, out = max(1, BYTES // max(1, self.n - first)), np.zeros((hi - lo, -(-(self.n - first) // 64) * 8), np.uint8)
        for a in range(lo, hi, step):
            b = min(hi, a + step)
            packed = np.packbits(self.strip(a, b, first, upper), axis=1)
            out[a - lo : b - lo, : packed.shape[1]] = packed
        return out.view(np.uint64)

    @cached_property
    def all(self) -> np.ndarray:
        return self.bits(0, self.n)

    def numbers(self, lo: int, hi: int, kind=np.float32) -> np.ndarray:
        return np.unpackbits(self.all[lo:hi].view(np.uint8), axis=1, count=self.n).astype(kind)

    def times(self, left: np.ndarray, lo: int, hi: int, rows: slice = slice(None)) -> np.ndarray:
        """``left`` times columns ``lo`` to ``hi`` of the matrix, of which ``rows`` are taken."""
        out, step = np.empty((len(left), hi - lo), left.dtype), wide(self.n)
        for a in range(lo, hi, step):
            b = min(hi, a + step)
            out[:, a - lo : b - lo] = left @ self.numbers(a, b, left.dtype)[:, rows].T
        return out

    @property
    def kind(self):
        """Floats that hold all that products of three matrices come to."""
        return np.float32 if int(self.deg[-1]) ** 2 < 1 << 24 else np.float64


def wide(n: int) -> int:
    return max(64, BYTES // (4 * max(1, n)))


def ones(words: np.ndarray) -> int:
    return int(np.bitwise_count(words).sum(dtype=np.int64))


@dataclass(frozen=True)
class Dense:
    """A graph of ``n`` vertices; ``sent`` are the groups, and the degrees by number."""

    spark: SparkSession
    n: int
    sent: object
    deg: np.ndarray
    known: dict = field(default_factory=dict)

    def each(self, tasks: list[tuple], make: Callable[..., Iterator[tuple]], names: str = "n") -> DataFrame:
        """Rows of decimals that ``make(rows, *task)`` gives, a task each."""
        sent, fields = self.sent, names.split()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for i in b.column(0).to_pylist():
                    found = [tuple(map(str, r)) for r in make(Rows(*sent.value), *tasks[i])]
                    yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in found], pa.string()) for k in range(len(fields))], fields)

        got = self.spark.range(0, len(tasks), 1, max(1, len(tasks))).mapInArrow(run, ", ".join(f"{f} string" for f in fields))
        return got.select(*(F.col(f).cast(WIDE).alias(f) for f in fields))

    def strips(self, upto: int | None = None) -> list[tuple[int, int]]:
        n = self.n if upto is None else upto
        step = min(wide(self.n), max(64, -(-self.n // 48)))
        return [(a, min(n, a + step)) for a in range(0, n, step)]


def _packed(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Members and ends of groups(g, i), g and i from 1; members of a group stand together, sorted."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            g, i = (b.column(k).to_numpy().astype("<i4").tobytes() for k in range(2))
            yield pa.RecordBatch.from_arrays([pa.array([g], pa.binary()), pa.array([i], pa.binary())], ["g", "i"])

    got = rows.repartition("g").sortWithinPartitions("g", "i").mapInArrow(pack, "g binary, i binary").collect()
    g, i = (np.frombuffer(b"".join(r[k] for r in got), "<i4") for k in range(2))
    return i - 1, np.concatenate([[0], np.flatnonzero(np.diff(g)) + 1, [len(g)]]).astype(np.int64) if len(g) else np.zeros(1, np.int64)


def degrees(spark: SparkSession, sent, n: int) -> np.ndarray:
    """The degree of each member, counted in strips."""
    step = max(64, min(-(-n // 24), BYTES // n))
    starts = list(range(0, n, step))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in b.column(0).to_pylist():
                deg = Rows(*sent.value).strip(starts[at], min(n, starts[at] + step)).sum(axis=1, dtype=np.int64)
                yield pa.RecordBatch.from_arrays([pa.array([at], pa.int64()), pa.array([deg.astype("<i8").tobytes()], pa.binary())], ["at", "deg"])

    got = spark.range(0, len(starts), 1, len(starts)).mapInArrow(count, "at long, deg binary").collect()
    return np.concatenate([np.frombuffer(r.deg, "<i8") for r in sorted(got, key=lambda r: r.at)])


def store(held: DataFrame, group: str, member: str, most: int = WHOLE, pairs: int = PAIRS) -> Dense | None:
    """The graph in rows of bits, or None where there are more than ``most`` vertices or the graph isn't dense."""
    spark = held.sparkSession
    held = kept(held.select(F.col(group).alias("g"), F.col(member).alias("id")).dropna().distinct(), "groups")
    sizes = kept(held.groupBy("g").agg(F.count(F.lit(1)).alias("n")), "sizes").filter("n > 1")
    entries, met = sizes.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0))).first()
    if met < pairs or entries > HELD:
        return None
    held = held.join(sizes.select("g"), "g")  # all that are left have a neighbour
    ids = kept(held.select("id").distinct(), "ids")
    n = ids.count()
    if n > most or n * n > SHARE * met:
        return None
    ids, groups = (kept(dense_ids(df, [c], to), "numbers") for df, c, to in ((ids, "id", "i"), (sizes.select("g"), "g", "k")))
    members, ends = _packed(held.join(ids, "id").join(groups, "g").select("k", "i").toDF("g", "i"))
    first = spark.sparkContext.broadcast((members, ends, np.zeros(n, np.int64)))
    deg = degrees(spark, first, n)
    first.unpersist()
    by = np.lexsort((np.arange(n), deg))
    number = np.empty(n, np.int32)
    number[by] = np.arange(n, dtype=np.int32)
    members, group = number[members], np.repeat(np.arange(len(ends) - 1), np.diff(ends))
    members = members[np.lexsort((members, group))]
    return Dense(spark, n, spark.sparkContext.broadcast((members, ends, deg[by])), deg[by])


def triangles(st: Dense) -> DataFrame:
    """(n): each edge u < v of two strips with the common neighbours after v."""
    step = max(64, min(CELL // (st.n // 8 + 8), -(-st.n // 6)))
    starts = range(0, st.n, step)

    def meet(g: Rows, a: int, b: int) -> Iterator[tuple]:
        left, right = g.bits(a, min(g.n, a + step), b), g.bits(b, min(g.n, b + step), b, upper=True)
        total = 0
        for i, row in enumerate(left):
            at = np.flatnonzero(np.unpackbits(row.view(np.uint8), count=len(right)))
            at = at[at > i] if a == b else at
            for some in _taken(right, at):
                np.bitwise_and(some, row, out=some)
                total += ones(some)
        yield (total,)

    return st.each([(a, b) for a in starts for b in starts if a <= b], meet)


def _taken(rows: np.ndarray, at: np.ndarray | range) -> Iterator[np.ndarray]:
    """Some of the rows, a few at a time, so that what is made of them stays in the cache."""
    step = max(16, (1 << 16) // rows.shape[1])
    for k in range(0, len(at), step):
        yield rows[at[k : k + step]]


def squares(st: Dense) -> DataFrame:
    """(n): the rows of bits of each two vertices meet, as lists of opposite core vertices do; each square is seen from both its diagonals."""

    def meet(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
        total = 0
        for u in range(lo, hi):
            for some in _taken(g.all, np.arange(u + 1, g.n)):
                t = np.bitwise_count(some & g.all[u]).sum(axis=1, dtype=np.int64)
                total += int((t * (t - 1)).sum())
        yield (total,)

    return st.each(st.strips(), meet).agg(F.sum("n").alias("n")).select(F.expr("n div 4").alias("n"))


def cliques(st: Dense) -> DataFrame:
    """(n) of 4-cliques: triangles among the neighbours after each vertex."""

    def among(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
        all_, total = g.all.view(np.uint8), 0
        for u in range(lo, hi):
            own = np.flatnonzero(np.unpackbits(all_[u], count=g.n)[u:]) + u
            near = np.zeros((len(own), -(-len(own) // 64) * 64), bool)
            for a in range(0, len(own), 256):
                near[a : a + 256, : len(own)] = all_[own[a : a + 256, None], own >> 3] >> (7 - (own & 7)).astype(np.uint8) & 1
            near = np.triu(near, 1)
            bits = np.packbits(near, axis=1).view(np.uint64)
            for i in range(len(own)):
                for some in _taken(bits, np.flatnonzero(near[i])):
                    total += ones(some & bits[i])
        yield (total,)

    return st.each(st.strips(), among)


DIVIDED = {"path4": 2, "square": 4, "tailed": 2, "chordal": 4}


def moments(st: Dense) -> DataFrame:
    """One row with the numbers of the patterns that degrees and common neighbours of two vertices tell."""

    def sums(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
        a, d = g.numbers(lo, hi), g.deg
        out = dict.fromkeys(DIVIDED, 0)
        for x in range(0, g.n, wide(g.n)):
            y = min(g.n, x + wide(g.n))
            near, c = a[:, x:y].astype(np.int64), g.times(a, x, y).astype(np.int64)
            met, own = near * c, d[lo:hi, None] - 1
            out["path4"] += int((near * own * (d[None, x:y] - 1) - met).sum())
            out["tailed"] += int((met * (own - 1)).sum())
            out["chordal"] += int((met * (c - 1)).sum())
            c[np.arange(max(lo, x), min(hi, y)) - lo, np.arange(max(lo, x), min(hi, y)) - x] = 0
            out["square"] += int((c * (c - 1) // 2).sum())
        yield tuple(out.values())

    found = st.each(st.strips(), sums, " ".join(DIVIDED)).agg(*(F.sum(c).alias(c) for c in DIVIDED))
    return kept(found.select(*(F.expr(f"{c} div {by}").cast(WIDE).alias(c) for c, by in DIVIDED.items())), "moments")


def houses(st: Dense) -> DataFrame:
    """(n): for each edge of vertices 1 and 2, the third core vertex at 2 and the candidates of the two others, less those that are one vertex.

    With ``t = C`` for the edge, ``A C`` for its paths of three edges, and what two of the three share taken off, that is ``t (A C + 3 - d1 - d2 - 2 t)``.
    """

    def sums(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
        a, d, total = g.numbers(lo, hi, g.kind), g.deg, 0
        c = g.times(a, 0, g.n)
        for x in range(lo, g.n, wide(g.n)):
            y = min(g.n, x + wide(g.n))
            later = a[:, x:y].astype(np.int64) * (np.arange(x, y) > np.arange(lo, hi)[:, None])
            common, paths = c[:, x:y].astype(np.int64), g.times(c, x, y).astype(np.int64)
            total += int((later * common * (paths + 3 - d[lo:hi, None] - d[None, x:y] - 2 * common)).sum())
        yield (total,)

    return st.each(st.strips(), sums)


def _of_degrees(st: Dense, name: str) -> int:
    deg = st.deg.tolist()
    return {"edge": lambda: sum(deg) // 2, "cherry": lambda: sum(d * (d - 1) // 2 for d in deg), "star4": lambda: sum(d * (d - 1) * (d - 2) // 6 for d in deg)}[name]()


def counts(plan: MatchPlan, st: Dense, lists: bool = False) -> DataFrame:
    """(n) of the matches, in some rows; ``lists``: squares by lists that meet."""
    name = shape(plan)
    if name in ("edge", "cherry", "star4"):
        return st.spark.range(1).select(F.lit(str(_of_degrees(st, name))).cast(WIDE).alias("n"))
    if name in DIVIDED and not (lists and name == "square"):
        if "moments" not in st.known:
            st.known["moments"] = moments(st)
        return st.known["moments"].select(F.col(name).alias("n"))
    return {"triangle": triangles, "square": squares, "clique4": cliques, "house": houses}[name](st)


def sides(st: Dense) -> DataFrame:
    """(up, down) of each vertex: its neighbours after and before it."""

    def tell(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
        for u in range(lo, hi):
            row = np.unpackbits(g.all[u].view(np.uint8), count=g.n)
            up = int(row[u:].sum(dtype=np.int64))
            yield up, int(g.deg[u]) - up

    return st.each(st.strips(), tell, "up down").select(F.col("up").cast("long"), F.col("down").cast("long"))


def tailed_rows(st: Dense) -> DataFrame:
    """(rows) of triangles 1 < 2 < 3 with a fourth vertex after 3 that is adjacent to 2."""

    def tell(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
        total = 0
        for b in range(lo, hi):
            row = np.unpackbits(g.all[b].view(np.uint8), count=g.n)
            after = np.flatnonzero(row[b:]) + b
            row[b:] = 0
            low = np.packbits(np.concatenate([row, np.zeros(-g.n % 64, np.uint8)])).view(np.uint64)[: b // 64 + 1]
            done = 0
            for some in _taken(g.all[:, : b // 64 + 1], after):
                first = np.bitwise_count(some & low).sum(axis=1, dtype=np.int64)
                total += int((first * (len(after) - 1 - done - np.arange(len(first)))).sum())
                done += len(first)
        yield (total,)

    return st.each(st.strips(), tell, "rows").agg(F.coalesce(F.sum("rows"), F.lit(0)).cast(WIDE).alias("rows"))


class HouseWalk:
    """The held-blocks run of the house slice by slice, with the slices that ``walk.Walk`` has; each is written to a folder of its own, the unit of restart.

    A slice holds the vertices at 2, which is visited first: n counts the houses of these, and resident those whose core lies in the slice.
    """

    def __init__(self, plan: MatchPlan, store: Dense, per_block: int, percent: int, mode: str = "front_heavy", sink: str | None = None):
        if shape(plan) != "house":
            raise ValueError("the house as it is planned without changes")
        self.store, self.sink, self.per = store, sink or scratch(store.spark, "walk"), per_block
        n_blocks, k = -(-store.n // per_block), len(plan.core)
        self.first = budget.split(max(k + 1, n_blocks * percent // 100), k, mode=mode)[0]
        self.slices = slices.ranges(n_blocks, self.first)

    def run_slice(self, number: int) -> None:
        wide_ = self.per * self.first
        x, y = (number - 1) * wide_, min(self.store.n, number * wide_)

        def sums(g: Rows, lo: int, hi: int) -> Iterator[tuple]:
            a, d = g.numbers(lo, hi, g.kind), g.deg
            c = g.times(a, 0, g.n)
            met, n, resident = a * c, 0, 0
            own = np.arange(lo, hi)[:, None]
            inside = (own >= x) & (own < y)
            some = bool(inside.any())
            held = g.times(np.ascontiguousarray(a[:, x:y]), 0, g.n, slice(x, y)) if some else None  # common neighbours in the slice
            within = np.bitwise_count(g.all[x:y] & _mask(g, x, y)).sum(axis=1, dtype=np.int64)  # neighbours in the slice, of those in it
            for p in range(0, y, wide(g.n)):
                q = min(y, p + wide(g.n))
                at = np.arange(p, q)[None]
                near, common = a[:, p:q].astype(np.int64), c[:, p:q].astype(np.int64)
                da = g.times(met, p, q).astype(np.int64)
                low = near * ((at > own) & (at >= x))  # 1 in the row and 2 in the column
                ca = g.times(c, p, q).astype(np.int64)
                n += int((low * (common * (ca + 3 - d[lo:hi, None] - d[None, p:q]) - da)).sum())
                n -= int((near * ((at < own) & inside) * da).sum())
                if some and q > x:
                    ca, da = (g.times(np.ascontiguousarray(m[:, x:y]), p, q, slice(x, y)).astype(np.int64) for m in (c, met))
                    of = np.where(at >= x, within[np.clip(at - x, 0, None)], 0)
                    resident += int((low * inside * (common * (ca - d[lo:hi, None] - of + 2) - da + held[:, p:q].astype(np.int64))).sum())
                    da = g.times(a * held, p, q).astype(np.int64)
                    resident -= int((near * ((at < own) & (at >= x) & inside) * da).sum())
            yield n, resident

        out = self.store.each(self.store.strips(y), sums, "n resident")
        out = out.agg(*(F.coalesce(F.sum(c), F.lit(0)).cast(WIDE).alias(c) for c in ("n", "resident")))
        out.write.mode("overwrite").parquet(f"{self.sink}/slice={number}")

    def counted(self) -> DataFrame:
        """(n, resident, slice); slices that an earlier run has finished are not run again."""
        for number in range(1, len(self.slices) + 1):
            if not exists(self.store.spark, f"{self.sink}/slice={number}/_SUCCESS"):
                self.run_slice(number)
        schema = f"n {WIDE}, resident {WIDE}, slice int"
        return self.store.spark.read.schema(schema).parquet(self.sink) if self.slices else self.store.spark.createDataFrame([], schema)


def _mask(g: Rows, x: int, y: int) -> np.ndarray:
    row = np.zeros(-(-g.n // 64) * 64, np.uint8)
    row[x:y] = 1
    return np.packbits(row).view(np.uint64)
