"""The held-blocks run: level-1 slices one after the other, and deeper levels fetched by what the slice leads to.

The graph is stored once in blocks of the vertex order. A slice of blocks is held; frontiers say level by level which further vertices can stand
where, and only their records are fetched, once for all classes that ask for them (merged) or for each class by itself.
Matches are joined from what has been fetched, never from the whole graph: those inside the slice from its own records, those
that leave it from the fetched levels. Each slice is written to a folder of its own, which is the unit of restart.

At most the records of one slice and of its frontiers are held; below level 1 the windows of a level are counted by the budget,
while Spark's tasks go over them at once.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.orderings import ShapeClass
from ..plans.plan import MatchPlan
from ..session import drop, exists, scratch
from . import budget, engine, slices
from .order import arcs_of


@dataclass(frozen=True)
class BlockStore:
    """arcs(block, s, d) in block order, for ids that are dense ranks; ``per_block`` vertices in a block."""

    path: str
    per_block: int
    vertices: int
    spark: SparkSession = field(repr=False)

    @property
    def n_blocks(self) -> int:
        return -(-self.vertices // self.per_block)

    def block_of(self, v: Column) -> Column:
        return F.floor((v - 1) / self.per_block).cast("long")

    @property
    def arcs(self) -> DataFrame:
        return self.spark.read.schema("block long, s long, d long").parquet(self.path)

    def held(self, lo: int, hi: int) -> DataFrame:
        """The records of a slice of blocks; row groups of others are skipped by their statistics."""
        return self.arcs.filter(F.col("block").between(lo, hi))

    def fetched(self, wanted: DataFrame) -> DataFrame:
        """The records of ``wanted(v, classes)``: blocks that hold none of them are left out before vertices are looked at."""
        blocks = wanted.select(self.block_of(F.col("v")).alias("block")).distinct()
        near = self.arcs.join(blocks, "block", "left_semi")
        return near.join(wanted.withColumnRenamed("v", "s"), "s").select("s", "d", "classes")


def write_blocks(edges: DataFrame, vertices: int, per_block: int, files: int | None = None) -> BlockStore:
    """Store ``edges(u, v)`` between ranks 1..vertices."""
    spark = edges.sparkSession
    path = scratch(spark, "blocks")
    at = arcs_of(edges).select(F.floor((F.col("s") - 1) / per_block).cast("long").alias("block"), "s", "d")
    dealt = at.repartitionByRange(files, "block", "s") if files else at.repartitionByRange("block", "s")
    dealt.sortWithinPartitions("block", "s", "d").write.parquet(path)
    return BlockStore(path, per_block, vertices, spark)


@dataclass(frozen=True)
class Held:
    """What ``engine.complete`` asks of a store, over fetched records only."""

    arcs: DataFrame

    @property
    def lists(self) -> DataFrame:
        return self.arcs.groupBy(F.col("s").alias("v")).agg(F.sort_array(F.collect_list("d")).alias("nbrs"))

    @property
    def up_lists(self) -> DataFrame:
        return self.arcs.filter("d > s").groupBy(F.col("s").alias("v")).agg(F.sort_array(F.collect_list("d")).alias("nbrs"))


def _class_matches(cls: ShapeClass, order: tuple[int, ...], arcs: list[DataFrame], start: DataFrame, all_vertices: DataFrame) -> DataFrame:
    """p1..pk from ``start(v)``; ``arcs[l]`` are the records fetched for level l + 1."""
    df, done = start.select(F.col("v").alias(f"p{order[0]}")), [order[0]]
    for pos in order[1:]:
        near = [q for q in reversed(done) if cls.joined(q, pos)]
        if not near:
            df = df.crossJoin(all_vertices.select(F.col("v").alias(f"p{pos}")))
        for i, q in enumerate(near):
            a = arcs[done.index(q)].select(F.col("s").alias(f"p{q}"), F.col("d").alias(f"p{pos}")).filter(F.col(f"p{q}") < F.col(f"p{pos}") if q < pos else F.col(f"p{q}") > F.col(f"p{pos}"))
            df = df.join(a, [f"p{q}"] if not i else [f"p{q}", f"p{pos}"])
        for q in done:
            a, b = sorted((q, pos))
            df = df.filter(F.col(f"p{a}") < F.col(f"p{b}"))
        done.append(pos)
    return df.select(*(f"p{i}" for i in range(1, cls.size + 1)))


class Walk:
    """A run of ``plan`` over ``store`` with ``total`` blocks of memory. ``merge=False`` fetches for one class after the other."""

    def __init__(self, plan: MatchPlan, store: BlockStore, total: int, threads: int = 1, mode: str = "front_heavy", merge: bool = True, sink: str | None = None):
        self.plan, self.store = plan, store
        self.k = len(plan.core)
        self.shares = budget.split(max(self.k + 1, total), self.k, threads, mode)
        self.groups = [list(range(len(plan.classes)))] if merge else [[c] for c in range(len(plan.classes))]
        self.sink = sink or scratch(store.spark, "walk")
        self.slices = slices.ranges(store.n_blocks, self.shares[0])

    def _write(self, df: DataFrame, tag: str, held: list[str]) -> DataFrame:
        path = scratch(self.store.spark, tag)
        df.write.parquet(path)
        held.append(path)
        return self.store.spark.read.schema(df.schema).parquet(path)

    def frontiers(self, lo: int, hi: int, group: list[int], held: list[str]) -> tuple[list[DataFrame], list[DataFrame]]:
        """For each level (v, classes), the merged frontier of ``group``, and the records fetched for it."""
        marks = F.array(*(F.lit(c) for c in group))
        records = [self._write(self.store.held(lo, hi).select("s", "d", marks.alias("classes")), "slice", held)]
        wanted = [records[0].select(F.col("s").alias("v"), "classes").distinct()]
        forests = {c: {level: (pos, parent) for level, pos, parent in self.plan.forest(c)} for c in group}
        for level in range(2, self.k + 1):
            near = []
            for c in group:
                pos, parent = forests[c][level]
                if parent is None:
                    near.append(self.store.arcs.select(F.col("s").alias("v")).distinct().select("v", F.lit(c).alias("c")))
                    continue
                above = self.plan.order[parent - 1] < pos
                own = records[parent - 1].filter(F.array_contains("classes", c)).filter(F.col("d") > F.col("s") if above else F.col("d") < F.col("s"))
                near.append(own.select(F.col("d").alias("v"), F.lit(c).alias("c")))
            merged = reduce(DataFrame.unionByName, near).groupBy("v").agg(F.collect_set("c").alias("classes"))
            wanted.append(self._write(merged, "frontier", held))
            records.append(self._write(self.store.fetched(wanted[-1]), "records", held))
        return wanted, records

    def schedule(self) -> DataFrame:
        """(slice, level, candidates, blocks, windows): what each level-1 slice leads to, over all classes."""
        spark, rows = self.store.spark, []
        for number, (lo, hi) in enumerate(self.slices, 1):
            held: list[str] = []
            wanted, _ = self.frontiers(lo, hi, list(range(len(self.plan.classes))), held)
            block = self.store.block_of(F.col("v"))
            each = [w.select(F.lit(level).alias("level"), "v", block.alias("b")) for level, w in enumerate(wanted, 1)]
            found = reduce(DataFrame.unionByName, each).groupBy("level").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("b").alias("b"), F.count_distinct(F.when(~F.col("b").between(lo, hi), F.col("b"))).alias("new"))
            for r in found.collect():  # a row for each level
                new = r.b if r.level == 1 else r.new
                rows.append((number, r.level, r.n, r.b, max(1, -(-new // self.shares[r.level - 1]))))
            for path in held:
                drop(spark, path)
        return spark.createDataFrame(rows, "slice int, level int, candidates long, blocks long, windows long")

    def run_slice(self, number: int, counts: bool = False) -> None:
        """Write the matches whose first vertex lies in the slice to the sink; ``counts``: how many there are, without making them."""
        lo, hi = self.slices[number - 1]
        held: list[str] = []
        parts = []
        for group in self.groups:
            _, records = self.frontiers(lo, hi, group, held)
            inside = records[0].filter(self.store.block_of(F.col("d")).between(lo, hi))
            lists = Held(reduce(DataFrame.unionByName, (r.select("s", "d") for r in records)).distinct() if self.k > 1 else records[0].select("s", "d"))
            found = []
            for c in group:
                cls = self.plan.classes[c]
                own = [r.filter(F.array_contains("classes", c)) for r in records]
                start, every = records[0].select(F.col("s").alias("v")).distinct(), self.store.arcs.select(F.col("s").alias("v")).distinct()
                here = _class_matches(cls, self.plan.order, [inside] * self.k, start, start)
                leaving = ~reduce(lambda a, b: a & b, (self.store.block_of(F.col(f"p{i}")).between(lo, hi) for i in range(1, self.k + 1)))
                beyond = _class_matches(cls, self.plan.order, own, start, every).filter(leaving)
                both = here.withColumn("resident", F.lit(True)).unionByName(beyond.withColumn("resident", F.lit(False)))
                found.append(engine.expand(cls, both))
            parts.append((engine.completions if counts else engine.complete)(self.plan, reduce(DataFrame.unionByName, found), lists))
        if counts:
            each = reduce(DataFrame.unionByName, (p.select("n", "resident") for p in parts))
            out = each.agg(*(F.coalesce(F.sum(n), F.lit(0)).cast("long").alias(to) for n, to in ((F.col("n"), "n"), (F.when(F.col("resident"), F.col("n")), "resident"))))
        else:
            out = reduce(DataFrame.unionByName, parts)
        out.write.mode("overwrite").parquet(self._folder(number, counts))
        for path in held:
            drop(self.store.spark, path)

    def _folder(self, number: int, counts: bool) -> str:
        return f"{self.sink}-counts/slice={number}" if counts else f"{self.sink}/slice={number}"

    def _run(self, counts: bool) -> None:
        """Slices that an earlier run has finished are not run again."""
        for number in range(1, len(self.slices) + 1):
            if not exists(self.store.spark, f"{self._folder(number, counts)}/_SUCCESS"):
                self.run_slice(number, counts)

    def counted(self) -> DataFrame:
        """(n, resident, slice): the matches of each slice and those of them inside it."""
        self._run(True)
        schema = "n long, resident long, slice int"
        return self.store.spark.read.schema(schema).parquet(f"{self.sink}-counts") if self.slices else self.store.spark.createDataFrame([], schema)

    def run(self) -> DataFrame:
        """k1..kn, resident and slice of all matches."""
        self._run(False)
        schema = ", ".join([f"k{v} long" for v in self.plan.pattern.vertices] + ["resident boolean", "slice int"])
        if not self.slices:
            return self.store.spark.createDataFrame([], schema)
        return self.store.spark.read.schema(schema).parquet(self.sink)
