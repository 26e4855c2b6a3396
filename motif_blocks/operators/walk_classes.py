"""The held-blocks run of the house over classes of members with the same neighbours, by counts.

Slices are those of the members' own order, so that a class may have members in several of them. A house (1, 2, 3, 4, 5) has the core 1 - 2 - 3, with 1 before 2, vertex 4
between 1 and 3, and vertex 5 between 1 and 2. For members of the classes a, b and c at 1, 2 and 3 the two others can be chosen in
``(t(a, c) - 2 n - 1) (t(a, b) - 2 - n) - (t(a, b, c) - 1 - 2 n)`` ways: ``t`` are the members that all these classes have as neighbours, themselves among them, and ``n`` is 1
where a and c are adjacent. Sums over b are taken for each (a, c), and what three classes have in common is counted from the side of the fourth, so that no list and no match is held.

A slice holds the vertices at 2, which is visited first. Each is written to a folder of its own, which is the unit of restart. One reading serves all shape classes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.plan import MatchPlan, prepare
from ..session import exists, scratch
from . import budget, slices
from .order import dense_ids, kept
from .twins import WIDE, Twins, before, closed, own_members, size_of


def fits(plan: MatchPlan) -> bool:
    return plan == prepare("house")


class HouseWalk:
    """Houses of a graph of classes, with the slices that ``walk.Walk`` has on the graph of members."""

    def __init__(self, plan: MatchPlan, store: Twins, per_block: int, percent: int, mode: str = "front_heavy", sink: str | None = None):
        if not fits(plan):
            raise ValueError("the house as it is planned without changes")
        self.spark, self.store = store.up.sparkSession, store
        self.sink = sink or scratch(self.spark, "walk")
        self.arcs = closed(store)
        deg = self.arcs.select(F.col("s").alias("key"), "ds").distinct()
        ranks = kept(dense_ids(own_members(store).join(deg, "key").select("ds", "id", "key"), ["ds", "id"], "rank"), "ranks")
        n_blocks = -(-ranks.count() // per_block)
        k = len(plan.core)
        first = budget.split(max(k + 1, n_blocks * percent // 100), k, mode=mode)[0]
        self.slices = slices.ranges(n_blocks, first)
        block = F.floor((F.col("rank") - 1) / per_block)
        self.own = kept(ranks.select("key", "id", F.floor(block / first).cast("int").alias("slice")), "members")
        self.sizes = kept(self.own.groupBy("key", "slice").agg(F.count(F.lit(1)).alias("m")), "sizes")
        self.lower = kept(self._lower(), "lower")

    def _sent(self, df: DataFrame) -> DataFrame:
        return F.broadcast(df) if self.store.few else df

    def _dealt(self, df: DataFrame, by: str) -> DataFrame:
        return df.repartition(4 * self.spark.sparkContext.defaultParallelism, by) if self.store.few else df

    def _lower(self) -> DataFrame:
        """(a, b, slice, l, li): pairs of a member of ``a`` before one of ``b`` in the slice; ``li`` with both in it."""
        m = self.sizes
        apart = self.arcs.filter("dd < ds").select(F.col("d").alias("a"), F.col("s").alias("b")).join(m.toDF("b", "slice", "mb"), "b").join(m.toDF("a", "slice", "ma"), ["a", "slice"], "left")
        apart = apart.select("a", "b", "slice", (size_of(F.col("a")) * F.col("mb")).alias("l"), (F.coalesce("ma", F.lit(0)) * F.col("mb")).alias("li"))
        all_ = before(self.arcs, self.own.select("key", "id")).join(self.own.select("id", "slice"), "id").select("d", "s", "slice", F.col("n").alias("l"), F.lit(0).cast("long").alias("li"))
        same = before(self.arcs, self.own).select("d", "s", "slice", F.lit(0).cast("long").alias("l"), F.col("n").alias("li"))
        tied = all_.unionByName(same).groupBy(F.col("d").alias("a"), F.col("s").alias("b"), "slice").agg(F.sum("l").alias("l"), F.sum("li").alias("li"))
        return apart.unionByName(tied).filter("l > 0")

    def run_slice(self, number: int) -> None:
        """Write (n, resident) of the houses whose vertex 2 lies in the slice."""
        at, none = number - 1, F.lit(0).cast("long")
        low = self.lower.filter(F.col("slice") == at).drop("slice")
        m = self.sizes.filter(F.col("slice") == at).select("key", "m")
        pairs = self.arcs.select(F.col("s").alias("a"), F.col("d").alias("b"))
        # each pair of adjacent classes with what both have in common, in the slice and in all
        held = self._dealt(pairs, "b").join(self._sent(low), ["a", "b"], "left").join(self._sent(m.withColumnRenamed("key", "a")), "a", "left")
        third = held.join(self._sent(pairs.toDF("b", "w")), "b").join(self._sent(pairs.toDF("a", "w")), ["a", "w"], "left_semi")
        common = third.groupBy("b", "w").agg(F.sum(size_of(F.col("a"))).alias("t"), *(F.coalesce(F.sum(c), none).alias(to) for c, to in (("m", "ti"), ("l", "p"), ("li", "pi"))))
        common = kept(common, "common")
        size = size_of(F.col("w")).cast(WIDE)
        fourth = common.agg(*(F.coalesce(F.sum((size * F.col(p) * (F.col(t) - 2)).cast(WIDE)), F.lit(0)).cast(WIDE).alias(to) for p, t, to in (("p", "t", "n"), ("pi", "ti", "resident"))))

        edges = kept(pairs.join(common.select(F.col("b").alias("a"), F.col("w").alias("b"), (F.col("t") - 2).alias("x")), ["a", "b"]).join(low, ["a", "b"], "left").fillna(0, ["l", "li"]), "pairs")
        top = edges.agg(F.max("l"), F.max("x"), F.max(size_of(F.col("a"))), F.count_distinct("a")).first()
        kind = "long" if not top[0] or top[0] * max(1, top[1]) * top[2] * top[3] < 1 << 62 else WIDE
        rows = self._dealt(edges, "a").join(self._sent(pairs.toDF("b", "c").join(m.withColumnRenamed("key", "c"), "c", "left").fillna(0, ["m"])), "b")
        taken = (F.col("c") == F.col("a")).cast("long") + (F.col("c") == F.col("b")).cast("long")
        v = {"v": F.col("l").cast(kind) * (size_of(F.col("c")) - taken), "vi": F.col("li").cast(kind) * (F.col("m") - taken)}
        sums = [F.sum(value).alias(to) for to, value in v.items()] + [F.sum(value * F.col("x")).alias(f"{to}x") for to, value in v.items()]
        ends = rows.groupBy("a", "c").agg(F.sum(size_of(F.col("b"))).alias("t"), F.max((F.col("a") == F.col("b")).cast("long")).alias("near"), *sums)
        t, near = F.col("t").cast(WIDE), F.col("near")

        def of(to: str):
            own, by = F.col(to).cast(WIDE), F.col(f"{to}x").cast(WIDE)
            return ((t - 2 * near - 1) * (by - near * own) + (1 + 2 * near) * own).cast(WIDE)

        two = ends.agg(*(F.coalesce(F.sum(of(to)), F.lit(0)).cast(WIDE).alias(name) for to, name in (("v", "n2"), ("vi", "resident2"))))
        out = two.crossJoin(fourth).select((F.col("n2") - F.col("n")).cast(WIDE).alias("n"), (F.col("resident2") - F.col("resident")).cast(WIDE).alias("resident"))
        out.write.mode("overwrite").parquet(f"{self.sink}/slice={number}")

    def counted(self) -> DataFrame:
        """(n, resident, slice); slices that an earlier run has finished are not run again."""
        for number in range(1, len(self.slices) + 1):
            if not exists(self.spark, f"{self.sink}/slice={number}/_SUCCESS"):
                self.run_slice(number)
        schema = f"n {WIDE}, resident {WIDE}, slice int"
        return self.spark.read.schema(schema).parquet(self.sink) if self.slices else self.spark.createDataFrame([], schema)
