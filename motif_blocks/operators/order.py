"""The order of data vertices by degree, then id, and stored graphs in it.

Two forms of the order exist. ``rank_vertices`` gives dense ranks: a range partitioning on (degree, id), the size of each partition, and
offsets by a join with that small table, so that no single task sorts all. ``Store`` uses a key of
its own, ``degree * 2^40 + id``, which sorts in the same way, needs no sort at all and contains the id.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import scratch, shuffles_dropped

ID_BITS = 40
SMALL = 1 << 21  # vertices whose degrees are broadcast (about 100 MB); with more, edges are shuffled to them
MANY = 1 << 20  # edges from which on a written store counts as large


def kept(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written to the shared folder and read back: computed once, and its lineage ends there, as do its shuffle files."""
    path = scratch(df.sparkSession, tag)
    with shuffles_dropped(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def free(df: DataFrame, name: str) -> str:
    """``name``, or with underscores behind it what no column of ``df`` is called."""
    while name.lower() in {c.lower() for c in df.columns}:
        name += "_"
    return name


def arcs_of(edges: DataFrame) -> DataFrame:
    """Each edge in both directions: (s, d)."""
    return edges.select(F.explode(F.array(F.struct(F.col("u").alias("s"), F.col("v").alias("d")), F.struct(F.col("v").alias("s"), F.col("u").alias("d")))).alias("e")).select("e.s", "e.d")


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("deg"))


def dense_ids(df: DataFrame, by: list[str], name: str) -> DataFrame:
    """``df`` with ``name`` = 1, 2, ... in the order of ``by``, in two passes over a range partitioning.

    The sorted partitions are written once to the shared folder, so that both passes see the same ones: a range partitioning
    that is computed twice may be cut elsewhere. Only a row per partition is ever in one place.
    """
    own = {c: free(df, c) for c in ("part", "place")}
    parts = df.repartitionByRange(*by).sortWithinPartitions(*by).select("*", F.spark_partition_id().alias(own["part"]), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias(own["place"]))
    parts = kept(parts, "order")
    sizes = parts.groupBy(F.col(own["part"]).alias("p")).agg(F.count(F.lit(1)).alias("n"))
    ahead = sizes.select("p", F.coalesce(F.sum("n").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    ranked = parts.join(F.broadcast(ahead.select(F.col("p").alias(own["part"]), F.col("before").alias(free(df, "before")))), own["part"])
    return ranked.select(*(F.col(f"`{c}`") for c in df.columns), (F.col(own["place"]) + F.col(free(df, "before")) + 1).alias(name))


def rank_vertices(edges: DataFrame) -> DataFrame:
    """(id, deg, rank), rank from 1 by degree and id."""
    return dense_ids(degrees(edges), ["deg", "id"], "rank")


def relabel(edges: DataFrame, ranks: DataFrame) -> DataFrame:
    """Edges between ranks, smaller first: the orientation from low to high."""
    r = ranks.select("id", "rank")
    both = edges.join(r.toDF("u", "ru"), "u").join(r.toDF("v", "rv"), "v")
    return both.select(F.least("ru", "rv").alias("u"), F.greatest("ru", "rv").alias("v"))


def orient(edges: DataFrame, ranks: DataFrame) -> DataFrame:
    """(s, d) from low to high rank."""
    return relabel(edges, ranks).select(F.col("u").alias("s"), F.col("v").alias("d"))


def key_of(deg: Column, vid: Column) -> Column:
    good = (vid >= 0) & (vid < (1 << ID_BITS)) & (deg < (1 << (62 - ID_BITS)))
    return F.when(good, deg * (1 << ID_BITS) + vid).otherwise(F.raise_error(F.lit("ids must be below 2^40; use dense ranks")).cast("long"))


def id_of(key: Column) -> Column:
    return key.bitwiseAND((1 << ID_BITS) - 1)


@dataclass(frozen=True)
class Store:
    """A graph in rank order: ``up(s, d)`` holds each edge from low to high key."""

    up: DataFrame
    large: bool = False

    @property
    def arcs(self) -> DataFrame:
        return arcs_of(self.up.toDF("u", "v"))

    @property
    def vertices(self) -> DataFrame:
        return self.up.select(F.explode(F.array("s", "d")).alias("v")).distinct()

    @property
    def lists(self) -> DataFrame:
        """(v, nbrs): whole adjacency lists, sorted."""
        return self.arcs.groupBy(F.col("s").alias("v")).agg(F.sort_array(F.collect_list("d")).alias("nbrs"))

    @property
    def up_lists(self) -> DataFrame:
        """(v, nbrs): the part of each list after the vertex; O(sqrt(edges)) entries at most."""
        return self.up.groupBy(F.col("s").alias("v")).agg(F.sort_array(F.collect_list("d")).alias("nbrs"))


def store(edges: DataFrame, once: bool = False) -> Store:
    """Key both ends by degree; two joins, no sort. ``once`` writes it, for plans that read it several times, with degrees broadcast where they are few."""
    edges = kept(edges, "edges") if once else edges
    keyed = degrees(edges).select("id", key_of(F.col("deg"), F.col("id")).alias("k"))
    if once:
        keyed = kept(keyed, "keys")
        keyed = F.broadcast(keyed) if keyed.count() <= SMALL else keyed
    both = edges.join(keyed.toDF("u", "ku"), "u").join(keyed.toDF("v", "kv"), "v")
    up = both.select(F.least("ku", "kv").alias("s"), F.greatest("ku", "kv").alias("d"))
    return Store(up := kept(up, "store"), up.count() >= MANY) if once else Store(up)
