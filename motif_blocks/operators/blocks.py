"""Stored graphs: adjacency records cut into blocks along the vertex order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .order import arcs_of, dense_ids


def adjacency(edges: DataFrame) -> DataFrame:
    """(vid, deg, nbrs): records of a graph whose ids are ranks."""
    lists = arcs_of(edges).groupBy(F.col("s").alias("vid")).agg(F.sort_array(F.collect_list("d")).alias("nbrs"))
    return lists.select("vid", F.size("nbrs").alias("deg"), "nbrs")


def split_long(adj: DataFrame, cap: int) -> DataFrame:
    """(vid, piece, nbrs): lists in pieces of at most ``cap`` entries."""
    cut = F.transform(F.sequence(F.lit(0), F.floor((F.size("nbrs") - 1) / cap).cast("int")), lambda i: F.slice("nbrs", i * cap + 1, F.lit(cap)))
    return adj.select("vid", F.posexplode(cut).alias("piece", "nbrs"))


def pack(pieces: DataFrame, target: int) -> DataFrame:
    """(block, vid, piece, nbrs): neighbouring records share a block of about ``target`` entries.

    The prefix sum is taken in two passes: sizes of ranges of 2^16 vertices, then within each range.
    """
    size = F.size("nbrs") + 1
    sized = pieces.withColumns({"w": size.cast("long"), "range": F.floor(F.col("vid") / (1 << 16))})
    ahead = sized.groupBy("range").agg(F.sum("w").alias("rw")).withColumn("before", F.coalesce(F.sum("rw").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    within = Window.partitionBy("range").orderBy("vid", "piece").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    at = F.col("before") + F.sum("w").over(within) - F.col("w")
    return sized.join(ahead.drop("rw"), "range").withColumn("block", F.floor(at / target).cast("long")).select("block", "vid", "piece", "nbrs")


def by_count(vertices: DataFrame, per_block: int, rank: str = "rank") -> Column:
    """The block of a vertex where each block holds ``per_block`` vertices."""
    return F.floor((F.col(rank) - 1) / per_block).cast("long")


def block_graph(edges: DataFrame, block_of) -> DataFrame:
    """(b1, b2), b1 <= b2: blocks that an edge joins; loops stay, since one block may serve several levels."""
    b = edges.select(block_of(F.col("u")).alias("a"), block_of(F.col("v")).alias("b"))
    return b.select(F.least("a", "b").alias("b1"), F.greatest("a", "b").alias("b2")).distinct()


def check_monotone(blocks: DataFrame) -> DataFrame:
    """Records whose block is below that of the record before them in vertex order: none in a sound store.

    Each range of vertices is checked by itself, and its first record against the last of the range before.
    """
    r = blocks.select("vid", "piece", "block").withColumn("range", F.floor(F.col("vid") / (1 << 16)))
    w = Window.partitionBy("range").orderBy("vid", "piece")
    inside = r.withColumn("prev", F.lag("block").over(w)).filter("prev > block").select("vid", "piece", "block")
    at = F.struct("vid", "piece")
    ends = r.groupBy("range").agg(F.min_by(F.struct("vid", "piece", "block"), at).alias("first"), F.max_by("block", at).alias("last"))
    edge = ends.withColumn("prev", F.lag("last").over(Window.orderBy("range"))).filter("prev > first.block").select("first.*")
    return inside.union(edge)


def write(blocks: DataFrame, path: str, files: int = 8) -> None:
    """Parquet in block order, so that row groups can be skipped by their block statistics."""
    blocks.repartitionByRange(files, "block").sortWithinPartitions("block", "vid", "piece").write.mode("overwrite").parquet(path)


def ranked_blocks(edges: DataFrame, per_block: int) -> tuple[DataFrame, DataFrame]:
    """(ranked edges, vertex blocks) of a graph with plain ids."""
    from .order import degrees

    ranks = dense_ids(degrees(edges), ["deg", "id"], "rank")
    return ranks, ranks.select("id", "rank", by_count(ranks, per_block).alias("block"))
