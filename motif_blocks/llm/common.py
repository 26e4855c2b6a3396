"""What the training-data operators share: durable intermediates, table access, connected components."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BATCH_ROWS = 1000  # whole texts travel to Python workers in batches of so many rows
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_own_root: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir); a temporary one only in local mode."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _own_root:
        _own_root.append(tempfile.mkdtemp(prefix="motif_blocks_"))
    return f"file://{_own_root[0]}"


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"


def _fs(spark: SparkSession, path: str):
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    return jpath.getFileSystem(spark._jsc.hadoopConfiguration()), jpath


def delete(spark: SparkSession, path: str) -> None:
    fs, jpath = _fs(spark, path)
    fs.delete(jpath, True)


def materialize(df: DataFrame, tag: str, partition_by: list[str] | None = None) -> tuple[DataFrame, str]:
    """Write to the shared folder and read back: lineage ends there and survives lost executors.

    The shuffle files of the write are dropped as soon as it has ended, so that a chain of
    stages holds one stage's shuffle at a time.
    """
    spark = df.sparkSession
    path = fresh_path(spark, tag)
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        writer = df.write.option("compression", "zstd")
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path), path


class Scratch:
    """Folders of one operator's intermediates, deleted when what was read from them is written elsewhere."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, []

    def write(self, df: DataFrame, tag: str) -> DataFrame:
        back, path = materialize(df, tag)
        self.paths.append(path)
        return back

    def clear(self) -> None:
        for path in self.paths:
            delete(self.spark, path)
        self.paths.clear()


def small_batches(spark: SparkSession) -> None:
    """Keep Arrow batches of whole texts small, in workers and beside the heap. A setting of the session, free to change at run time."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(name)) > BATCH_ROWS or int(spark.conf.get(name)) <= 0:
        spark.conf.set(name, BATCH_ROWS)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def free_name(df: DataFrame, name: str) -> str:
    """``name``, or with underscores behind it what no column of ``df`` is called."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def parallelism(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def components(edges: DataFrame, max_rounds: int = 40) -> DataFrame:
    """(node, component_id) for every node of ``edges(a, b)`` with an edge to another; component_id is the smallest node reachable.

    Alternates the two star contractions: each node hands its larger neighbours to its smallest
    one, then its smaller ones. Every round is written to the shared folder; nothing but a
    row count and a checksum comes to the driver. Long chains halve with each round.
    """
    spark = edges.sparkSession
    pair = [F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")]
    cur, path = materialize(edges.filter("a != b").select(*pair).distinct(), "cc")

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first())

    seen = mark(cur)
    for _ in range(max_rounds):
        if not seen[0]:
            break
        both = cur.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(cur.select(F.col("lo"), F.col("hi")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        # larger neighbours of u go to the smallest node around u
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).filter("hi != lo").distinct()
        # then u and its smaller neighbours go to the smallest of these
        floor = large.groupBy("hi").agg(F.min("lo").alias("m"))
        step = large.join(floor, "hi")
        small = step.select(F.col("lo").alias("hi"), F.col("m").alias("lo")).union(step.select("hi", F.col("m"))).filter("hi != lo").distinct()
        nxt, nxt_path = materialize(small, "cc")
        now = mark(nxt)
        delete(spark, path)
        cur, path = nxt, nxt_path
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError("components did not settle")
    return cur.select(F.col("hi").alias("node"), F.col("lo").alias("component_id")).union(cur.select("lo", "lo").distinct())
