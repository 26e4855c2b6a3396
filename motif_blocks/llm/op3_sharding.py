"""Sharding by size-tiered compaction, with DataFrame operations only.

A store is a folder of immutable shards and a log of manifests. ``append`` writes each arrival as a
small shard; ``compact`` merges runs of shards of one size tier into shards of about the target
size. Either writes its files first and then commits the list of live shards as the next version
by renaming a finished file to a name that must not exist yet; a reader sees the old or the new
list, and files of a failed attempt are never listed.

Sizes are bytes of text, so that plans don't depend on compression. Shard lists go through window
functions; only their number, one row for some MB of data, is ever held in one place.

The columns of the data are committed with each version, so that a store can be opened anywhere. A later ``append`` may bring further
columns; rows that lack one read as null there. A column whose type changes is refused. ``vacuum`` removes what no
kept version names.

Defined cases: null texts count 0 bytes; rows with a null doc_id arrive in batch -1; repeated rows are
kept; an empty table commits a version without shards; further columns are kept as they are, but those
named like the store's own (arrival, shard, write_id) come back as data_arrival and so on.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import CLEANUP, delete, free_name, fresh_path, parallelism, table

ARRIVAL_ROWS = 250  # rows of one arrival
TARGET_BYTES = 64 << 20  # bytes of text of a finished shard
TASK_BYTES = 64 << 20  # of text for each task that writes
FANOUT = 4  # runs of one tier that are worth a merge
OWN = ("arrival", "shard", "write_id")
MANIFEST = "write_id string, shard string, bytes long, docs long, tier int, first_arrival long"


class ShardStore:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root

    # manifests

    def _path(self, p: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(p)

    def version(self) -> int:
        fs = self._path(self.root).getFileSystem(self.spark._jsc.hadoopConfiguration())
        d = self._path(f"{self.root}/manifests")
        names = [x.getPath().getName() for x in fs.listStatus(d)] if fs.exists(d) else []
        return max([int(n[1:]) for n in names if n[:1] == "v"], default=0)

    def manifest(self, version: int | None = None) -> DataFrame:
        v = self.version() if version is None else version
        return self.spark.read.schema(MANIFEST).parquet(f"{self.root}/manifests/v{v:010d}/shards")

    def schema(self, version: int | None = None) -> StructType:
        """The columns of the data as of a version."""
        v = self.version() if version is None else version
        text = self.spark.read.text(f"{self.root}/manifests/v{v:010d}/schema", wholetext=True).first()
        return StructType.fromDDL(text[0])

    def _commit(self, shards: DataFrame, version: int, schema: StructType) -> int:
        """Version number ``version`` or an error if somebody else has committed it."""
        tmp = f"{self.root}/pending/{uuid.uuid4().hex}"
        shards.coalesce(1).write.parquet(f"{tmp}/shards")
        ddl = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
        self.spark.range(1).select(F.lit(ddl)).coalesce(1).write.text(f"{tmp}/schema")
        jvm = self.spark._jvm
        fc = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._path(self.root).toUri(), self.spark._jsc.hadoopConfiguration())
        fc.mkdir(self._path(f"{self.root}/manifests"), jvm.org.apache.hadoop.fs.permission.FsPermission.getDirDefault(), True)
        options = self.spark.sparkContext._gateway.new_array(jvm.org.apache.hadoop.fs.Options.Rename, 1)
        options[0] = jvm.org.apache.hadoop.fs.Options.Rename.NONE
        fc.rename(self._path(tmp), self._path(f"{self.root}/manifests/v{version:010d}"), options)
        return version

    # data

    def _write(self, df: DataFrame, sizes: DataFrame) -> str:
        """Immutable files data/write_id=.../shard=...; one task holds whole shards, of about ``TASK_BYTES`` in all."""
        keys, total = sizes.agg(F.count(F.lit(1)), F.sum("bytes")).first()
        tasks = max(1, min(keys, max(4 * parallelism(self.spark), -(-(total or 0) // TASK_BYTES))))
        write_id, conf = uuid.uuid4().hex, self.spark.conf
        before = conf.get(CLEANUP, None)
        conf.set(CLEANUP, "true")
        try:
            out = df.repartition(tasks, "shard")
            out.write.option("compression", "zstd").partitionBy("shard").parquet(f"{self.root}/data/write_id={write_id}")
        finally:
            conf.unset(CLEANUP) if before is None else conf.set(CLEANUP, before)
        return write_id

    def _files(self, live: DataFrame, version: int) -> DataFrame:
        """All rows of the writes that hold a live shard; there is one write for each operation."""
        data, writes = f"{self.root}/data", [r.write_id for r in live.select("write_id").distinct().collect()]
        schema = StructType(self.schema(version).fields).add("write_id", "string").add("shard", "string")
        if not writes:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).option("basePath", data).parquet(*(f"{data}/write_id={w}" for w in writes))

    def read(self, version: int | None = None) -> DataFrame:
        """Rows of the live shards, with write_id and shard."""
        v = self.version() if version is None else version
        live = self.manifest(v)
        return self._files(live, v).join(live.select("write_id", "shard"), ["write_id", "shard"], "left_semi")

    # operations

    def append(self, rows: DataFrame, arrival) -> int:
        """Each distinct value of the ``arrival`` column becomes a small immutable shard."""
        rows = rows.withColumn(spot := free_name(rows, "arrival_of_row"), arrival.cast("long"))
        for c in [c for c in rows.columns if c.lower() in OWN]:
            rows = rows.withColumnRenamed(c, free_name(rows, f"data_{c}"))
        tagged = rows.withColumnRenamed(spot, "arrival").withColumn("shard", F.format_string("a%d", "arrival"))
        sizes = tagged.groupBy("shard", "arrival").agg(F.sum(F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")).alias("bytes"), F.count(F.lit(1)).alias("docs"))
        v = self.version()
        schema = self.schema(v) if v else StructType()
        known = {f.name.lower(): f.dataType for f in schema}
        for f in tagged.drop("shard").schema:
            if known.setdefault(f.name.lower(), f.dataType).simpleString() != f.dataType.simpleString():
                raise ValueError(f"column {f.name} is {known[f.name.lower()].simpleString()} in the store")
        schema = StructType([*schema, *(f for f in tagged.drop("shard").schema if f.name.lower() not in {x.name.lower() for x in schema})])
        write_id = self._write(tagged, sizes)
        new = sizes.select(F.lit(write_id).alias("write_id"), "shard", "bytes", "docs", tier_of("bytes").alias("tier"), F.col("arrival").alias("first_arrival"))
        return self._commit(self.manifest(v).union(new) if v else new, v + 1, schema)

    def plan(self, target: int = TARGET_BYTES, fanout: int = FANOUT) -> DataFrame:
        """The live shards with the shard that each goes to; runs that are too few or full stay."""
        live = self.manifest()
        run = Window.partitionBy("tier").orderBy("first_arrival", "shard").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        group = live.filter(F.col("bytes") < target).withColumn("grp", F.floor((F.sum("bytes").over(run) - F.col("bytes")) / F.lit(target)).cast("long"))
        sized = group.withColumn("runs", F.count(F.lit(1)).over(Window.partitionBy("tier", "grp")))
        return sized.filter(F.col("runs") >= fanout).withColumn("into", F.concat(F.lit("m"), F.min("first_arrival").over(Window.partitionBy("tier", "grp")).cast("string"), F.lit("t"), F.col("tier").cast("string")))

    def compact(self, target: int = TARGET_BYTES, fanout: int = FANOUT) -> int:
        """One round; returns the new version, or the old one if no tier has a run to merge."""
        v = self.version()
        plan = self.plan(target, fanout)
        merged = plan.groupBy("into", "tier").agg(F.sum("bytes").alias("bytes"), F.sum("docs").alias("docs"), F.min("first_arrival").alias("first_arrival"))
        if not merged.head(1):
            return v
        files = self._files(plan, v)
        into = free_name(files, "into")
        moved = files.join(plan.select("write_id", "shard", F.col("into").alias(into)), ["write_id", "shard"]).drop("write_id", "shard").withColumnRenamed(into, "shard")
        write_id = self._write(moved, merged)
        stay = self.manifest(v).join(plan.select("write_id", "shard"), ["write_id", "shard"], "left_anti").select("write_id", "shard", "bytes", "docs", "tier", "first_arrival")
        new = merged.select(F.lit(write_id).alias("write_id"), F.col("into").alias("shard"), "bytes", "docs", tier_of("bytes").alias("tier"), "first_arrival")
        return self._commit(stay.union(new), v + 1, self.schema(v))

    def vacuum(self, keep: int = 1) -> int:
        """Deletes manifests but the last ``keep`` and the writes that none of these names; returns how many writes went. Not beside a running operation."""
        last = self.version()
        kept = range(max(1, last - keep + 1), last + 1)
        live = {r.write_id for v in kept for r in self.manifest(v).select("write_id").distinct().collect()}
        fs = self._path(self.root).getFileSystem(self.spark._jsc.hadoopConfiguration())
        names = lambda d: [x.getPath().getName() for x in fs.listStatus(self._path(d))] if fs.exists(self._path(d)) else []
        gone = [n for n in names(f"{self.root}/data") if n.startswith("write_id=") and n.removeprefix("write_id=") not in live]
        for n in names(f"{self.root}/manifests"):
            if n[:1] == "v" and int(n[1:]) not in kept:
                delete(self.spark, f"{self.root}/manifests/{n}")
        for n in gone:
            delete(self.spark, f"{self.root}/data/{n}")
        return len(gone)


def tier_of(size):
    """Sizes that differ by less than four times share a tier: half the number of binary digits."""
    return F.floor((F.length(F.bin(F.col(size))) - 1) / 2).cast("int")


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents arrive in batches of consecutive ids, are compacted once and read back by the manifest."""
    docs = table(spark, sf_dir, "documents")
    store = ShardStore(spark, fresh_path(spark, "op3"))
    store.append(docs, F.coalesce(F.floor(F.col("doc_id") / ARRIVAL_ROWS), F.lit(-1)))
    version = store.compact()
    live = store.manifest(version).select("write_id", "shard", F.col("bytes").alias("shard_bytes"), F.col("docs").alias("shard_docs"))
    rows = store.read(version).join(live, ["write_id", "shard"])
    return rows.select("doc_id", "arrival", "shard", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "shard_bytes", "shard_docs")


QUERIES = {"op3_sharding": op3_sharding}
ORACLES = {
    "op3_sharding": f"""
WITH d AS (
  SELECT doc_id, coalesce(CAST(floor(doc_id / {ARRIVAL_ROWS}.0) AS BIGINT), -1) AS arrival, CAST(coalesce(strlen(text), 0) AS BIGINT) AS n_bytes FROM documents
), a AS (
  SELECT arrival, CAST(sum(n_bytes) AS BIGINT) AS bytes, count(*) AS docs, CAST(floor((length(bin(CAST(sum(n_bytes) AS BIGINT))) - 1) / 2.0) AS INT) AS tier FROM d GROUP BY arrival
), g AS (
  SELECT *, CAST(floor((sum(bytes) OVER (PARTITION BY tier ORDER BY arrival, 'a' || arrival ROWS UNBOUNDED PRECEDING) - bytes) / {TARGET_BYTES}.0) AS BIGINT) AS grp FROM a WHERE bytes < {TARGET_BYTES}
), r AS (
  SELECT *, count(*) OVER w AS runs, min(arrival) OVER w AS first_arrival, sum(bytes) OVER w AS sb, sum(docs) OVER w AS sd FROM g WINDOW w AS (PARTITION BY tier, grp)
), m AS (SELECT * FROM r WHERE runs >= {FANOUT})
SELECT d.doc_id, d.arrival, CASE WHEN m.arrival IS NULL THEN 'a' || d.arrival ELSE 'm' || m.first_arrival || 't' || m.tier END AS shard, d.n_bytes,
  CAST(coalesce(m.sb, a.bytes) AS BIGINT) AS shard_bytes, CAST(coalesce(m.sd, a.docs) AS BIGINT) AS shard_docs
FROM d JOIN a USING (arrival) LEFT JOIN m ON m.arrival = d.arrival
"""
}
