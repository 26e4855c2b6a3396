"""Streams that are read to their end (availableNow) into Parquet; results equal batch SQL on the same rows."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.growth import new_matches
from ..plans.pattern import parse
from ..session import scratch, table
from ..sources import graphs

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str):
    def keep(fn):
        QUERIES[fn.__name__], ORACLES[fn.__name__] = fn, sql
        return fn

    return keep


def events(s: SparkSession, d: str) -> DataFrame:
    """The events table as a stream, with event time as a timestamp."""
    return s.readStream.schema(table(s, d, "events").schema).parquet(f"{d}/event[s].parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, s: SparkSession) -> DataFrame:
    """Run an append-mode stream over all there is; what it has written, as a table."""
    path = scratch(s, "stream")
    df.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/checkpoint").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema(df.schema).parquet(f"{path}/out")


def by_batch(df: DataFrame, s: SparkSession, each: Callable[[DataFrame, int, str], None], mode: str = "update") -> str:
    """Run ``each(rows, batch, folder)`` for every micro-batch; each writes below its own batch number, so a repeat overwrites."""
    path = scratch(s, "stream")
    df.writeStream.foreachBatch(lambda rows, batch: each(rows, batch, path)).option("checkpointLocation", f"{path}/checkpoint").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return path


_day = "strftime({}, '%Y-%m-%d %H:%M:%S')"


def _stamp(c):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


@query(f"WITH w AS (SELECT time_bucket(INTERVAL '1 hour', ts) AS b, event_type, count(*) AS n FROM events GROUP BY 1, 2) SELECT {_day.format('b')} AS start, event_type, n FROM w WHERE b + INTERVAL '1 hour' <= (SELECT max(ts) - INTERVAL '10 minutes' FROM events)")
def stream_tumbling(s, d):
    w = events(s, d).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(w.select(_stamp(F.col("window.start")).alias("start"), "event_type", "n"), s)


@query(f"WITH w AS (SELECT time_bucket(INTERVAL '1 hour', ts) - k * INTERVAL '1 hour' AS b, count(*) AS n FROM events CROSS JOIN (SELECT unnest([0, 1]) AS k) GROUP BY 1) SELECT {_day.format('b')} AS start, n FROM w WHERE b + INTERVAL '2 hours' <= (SELECT max(ts) - INTERVAL '10 minutes' FROM events)")
def stream_sliding(s, d):
    w = events(s, d).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return drained(w.select(_stamp(F.col("window.start")).alias("start"), "n"), s)


@query(f"WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o), g AS (SELECT user_id, k, min(ts) AS lo, max(ts) AS hi, count(*) AS n FROM n GROUP BY 1, 2) SELECT user_id, {_day.format('lo')} AS start, n FROM g WHERE hi + INTERVAL '30 minutes' <= (SELECT max(ts) - INTERVAL '10 minutes' FROM events)")
def stream_session(s, d):
    w = events(s, d).withWatermark("ts", "10 minutes").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(w.select("user_id", _stamp(F.col("session_window.start")).alias("start"), "n"), s)


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_dedup(s, d):
    """Every event arrives twice; the second one is dropped."""
    twice = events(s, d).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return drained(twice.select("event_id", "event_type"), s).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p.event_id AS purchase, v.event_id AS seen FROM events p JOIN events v ON p.user_id = v.user_id AND p.event_type = 'purchase' AND v.event_type = 'view' AND v.ts BETWEEN p.ts - INTERVAL '10 minutes' AND p.ts")
def stream_join(s, d):
    p = events(s, d).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "10 minutes")
    v = events(s, d).filter("event_type = 'view'").select(F.col("event_id").alias("seen"), F.col("user_id").alias("vu"), F.col("ts").alias("vt")).withWatermark("vt", "10 minutes")
    near = F.expr("pu = vu AND vt BETWEEN pt - INTERVAL 10 MINUTES AND pt")
    return drained(p.join(v, near).select("purchase", "seen"), s)


@query("SELECT (SELECT count(*) FROM events WHERE ts < TIMESTAMP '2024-01-16') AS late, (SELECT count(*) FROM events WHERE ts >= TIMESTAMP '2024-01-16') AS kept")
def stream_late(s, d):
    """The later half of the events comes first, in two files, so that the watermark of a finished batch has passed the other half when it comes."""
    path, all_ = scratch(s, "late"), table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    cut = F.lit("2024-01-16").cast("timestamp")
    after = F.col("ts") >= cut
    for name, part in (("a", after & (F.col("event_id") % 2 == 0)), ("b", after & (F.col("event_id") % 2 == 1)), ("c", ~after)):
        all_.filter(part).coalesce(1).write.parquet(f"{path}/{name}")
        time.sleep(1.1)  # files are taken in the order of their times
    rows = s.readStream.schema(all_.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
    hours = rows.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("at"), "n")
    out = by_batch(hours, s, lambda df, b, p: df.write.mode("overwrite").parquet(f"{p}/out/batch={b}"))
    kept = s.read.parquet(f"{out}/out").groupBy("at").agg(F.max("n").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("kept"))
    return kept.crossJoin(all_.agg(F.count(F.lit(1)).alias("total"))).select((F.col("total") - F.col("kept")).alias("late"), "kept")


_prefix = f"e AS ({graphs.SQL['G6']}), t AS (SELECT greatest((a.u + a.v) % 3, (b.u + b.v) % 3, (c.u + c.v) % 3) AS batch FROM e a JOIN e b ON a.v = b.u JOIN e c ON c.u = a.u AND c.v = b.v)"


@query(f"WITH {_prefix} SELECT k AS batch, count(*) FILTER (WHERE t.batch <= k) AS total FROM t CROSS JOIN (SELECT unnest([0, 1, 2]) AS k) GROUP BY k")
def stream_tri_inc(s, d):
    """A running total of triangles as edges arrive in three batches: each batch adds those that need a new edge."""
    path = scratch(s, "edges")
    e = graphs.edges(s, d, "G6").withColumn("batch", (F.col("u") + F.col("v")) % 3)
    e.write.parquet(f"{path}/all")
    kept = s.read.parquet(f"{path}/all")
    for k in range(3):
        kept.filter(F.col("batch") == k).coalesce(1).write.parquet(f"{path}/arrivals/{k}")
        time.sleep(1.1)
    rows = s.readStream.schema("u long, v long, batch long").option("maxFilesPerTrigger", 1).parquet(f"{path}/arrivals/*")

    def add(df: DataFrame, b: int, p: str) -> None:
        df.select(F.col("u").alias("s"), F.col("v").alias("d"), F.lit(b).cast("long").alias("seq")).write.mode("overwrite").parquet(f"{p}/state/part={b}")
        state = s.read.parquet(*(f"{p}/state/part={i}" for i in range(b + 1)))
        new_matches(parse("triangle"), state, "seq", b - 1).agg(F.count(F.lit(1)).alias("n")).withColumn("batch", F.lit(b).cast("long")).write.mode("overwrite").parquet(f"{p}/out/step={b}")

    out = s.read.parquet(f"{by_batch(rows, s, add, 'append')}/out").select("batch", "n")
    later = out.withColumn("batch", F.explode(F.sequence("batch", F.lit(2).cast("long"))))
    return later.groupBy("batch").agg(F.sum("n").alias("total"))


@query("SELECT user_id, count(*) AS n, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def stream_state(s, d):
    """Events and kinds of events of each user, in state that grows with the kinds only."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, kinds = state.get if state.exists else (0, "")
        seen = set(kinds.split(",")) - {""}
        for pdf in batches:
            n += len(pdf)
            seen |= set(pdf["event_type"])
        state.update((n, ",".join(sorted(seen))))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "kinds": [len(seen)]})

    rows = events(s, d).select("user_id", "event_type").groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, kinds long", "n long, kinds string", "update", GroupStateTimeout.NoTimeout)
    out = by_batch(rows, s, lambda df, b, p: df.write.mode("overwrite").parquet(f"{p}/out/batch={b}"))
    return s.read.parquet(f"{out}/out").groupBy("user_id").agg(F.max_by("n", "batch").alias("n"), F.max_by("kinds", "batch").alias("kinds"))
