"""Near-duplicate vectors by NN-descent.

1. Equal vectors of a label form one point with a weight.
2. First neighbour lists: points that share the signs of some random projections meet in chunks of bounded size, in several tables, half of them with
   projections around the label's mean; a label has as many signs and tables as its size asks for. The best ``K`` of each point are kept.
3. Rounds of refinement: around each point its neighbours and those that have it as a neighbour are joined with each other, so that
   neighbours of neighbours become candidates; whatever beats a list's worst entry goes in.
4. Edges at or over the threshold give connected parts. A list whose K entries all reach the threshold is saturated: there may be more. Lists are then
   enlarged by a further pass of 2 and 3 in which points of one part are no candidates for each other, so that each list gets K more entries from
   outside its part; that goes on until no pass links two parts.
5. All links of a point lie in its part. Members of a part are compared block against block, which gives exact counts and no pairs.
6. An audit takes a bounded number of points, compares them with all of their label, and gives the recall of links and of
   links inside a component. Below the goal all points of each label are compared, block against block: the exact way for what descent has missed,
   quadratic in the size of a label.

Similarities are taken in double precision from the stored values throughout.

Defined cases: vectors that are null, empty, zero or hold null or non-finite entries, rows without label, and rows without vec_id link with
nothing; vectors of other length don't compare; repeated rows are vectors of their own; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, components, materialize, table

THRESHOLD = 0.93
K = 10
ROUNDS = 2
PASSES = 6  # of enlarging
PLANES = 20  # at most, for a table
TABLES = 64  # at most, for a label
MISS = 0.02  # chance that a pair at the threshold shares no table, by which a label's tables are chosen
CHUNK = 512  # points that meet in a chunk of a table
AROUND = 96  # points that are joined around one
BLOCK = 512  # points of a block, or of a tile of a wide one, when all are compared
WIDE = 1 << 20  # values of a wide block, which large labels get
AUDIT = 256
GOAL = 1.0


def _class_id():
    return F.xxhash64(F.col("label"), F.size("embedding"), F.col("embedding"))


def _valid():
    whole = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.col("label").isNotNull() & F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & whole & F.exists("embedding", lambda x: x != 0)


def points(rows: DataFrame) -> DataFrame:
    """cid, space (label and length), rep, weight, unit: the distinct usable vectors, at unit length."""
    first = rows.filter(_valid()).withColumn("cid", _class_id()).groupBy("cid").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("weight"), F.first("label").alias("label"), F.first("embedding").alias("embedding"))
    scaled = first.withColumn("x", F.expr("transform(embedding, e -> cast(e as double) / array_max(transform(embedding, z -> abs(cast(z as double)))))"))
    unit = scaled.withColumn("unit", F.expr("transform(x, e -> e / sqrt(aggregate(x, 0D, (s, z) -> s + z * z)))"))
    return unit.select("cid", F.xxhash64("label", F.size("embedding")).alias("space"), "rep", "weight", "unit")


def _matrix(column: pa.Array) -> np.ndarray:
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).reshape(n, -1) if n else np.zeros((0, 1))


def _groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[list[tuple]]:
    """Rows of neighbours in a sorted partition that agree in the first ``keys`` columns."""
    held: list[tuple] = []
    for batch in batches:
        cols = [c.to_pylist() if not pa.types.is_list(c.type) else list(_lists(c)) for c in batch.columns]
        for row in zip(*cols, strict=True):
            if held and held[0][:keys] != row[:keys]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def _lists(column: pa.Array) -> Iterator[np.ndarray]:
    values, ends = column.flatten().to_numpy(zero_copy_only=False), np.cumsum(np.asarray(column.value_lengths()))
    for a, b in zip(np.concatenate([[0], ends[:-1]]), ends, strict=True):
        yield values[a:b]


def _edges(found: list[tuple]) -> pa.RecordBatch:
    cols = [np.concatenate(c) for c in zip(*found, strict=True)] if found else [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
    return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["u", "v", "sim"])


def _best(ids: np.ndarray, parts: np.ndarray, x: np.ndarray, k: int, worst: np.ndarray | None = None) -> tuple:
    """For each row of ``x`` its ``k`` best of other parts, over ``worst`` where that is given."""
    sim = x @ x.T
    sim[parts[:, None] == parts[None, :]] = -2
    k = min(k, len(ids) - 1)
    top = np.argpartition(sim, -k, axis=1)[:, -k:]
    got = np.take_along_axis(sim, top, axis=1)
    keep = got > (-2 if worst is None else worst[:, None])
    return np.repeat(ids, keep.sum(axis=1)), ids[top][keep], got[keep]


def _in_chunks(k: int, with_worst: bool):
    """The best entries within each chunk of rows (two keys, cid, part, unit, and worst)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, n = [], 0
        for rows in _groups(batches, 2):
            if len(rows) < 2:
                continue
            ids, parts = (np.array([r[c] for r in rows], np.int64) for c in (2, 3))
            worst = np.array([r[5] for r in rows]) if with_worst else None
            found.append(_best(ids, parts, np.stack([r[4] for r in rows]), k, worst))
            n += len(found[-1][0])
            if n > 100_000:
                yield _edges(found)
                found, n = [], 0
        yield _edges(found)

    return run


def frames(vectors: DataFrame, threshold: float) -> DataFrame:
    """space, bits, tables, mean: signs for a label's size, tables for its signs, and its mean vector."""
    hit = 1 - float(np.arccos(threshold)) / np.pi  # chance that one sign agrees at the threshold
    wanted = F.ceil(F.log2(F.count(F.lit(1)) / 256))
    bits = vectors.groupBy("space").agg(F.greatest(F.lit(2), F.least(F.lit(PLANES), wanted)).cast("long").alias("bits"))
    tables = F.least(F.lit(TABLES), 2 * F.ceil(F.lit(float(np.log(MISS))) / F.log(1 - F.pow(F.lit(hit), "bits")))).cast("long")
    each = vectors.select("space", F.posexplode("unit").alias("at", "x")).groupBy("space", "at").agg(F.avg("x").alias("x"))
    mean = each.groupBy("space").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "x"))), lambda e: e["x"]).alias("mean"))
    return bits.withColumn("tables", tables).join(mean, "space")


def first_lists(vectors: DataFrame, frame: DataFrame, k: int, seed: int) -> DataFrame:
    """Best entries of each point among those of its chunks that are not of its part."""

    def codes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            unit, mean, space, bits, tables = batch.column(2), batch.column(5), *(batch.column(i).to_numpy() for i in (1, 3, 4))
            sizes = np.asarray(unit.value_lengths())
            out: list = [None] * len(sizes)
            for d, t in {*zip(sizes.tolist(), tables.tolist(), strict=True)}:
                planes = np.random.default_rng([seed, d]).standard_normal((TABLES * PLANES, d))[: t * PLANES].T
                own = np.flatnonzero((sizes == d) & (tables == t))
                at = pa.array(own)
                side = (_matrix(unit.take(at)) @ planes).reshape(len(own), t, PLANES)
                side[:, ::2] -= (_matrix(mean.take(at)) @ planes).reshape(len(own), t, PLANES)[:, ::2]
                sign = side > 0
                code = (sign @ (1 << np.arange(PLANES)) & (1 << bits[own, None]) - 1) + (np.arange(t) << 24)
                for i, row in zip(own.tolist(), code, strict=True):
                    out[i] = row
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(space), pa.array(out, pa.list_(pa.int64()))], ["cid", "space", "codes"])

    rows = vectors.select("cid", "space", "unit").join(frame, "space").select("cid", "space", "unit", "bits", "tables", "mean")
    coded = rows.mapInArrow(codes, "cid long, space long, codes array<long>").select("cid", F.explode("codes").alias("code"), "space").withColumn("bucket", F.xxhash64("space", "code"))
    size = coded.groupBy("bucket").agg(F.ceil(F.count(F.lit(1)) / CHUNK).alias("salts"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("bucket", "salts")
    dealt = coded.join(size, "bucket").select("cid", "bucket", F.pmod(F.xxhash64("cid", "bucket"), F.col("salts")).alias("salt"))
    full = dealt.join(vectors.select("cid", "part", "unit"), "cid").select("bucket", "salt", "cid", "part", "unit")
    return full.repartition("bucket", "salt").sortWithinPartitions("bucket", "salt", "cid").mapInArrow(_in_chunks(k, False), "u long, v long, sim double")


def kept_lists(edges: DataFrame, k: int) -> DataFrame:
    """(u, list): the best k entries, each neighbour once."""
    return edges.groupBy("u").agg(F.collect_set(F.struct("sim", "v")).alias("all")).select("u", F.slice(F.sort_array("all", asc=False), 1, k).alias("list"))


def refined(lists: DataFrame, vectors: DataFrame, k: int) -> DataFrame:
    """Candidates from neighbours of neighbours that beat the worst entry of a list."""
    worst = lists.select(F.col("u").alias("cid"), F.when(F.size("list") < k, F.lit(-2.0)).otherwise(F.expr("array_min(list).sim")).alias("worst"))
    flat = lists.select("u", F.explode("list.v").alias("v"))
    around = flat.select(F.col("u").alias("c"), F.col("v").alias("cid")).union(flat.select(F.col("v").alias("c"), F.col("u").alias("cid"))).distinct()
    size = around.groupBy("c").agg(F.ceil(F.count(F.lit(1)) / AROUND).alias("salts"))
    body = vectors.select("cid", "part", "unit").join(worst, "cid", "left").select("cid", "part", "unit", F.coalesce("worst", F.lit(-2.0)).alias("worst"))
    rows = around.join(size, "c").select("c", F.pmod(F.xxhash64("cid", "c"), F.col("salts")).alias("salt"), "cid").join(body, "cid").select("c", "salt", "cid", "part", "unit", "worst")
    return rows.repartition("c", "salt").sortWithinPartitions("c", "salt", "cid").mapInArrow(_in_chunks(k, True), "u long, v long, sim double")


def descended(vectors: DataFrame, frame: DataFrame, k: int, rounds: int, seed: int, scratch: Scratch) -> DataFrame:
    """Refined lists of ``vectors(cid, space, part, unit)``, without entries of the own part."""
    lists = scratch.write(kept_lists(first_lists(vectors, frame, k, seed), k), "op1-lists")
    for _ in range(rounds):
        old = lists.select("u", F.explode("list").alias("e")).select("u", "e.v", "e.sim")
        lists = scratch.write(kept_lists(old.union(refined(lists, vectors, k).select("u", "v", "sim")), k), "op1-lists")
    return lists


def enlarged(vectors: DataFrame, threshold: float, k: int, rounds: int, scratch: Scratch) -> DataFrame:
    """(cid, part): passes of descent, each with the parts of the last one, until no list is saturated or no parts are linked."""
    frame = scratch.write(frames(vectors, threshold), "op1-frames")
    home = vectors.select("cid", F.col("cid").alias("part"))
    for turn in range(PASSES):
        own = scratch.write(vectors.join(home, "cid").select("cid", "space", "part", "unit"), "op1-parted")
        lists = descended(own, frame, k, rounds, 17 + turn, scratch)
        links = lists.select("u", F.explode("list").alias("e")).filter(F.col("e.sim") >= threshold).select("u", F.col("e.v").alias("v"))
        ends = [own.select(F.col("cid").alias(c), F.col("part").alias(name)) for c, name in (("u", "a"), ("v", "b"))]
        joins = scratch.write(links.join(ends[0], "u").join(ends[1], "v").select("a", "b").distinct(), "op1-joins")
        if not joins.head(1):
            break
        home = scratch.write(merged(home, joins), "op1-home")
        if not lists.filter((F.size("list") >= k) & (F.expr("array_min(list).sim") >= threshold)).head(1):
            break
    return home

def compared(members: DataFrame, threshold: float, group: str) -> DataFrame:
    """(u, v, links) over ``members(space, cid, unit, weight, part)``, each compared with all of its ``group`` (part or space), block against block.

    Rows without v: the weight of other members within the threshold of u. Rows with v: u and v name two parts with a
    link between them, as a forest over the parts of two blocks and so never more rows than members.
    """
    bound = F.greatest(F.lit(BLOCK), F.least(F.col("n") / 16, F.lit(WIDE) / F.col("dim")))
    size = members.groupBy(F.col(group).alias("g")).agg(F.count(F.lit(1)).alias("n"), F.first(F.size("unit")).alias("dim")).filter("n > 1").select("g", F.ceil(F.col("n") / bound).cast("int").alias("blocks"))
    own = members.withColumn("g", F.col(group)).join(size, "g").withColumn("b", F.pmod(F.xxhash64("cid"), F.col("blocks")).cast("int"))
    meet = own.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = meet.select("g", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), "cid", "unit", "weight", (F.col("b") > F.col("o")).cast("int").alias("side"), "part")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _groups(batches, 3):
            ids, weight, side = (np.array([r[c] for r in group]) for c in (3, 5, 6))
            names, part = np.unique(np.array([r[7] for r in group], np.int64), return_inverse=True)
            x, same = np.stack([r[4] for r in group]), group[0][1] == group[0][2]
            links, top = np.zeros(len(ids), np.int64), np.arange(len(names))
            left, right = (np.arange(len(ids)),) * 2 if same else (np.flatnonzero(side == 0), np.flatnonzero(side == 1))
            for a in (left[k : k + BLOCK] for k in range(0, len(left), BLOCK)):
                for b in (right[k : k + BLOCK] for k in range(0, len(right), BLOCK)):
                    m, n = np.nonzero(x[a] @ x[b].T >= threshold)
                    m, n = a[m], b[n]
                    m, n = m[m != n], n[m != n]
                    np.add.at(links, m, weight[n])
                    if not same:
                        np.add.at(links, n, weight[m])
                    apart = part[m] != part[n]
                    if apart.any():
                        top = _lowest(top, part[m[apart]], part[n[apart]])
            moved, seen = np.flatnonzero(top != np.arange(len(top))), np.flatnonzero(links)
            u, v = np.concatenate([ids[seen], names[moved]]), np.concatenate([np.zeros(len(seen), np.int64), names[top[moved]]])
            none = np.concatenate([np.ones(len(seen), bool), np.zeros(len(moved), bool)])
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v, mask=none), pa.array(np.concatenate([links[seen], np.zeros(len(moved), np.int64)]), mask=~none)], ["u", "v", "links"])

    dealt = rows.repartition("g", "i", "j").sortWithinPartitions("g", "i", "j", "cid")
    return dealt.mapInArrow(run, "u long, v long, links long")


def _lowest(top: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """``top``, the least index that each index is connected to, after the further edges (a, b)."""
    while True:
        new = top.copy()
        low = np.minimum(top[a], top[b])
        for end in (a, b):
            np.minimum.at(new, end, low)
            np.minimum.at(new, top[end], low)
        new = new[new]
        if (new == top).all():
            return top
        top = new


def merged(home: DataFrame, joins: DataFrame) -> DataFrame:
    """``home(cid, part)`` with the parts that ``joins(a, b)`` links as one."""
    return home.join(components(joins).withColumnRenamed("node", "part"), "part", "left").select("cid", F.coalesce("component_id", "part").alias("part"))


def audited(vectors: DataFrame, counts: DataFrame, home: DataFrame, threshold: float, scratch: Scratch, size: int = AUDIT) -> float:
    """Recall of ``size`` points, by comparing them with all: of links by number, or of links within a part of ``home``, whichever is less."""
    chosen = vectors.orderBy(F.xxhash64("cid", F.lit("audit"))).limit(size).select("cid", "space", "unit").collect()
    ids, space = np.array([r.cid for r in chosen], np.int64), np.array([r.space for r in chosen], np.int64)
    by_space = {s: (ids[space == s], np.array([r.unit for r in chosen if r.space == s])) for s in set(space.tolist())}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own, at = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            found = []
            for s, (asked, q) in by_space.items():
                mine = np.flatnonzero(at == s)
                if len(mine):
                    sim = q @ _matrix(batch.column(2).take(pa.array(mine))).T
                    a, b = np.nonzero((sim >= threshold) & (asked[:, None] != own[mine][None, :]))
                    found.append((asked[a], own[mine][b], sim[a, b]))
            yield _edges(found)

    seen = scratch.write(vectors.select("cid", "space", "unit").mapInArrow(run, "u long, v long, sim double"), "op1-audit")
    true = seen.join(vectors.select(F.col("cid").alias("v"), "weight"), "v").groupBy("u").agg(F.sum("weight").alias("n"))
    row = true.join(counts.withColumnRenamed("cid", "u"), "u", "left").agg(F.sum("n"), F.sum(F.least(F.coalesce("links", F.lit(0)), "n"))).first()
    ends = [home.select(F.col("cid").alias(c), F.col("part").alias(f"{c}_part")) for c in ("u", "v")]
    inside = seen.join(ends[0], "u").join(ends[1], "v").agg(F.count(F.lit(1)), F.count_if(F.col("u_part") == F.col("v_part"))).first()
    return min(row[1] / row[0] if row[0] else 1.0, inside[1] / inside[0] if inside[0] else 1.0)


def near_duplicates(rows: DataFrame, threshold: float = THRESHOLD, k: int = K, rounds: int = ROUNDS, goal: float = GOAL) -> DataFrame:
    """vec_id, n_links, component_id, kept for each row of ``rows(vec_id, embedding, label)``; audited_recall of the whole."""
    scratch = Scratch(rows.sparkSession)
    rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", "label")
    vectors = scratch.write(points(rows), "op1-points")
    home = enlarged(vectors, threshold, k, rounds, scratch)

    def links_of(group: str) -> tuple[DataFrame, DataFrame]:
        members = scratch.write(vectors.join(home, "cid").select("space", "cid", "unit", "weight", "part"), "op1-members")
        found = scratch.write(compared(members, threshold, group), "op1-found")
        return found.filter("v is null").groupBy(F.col("u").alias("cid")).agg(F.sum("links").alias("links")), found.filter("v is not null").select(F.col("u").alias("a"), F.col("v").alias("b"))

    counts, _ = links_of("part")
    recall = audited(vectors, counts, home, threshold, scratch)
    if recall < goal:
        counts, joins = links_of("space")
        home = scratch.write(merged(home, joins), "op1-home")
        recall = audited(vectors, counts, home, threshold, scratch)
        if recall < goal:
            raise RuntimeError(f"audited recall {recall} is below {goal}")
    grouped = vectors.select("cid", "rep", "weight").join(home, "cid")
    least = grouped.groupBy("part").agg(F.min("rep").alias("component_id"))
    done = grouped.join(least, "part").join(counts, "cid", "left").select("cid", "component_id", (F.col("weight") - 1 + F.coalesce("links", F.lit(0))).alias("links"))
    done, _ = materialize(done, "op1-done")
    scratch.clear()
    out = rows.select("vec_id", F.when(_valid(), _class_id()).alias("cid")).join(done, "cid", "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), component.eqNullSafe(F.col("vec_id")).alias("kept"), F.lit(float(recall)).alias("audited_recall"))


def op1_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


QUERIES = {"op1_nn_descent": op1_nn_descent}
ORACLES = {
    "op1_nn_descent": f"""
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS x FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda e: e IS NULL OR NOT isfinite(e))) = 0 AND len(list_filter(embedding, lambda e: e <> 0)) > 0
), p AS (SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.x, b.x) >= {THRESHOLD}),
r AS (SELECT vec_id, vec_id AS z FROM embeddings UNION SELECT r.vec_id, p.y FROM r JOIN p ON r.z = p.x),
c AS (SELECT vec_id, min(z) AS component_id FROM r GROUP BY vec_id),
n AS (SELECT x, count(*) AS n FROM p GROUP BY x)
SELECT e.vec_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_links, c.component_id, e.vec_id = c.component_id AS kept, CAST(1.0 AS DOUBLE) AS audited_recall
FROM embeddings e JOIN c USING (vec_id) LEFT JOIN n ON n.x = e.vec_id
"""
}
