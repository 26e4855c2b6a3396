"""N-gram Jaccard join over a token-group matrix.

Documents are sets of word shingles, compared by 64-bit hashes. Two documents link when their Jaccard
similarity reaches the threshold; the result is the class of each document under links.

1. Documents with equal sets form one row of all that follows.
2. Similar documents are partitioned into groups. Min-hash bands name some leaders each for their documents, which join those
   that they link with (checked on the sets themselves). Copies of one text may be too far from each other though all are near the text itself;
   so the document whose shingles are the most common around a leader leads in a second round. Large classes of these links are groups,
   and so are the other documents of a band, linked or not; all are cut to bounded numbers of members and shingles.
3. The matrix has a row for each token and group in which some member's prefix holds the token. A prefix holds a
   document's rarest shingles, as many as it can miss and one more; the order comes from a counting sketch of
   all shingles, whose size is bounded, and may be any order without changing the result.
4. A document is a query for each group that shares a prefix token, has fitting sizes and holds other classes than its own; of two groups only
   one asks the other. Each group stores the union of its tokens with their holders; only where the overlap with the union reaches what a link
   needs are the members' overlaps counted, all at once. One link for each class of members is enough, so that large groups of near copies never give pairs.

Groups with many queries are salted. Texts are read again where sets are compared; links, classes and sketches are never
gathered but for the sketch of bounded size.

Defined cases: texts that are null or without words have an empty set and stay alone; fewer words than a shingle make one shingle
of all; repeated rows are linked copies; a null doc_id is never a component_id unless all of the component are null; an empty table
gives an empty result; further columns are ignored (``one_of_each`` keeps them).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, components, free_name, materialize, small_batches, table

SHINGLE = 5
PERCENT = 80
GROUP = 512  # documents of a group
GROUP_SHINGLES = 1 << 20  # and their shingles
QUERIES_A_TASK = 256
BANDS, BAND_ROWS = 5, 2
LEADERS = 2  # of each band, so that a document that misses one leader of its copies meets another
MANY = 8  # queries of a leader from which a more central one is looked for
SAMPLE = 256  # least shingle hashes of a document by which that is judged
NO_ID = -(1 << 62)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_ODD = 0x9E3779B97F4A7C15
_BYTES = np.random.default_rng(77003).integers(1, 2**63, 256, dtype=np.uint64)
_SEEDS = np.random.default_rng(9151).integers(1, 2**63, BANDS * BAND_ROWS, dtype=np.uint64)
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers: list[np.ndarray] = []


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * _M1
    h = (h ^ (h >> np.uint64(27))) * _M2
    return h ^ (h >> np.uint64(31))


def shingles(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the word shingles."""
    data = _LOWER[np.frombuffer((text or "").encode(), np.uint8)]
    word = np.concatenate([[False], ~_SPACE[data], [False]])
    edge = np.flatnonzero(word[1:] != word[:-1])
    first, last = edge[::2], edge[1::2]
    if not len(first):
        return np.zeros(0, np.uint64)
    n = len(data)
    if not _powers or len(_powers[0]) < n:
        room = max(1 << 15, 1 << n.bit_length())
        _powers[:] = [np.concatenate([[np.uint64(1)], np.cumprod(np.full(room - 1, b, np.uint64))]) for b in (_ODD, pow(_ODD, -1, 1 << 64))]
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(_BYTES[data] * _powers[0][:n], out=sums[1:])
    words = _mix((sums[last] - sums[first]) * _powers[1][first] + (last - first).astype(np.uint64))
    size = min(size, len(words))
    h = np.full(len(words) - size + 1, np.uint64(size))
    for j in range(size):
        h = h * np.uint64(_ODD) + words[j : len(words) - size + 1 + j]
    return np.unique(_mix(h))


def class_of(s: np.ndarray) -> int:
    """64-bit name of a set, the same for equal sets."""
    with np.errstate(over="ignore"):
        return int(_mix(np.array([_mix(s ^ _M2).sum() * np.uint64(_ODD) + np.bitwise_xor.reduce(_mix(s + _M1)) + np.uint64(len(s))], np.uint64)).astype(np.int64)[0])


def bands(s: np.ndarray) -> list[int]:
    least = np.array([_mix(s ^ seed).min() for seed in _SEEDS], np.uint64).reshape(BANDS, BAND_ROWS)
    key = _mix(least[:, 0] * np.uint64(_ODD) + least[:, 1] + np.arange(BANDS, dtype=np.uint64))
    return key.astype(np.int64).tolist()


def needed(n: int, percent: int) -> int:
    """Least overlap that a set of n needs with any partner."""
    return -(-n * percent // 100)


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc_id"), F.col("text").cast("string").alias("text"))


def _signatures(size: int, bits: int, parts: int):
    """Rows of documents, and at the end of a task its counts of shingles in the sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "n", "cid", "bands", "part", "counts"]
        types = [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int32(), pa.binary()]
        counts = np.zeros(1 << bits, np.uint32)
        for batch in batches:
            n, cid, keys = [], [], []
            for text in batch.column(1).to_pylist():
                s = shingles(text, size)
                n.append(len(s))
                cid.append(class_of(s) if len(s) else None)
                keys.append(bands(s) if len(s) else None)
                if len(s):
                    np.add.at(counts, (s >> np.uint64(64 - bits)).astype(np.int64), 1)
            k = len(n)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, types[1]), pa.array(cid, types[2]), pa.array(keys, types[3]), pa.nulls(k, types[4]), pa.nulls(k, types[5])], names)
        cut = counts.reshape(parts, -1)
        used = [i for i in range(parts) if cut[i].any()]
        blobs = []
        for i in used:
            at = np.flatnonzero(cut[i]).astype(np.uint16)
            blobs.append(at.tobytes() + np.minimum(cut[i][at], 65535).astype(np.uint16).tobytes())
        k = len(used)
        yield pa.RecordBatch.from_arrays([*(pa.nulls(k, t) for t in types[:4]), pa.array(used, types[4]), pa.array(blobs, types[5])], names)

    return run


def _sketch(sig: DataFrame, bits: int, parts: int) -> np.ndarray:
    width = (1 << bits) // parts

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(width, np.int64)
        for blob in pdf["counts"]:
            both = np.frombuffer(blob, np.uint16)
            at, c = both[: len(both) // 2], both[len(both) // 2 :]
            total[at] += c
        return pd.DataFrame({"part": [pdf["part"].iloc[0]], "level": [np.minimum(255, 8 * np.log2(1 + total)).astype(np.uint8).tobytes()]})

    level = np.zeros(1 << bits, np.uint8)
    for row in sig.filter("part is not null").select("part", "counts").groupBy("part").applyInPandas(add, "part int, level binary").collect():
        level[row.part * width : (row.part + 1) * width] = np.frombuffer(row.level, np.uint8)
    return level


def _prefixes(size: int, bits: int, percent: int, level):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = np.frombuffer(level.value, np.uint8)
        seen: set[int] = set()
        for batch in batches:
            token, cid, n = [], [], []
            for text in batch.column(1).to_pylist():
                s = shingles(text, size)
                if not len(s) or (c := class_of(s)) in seen:
                    continue
                seen.add(c)
                k = len(s) - needed(len(s), percent) + 1
                rank = order[(s >> np.uint64(64 - bits)).astype(np.int64)]
                best = np.argsort(rank, kind="stable")[:k]
                token.append(s[best].astype(np.int64))
                cid.append(np.full(k, c, np.int64))
                n.append(np.full(k, len(s), np.int32))
            cols = [np.concatenate(x) if x else np.zeros(0, t) for x, t in ((token, np.int64), (cid, np.int64), (n, np.int32))]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["token", "cid", "n"])

    return run


def _most_central(around: list[tuple[int, np.ndarray]]) -> tuple[int, float]:
    """The index of the document whose shingles most of the others have, and the mean share that has them."""
    _, inverse, n = np.unique(np.concatenate([s for _, s in around]), return_inverse=True, return_counts=True)
    sizes = np.array([len(s) for _, s in around])
    share = np.add.reduceat(n[inverse], np.concatenate([[0], np.cumsum(sizes)[:-1]])) / sizes / len(around)
    best = int(np.argmax(share))
    return best, float(share[best])


def _follow(size: int, percent: int):
    """Links (a, b) of queries with the leader of a group, and (grp, a, share) for a more central query of many."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, leader, around, found = None, None, [], []

        def close() -> None:
            if len(around) > MANY and (best := _most_central(around))[0]:
                found.append((around[best[0]][0], None, now[0], best[1]))

        def send() -> pa.RecordBatch:
            cols = list(zip(*found, strict=True)) if found else [[]] * 4
            found.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.float64()), strict=True)], ["a", "b", "grp", "share"])

        for batch in batches:
            for grp, salt, role, cid, _, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if now != (grp, salt):
                    close()
                    now, leader, around = (grp, salt), None, []
                s = shingles(text, size)
                if class_of(s) != cid:  # another text under the same id
                    continue
                if role == 0:
                    leader, around = s, [(cid, s[:SAMPLE].copy())]
                elif leader is not None:
                    around.append((cid, s[:SAMPLE].copy()))
                    both = len(np.intersect1d(s, leader, assume_unique=True))
                    if 100 * both >= percent * (len(s) + len(leader) - both):
                        found.append((cid, grp, None, None))
            yield send()
        close()
        yield send()

    return run


def _open(size: int, percent: int):
    """Links (a, b) of queries with members of a group: one for each class of members that is not the query's own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, members, built = None, {}, None
        for batch in batches:
            found = []
            for grp, salt, role, cid, comp, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if now != (grp, salt):
                    now, members, built = (grp, salt), {}, None
                s = shingles(text, size)
                if class_of(s) != cid:  # another text under the same id
                    continue
                if role == 0:
                    members[cid] = (comp, s)
                    continue
                if not members:
                    continue
                if built is None:
                    ids, comps = np.array(list(members), np.int64), np.array([c for c, _ in members.values()], np.int64)
                    sizes = np.array([len(m) for _, m in members.values()])
                    flat, holder = np.concatenate([m for _, m in members.values()]), np.repeat(np.arange(len(sizes)), sizes)
                    by_token = np.argsort(flat, kind="stable")
                    union, first, held = np.unique(flat[by_token], return_index=True, return_counts=True)
                    built = holder[by_token]
                at = np.minimum(np.searchsorted(union, s), len(union) - 1)
                at = at[union[at] == s]
                if len(at) < needed(len(s), percent):
                    continue
                n = held[at]
                both = np.bincount(built[np.repeat(first[at] - np.cumsum(n) + n, n) + np.arange(n.sum())], minlength=len(ids))
                near = np.flatnonzero((100 * both >= percent * (len(s) + sizes - both)) & (comps != comp))
                found += [(cid, int(ids[near[i]])) for i in np.unique(comps[near], return_index=True)[1]]
            a, b = zip(*found, strict=True) if found else ([], [])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return run


def _met(members: DataFrame, queries: DataFrame, classes: DataFrame, docs: DataFrame, scratch: Scratch) -> DataFrame:
    """Texts of members(grp, cid, comp) and then of queries(grp, cid, comp), group by group, with many queries in salts."""
    # written, so that the joins have plain exchanges on both sides and a common group can be split there
    asked = scratch.write(queries.groupBy("grp").agg(F.ceil(F.count(F.lit(1)) / QUERIES_A_TASK).cast("int").alias("salts")), "op8-asked")
    held = members.join(asked, "grp").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).select("grp", "salt", F.lit(0).alias("role"), "cid", "comp")
    posed = queries.join(asked, "grp").select("grp", F.pmod(F.xxhash64("cid"), F.col("salts")).cast("int").alias("salt"), F.lit(1).alias("role"), "cid", "comp")
    rows = held.union(posed).join(classes.select("cid", F.col("rep").alias("doc_id")), "cid")
    full = rows.join(_texts(docs), "doc_id").select("grp", "salt", "role", "cid", "comp", "text")
    return full.repartition("grp", "salt").sortWithinPartitions("grp", "salt", "role")


def _led(queries: DataFrame, classes: DataFrame, docs: DataFrame, size: int, percent: int, scratch: Scratch) -> DataFrame:
    """What ``_follow`` finds for queries(grp, cid), where grp is the leader's cid."""
    both = queries.withColumn("comp", F.col("cid"))
    leaders = both.select("grp", F.col("grp").alias("cid"), F.col("grp").alias("comp")).distinct()
    return _met(leaders, both, classes, docs, scratch).mapInArrow(_follow(size, percent), "a long, b long, grp long, share double")


def linked(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT, group: int = GROUP) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of ``docs``."""
    spark = docs.sparkSession
    small_batches(spark)
    scratch = Scratch(spark)
    bits = min(22, max(14, docs.count().bit_length() + 4))
    parts = max(1, (1 << bits) >> 16)
    texts = _texts(docs)
    sig, _ = materialize(texts.mapInArrow(_signatures(size, bits, parts), "doc_id long, n long, cid long, bands array<long>, part int, counts binary"), "op8-signatures")
    own = sig.filter("part is null")
    level = spark.sparkContext.broadcast(_sketch(sig, bits, parts).tobytes())
    classes = scratch.write(own.filter("cid is not null").groupBy("cid").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("bands").alias("bands")), "op8-classes")

    # groups: leaders of min-hash bands, checked
    banded = classes.select("cid", "n", F.explode("bands").alias("band"))
    leaders = [F.min(F.struct(F.xxhash64("cid", F.lit(r)).alias("h"), "cid", "n")).alias(f"l{r}") for r in range(LEADERS)]
    lead = banded.groupBy("band").agg(F.count(F.lit(1)).alias("k"), *leaders).filter("k > 1").select("band", F.explode(F.array_distinct(F.array(*(f"l{r}" for r in range(LEADERS))))).alias("lead")).select("band", F.col("lead.cid").alias("grp"), F.col("lead.n").alias("m"))
    posed = banded.join(lead, "band").filter(F.col("cid") != F.col("grp")).filter(100 * F.least("n", "m") >= percent * F.greatest("n", "m")).select("grp", "cid").distinct()
    posed = scratch.write(posed, "op8-posed")
    first = scratch.write(_led(posed, classes, docs, size, percent, scratch), "op8-links")
    central = scratch.write(first.filter("b is null").groupBy("grp").agg(F.max(F.struct("share", "a")).alias("best")).select("grp", F.col("best.a").alias("lead")), "op8-central")
    again = posed.union(posed.select("grp", F.col("grp").alias("cid")).distinct()).join(central, "grp").filter("cid != lead").select(F.col("lead").alias("grp"), "cid").distinct()
    again = scratch.write(again, "op8-posed")
    nearer = scratch.write(_led(again, classes, docs, size, percent, scratch), "op8-links")
    part1 = scratch.write(components(first.union(nearer).filter("b is not null").select("a", "b")), "op8-parts")
    large = part1.groupBy("component_id").agg(F.count(F.lit(1)).alias("members")).filter(F.col("members") >= group // 8)
    large = scratch.write(large, "op8-large")
    crowd = scratch.write(banded.groupBy("band").agg(F.count(F.lit(1)).alias("k")).filter("k > 1"), "op8-crowd")
    near = banded.join(crowd, "band").groupBy("cid").agg(F.max(F.struct("k", "band")).alias("best")).select("cid", F.col("best.band").alias("band"))
    placed = classes.select("cid", "n").join(part1.select(F.col("node").alias("cid"), F.col("component_id").alias("comp")), "cid", "left").join(near, "cid", "left")
    placed = placed.join(large.select(F.col("component_id").alias("comp"), "members"), "comp", "left")
    key = F.when(F.col("members").isNotNull(), F.xxhash64("comp", F.lit("part"))).when(F.col("band").isNotNull(), F.xxhash64("band", F.lit("band"))).otherwise(F.xxhash64("cid", F.lit("alone")))
    placed = scratch.write(placed.select("cid", "n", F.coalesce("comp", "cid").alias("comp"), key.alias("key")), "op8-placed")
    sized = placed.groupBy("key").agg(F.greatest(F.ceil(F.count(F.lit(1)) / group), F.ceil(F.sum("n") / GROUP_SHINGLES)).alias("chunks")).filter("chunks > 1")
    sized = scratch.write(sized, "op8-sized")
    grp = F.xxhash64("key", F.pmod(F.xxhash64("cid"), F.coalesce("chunks", F.lit(1))))
    grouped = scratch.write(placed.join(sized, "key", "left").select("cid", "n", "comp", grp.alias("grp")), "op8-groups")

    # the matrix of prefix tokens and groups, without tokens of one document
    # a token's classes are combined map-side and joined back, so that a common token's rows are never in one task
    tokens = Scratch(spark)
    prefix = tokens.write(texts.mapInArrow(_prefixes(size, bits, percent, level), "token long, cid long, n int").select("token", "cid"), "op8-prefixes")
    several = tokens.write(prefix.groupBy("token").agg(F.min("cid").alias("a"), F.max("cid").alias("b")).filter("a != b").select("token"), "op8-several")
    shared = prefix.join(several, "token").distinct()
    cells = scratch.write(shared.join(grouped, "cid"), "op8-matrix")
    tokens.clear()
    across = cells.groupBy("token").agg(F.min("comp").alias("a"), F.max("comp").alias("b")).filter("a != b").select("token")
    live = cells.join(across, "token")
    matrix = live.groupBy("token", "grp").agg(F.min("n").alias("least"), F.max("n").alias("most"), F.min("comp").alias("a"), F.max("comp").alias("b"))
    asks = live.select("token", "cid", "n", "comp", F.col("grp").alias("own"))
    fit = (100 * F.col("n") >= percent * F.col("least")) & (100 * F.col("most") >= percent * F.col("n"))
    second = asks.join(matrix, "token").filter((F.col("own") <= F.col("grp")) & ((F.col("a") != F.col("comp")) | (F.col("b") != F.col("comp"))) & fit).select("grp", "cid", "comp").distinct()
    second = scratch.write(second, "op8-queries")
    opened = grouped.join(second.select("grp").distinct(), "grp", "left_semi").select("grp", "cid", "comp")
    more = scratch.write(_met(opened, second, classes, docs, scratch).mapInArrow(_open(size, percent), "a long, b long"), "op8-links")

    # classes of documents
    name = grouped.select("cid", "comp")
    edges = more.join(name.toDF("a", "ca"), "a").join(name.toDF("b", "cb"), "b").select(F.col("ca").alias("a"), F.col("cb").alias("b"))
    joined = name.join(components(edges).toDF("comp", "top"), "comp", "left").select("cid", F.coalesce("top", "comp").alias("comp"))
    real = F.when(F.col("rep") != NO_ID, F.col("rep"))
    reps = own.filter("cid is not null").groupBy("cid").agg(F.min(F.when(F.col("doc_id") != NO_ID, F.col("doc_id"))).alias("rep"))
    least = joined.join(reps, "cid")
    best, _ = materialize(least.join(least.groupBy("comp").agg(F.min(real).alias("component_id")), "comp").select("cid", "component_id"), "op8-best")
    scratch.clear()
    out = own.join(best, "cid", "left")
    doc = F.when(F.col("doc_id") != NO_ID, F.col("doc_id"))
    return out.select(doc.alias("doc_id"), F.col("n").alias("n_shingles"), F.when(F.col("cid").isNull(), doc).otherwise(F.col("component_id")).alias("component_id"))


def one_of_each(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` whose doc_id names their component; repeated rows of it stay once, rows without id stay."""
    keep = linked(docs, size, percent).filter("doc_id = component_id").select("doc_id").distinct()
    words = free_name(docs, "text_hash")
    named = docs.join(keep, "doc_id", "left_semi").withColumn(words, F.xxhash64("text")).dropDuplicates(["doc_id", words])
    return named.select(*docs.columns).union(docs.filter("doc_id is null"))


def op8_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linked(table(spark, sf_dir, "documents"))


QUERIES = {"op8_jaccard_join": op8_jaccard_join}
ORACLES = {
    "op8_jaccard_join": f"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < {SHINGLE} THEN [array_to_string(ws, ' ')]
    ELSE list_distinct(list_transform(range(1, len(ws) - {SHINGLE} + 2), lambda i: array_to_string(ws[i:i + {SHINGLE - 1}], ' '))) END AS sh FROM w
), u AS (SELECT doc_id, len(sh) AS n, unnest(sh) AS t FROM s),
pairs AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM u a JOIN u b ON a.t = b.t AND a.doc_id < b.doc_id AND 100 * a.n >= {PERCENT} * b.n AND 100 * b.n >= {PERCENT} * a.n
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= {PERCENT} * (a.n + b.n - count(*))
), e AS (SELECT x, y FROM pairs UNION SELECT y, x FROM pairs),
r AS (SELECT doc_id, doc_id AS z FROM s UNION SELECT r.doc_id, e.y FROM r JOIN e ON r.z = e.x)
SELECT s.doc_id, CAST(len(s.sh) AS BIGINT) AS n_shingles, c.component_id FROM s JOIN (SELECT doc_id, min(z) AS component_id FROM r GROUP BY doc_id) c USING (doc_id)
"""
}
