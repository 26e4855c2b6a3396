"""Graph builders: each returns edges(u, v) with u < v, distinct, without loops."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table


def canonical(df: DataFrame, a: str, b: str) -> DataFrame:
    """Any pairs as canonical edges: null ends and loops go, the smaller end comes first, each edge once."""
    return df.filter(F.col(a) != F.col(b)).select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).distinct()


def pairs_in_groups(df: DataFrame, group: list[str | Column], member: str) -> DataFrame:
    """(u, v) for members that share a group, once for each group.

    The distinct members meet themselves in a sort-merge join, which streams a group of any size and which adaptive execution
    can split; no group is held in a row.
    """
    keys = [f"g{k}" for k in range(len(group))]
    held = df.select(*(F.col(g).alias(k) if isinstance(g, str) else g.alias(k) for g, k in zip(group, keys, strict=True)), F.col(member).alias("u")).filter("u is not null").distinct()
    return held.hint("merge").join(held.withColumnRenamed("u", "v"), keys).filter("u < v").select("u", "v")


def orders_of(spark: SparkSession, d: str, year: int | None = 1998) -> DataFrame:
    o = table(spark, d, "orders")
    if year is None:
        return o
    return o.filter((F.col("o_orderdate") >= F.lit(f"{year}-01-01").cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit(f"{year + 1}-01-01").cast("timestamp_ntz")))


def copurchase(spark: SparkSession, d: str, year: int | None = 1998) -> DataFrame:
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    bought = lines.join(orders_of(spark, d, year).select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi")
    return pairs_in_groups(bought, ["l_orderkey"], "l_partkey").distinct()


def copurchase_support(spark: SparkSession, d: str, least: int = 2) -> DataFrame:
    pairs = pairs_in_groups(table(spark, d, "lineitem").select("l_orderkey", "l_partkey"), ["l_orderkey"], "l_partkey")
    return pairs.groupBy("u", "v").count().filter(F.col("count") >= least).select("u", "v")


def customer_part(spark: SparkSession, d: str, year: int | None = 1998) -> DataFrame:
    o = orders_of(spark, d, year).select("o_orderkey", "o_custkey")
    both = table(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return canonical(both.select((2 * F.col("o_custkey")).alias("c"), (2 * F.col("l_partkey") + 1).alias("p")), "c", "p")


def minutes(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("user_id", F.date_trunc("minute", "ts").alias("minute"))


def user_coactive(spark: SparkSession, d: str) -> DataFrame:
    return pairs_in_groups(minutes(spark, d), ["minute"], "user_id").distinct()


def vector_similar(spark: SparkSession, d: str, least: float = 0.25, block: int | None = None) -> DataFrame:
    """Pairs of vectors by cosine, compared block against block.

    Blocks grow to 4096 vectors, so that a vector goes to few of them. Rows of one vec_id share a block, so that pairs are made distinct where they are found.
    """
    v = table(spark, d, "embeddings").select("vec_id", "embedding").filter("embedding is not null and vec_id is not null")
    n = v.count()
    blocks = max(1, -(-n // (block or max(512, min(4096, n // 16)))))
    dealt = v.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    meet = dealt.select("vec_id", "embedding", "b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("o")).select(F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), (F.col("b") <= F.col("o")).alias("l"), (F.col("b") >= F.col("o")).alias("r"), "vec_id", "embedding")

    def near(t: pa.Table) -> pa.Table:
        ids, x = t.column("vec_id").to_numpy(), np.array(t.column("embedding").to_pylist(), dtype=float)
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
        left, right = (np.flatnonzero(t.column(c).to_numpy(zero_copy_only=False)) for c in ("l", "r"))
        a, b = np.nonzero(x[left] @ x[right].T >= least)
        a, b = ids[left[a]], ids[right[b]]
        u, v = np.minimum(a, b), np.maximum(a, b)
        if len(left) + len(right) > len(ids) or len(np.unique(ids)) < len(ids):  # a block with itself, or repeated rows
            u, v = np.unique(np.stack([u, v])[:, u != v], axis=1)
        return pa.table({"u": u, "v": v})

    return meet.groupBy("i", "j").applyInArrow(near, "u long, v long")


def hrefs(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "pages").select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))).alias("target"))


def page_link(spark: SparkSession, d: str) -> DataFrame:
    """Bipartite page and link target; targets are numbered past the pages, without a global sort."""
    from ..operators.order import dense_ids

    links = hrefs(spark, d)
    ids = dense_ids(links.select("target").distinct(), ["target"], "t")
    top = table(spark, d, "pages").agg(F.max("page_id")).first()[0] or 0
    return links.join(ids, "target").select(F.col("page_id").alias("u"), (F.col("t") + top).alias("v"))


def page_cocite(spark: SparkSession, d: str) -> DataFrame:
    """Pages that link to a common target, however many pages do."""
    return pairs_in_groups(hrefs(spark, d), ["target"], "page_id").distinct()


def geography(spark: SparkSession, d: str) -> DataFrame:
    """Trees of regions, nations, suppliers and customers: 4k + kind numbers each kind apart."""
    n = table(spark, d, "nation").select((4 * F.col("n_regionkey")).cast("long").alias("u"), (4 * F.col("n_nationkey") + 1).cast("long").alias("v"))
    s = table(spark, d, "supplier").select((4 * F.col("s_nationkey") + 1).cast("long").alias("u"), (4 * F.col("s_suppkey") + 2).alias("v"))
    c = table(spark, d, "customer").select((4 * F.col("c_nationkey") + 1).cast("long").alias("u"), (4 * F.col("c_custkey") + 3).alias("v"))
    return canonical(n.union(s).union(c), "u", "v")


def near_copy(spark: SparkSession, d: str) -> DataFrame:
    """Documents that share a trimmed line of 40 characters or more."""
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("l")).select("doc_id", F.trim("l").alias("l")).filter(F.length("l") >= 40)
    return pairs_in_groups(lines.select("doc_id", F.md5("l").alias("h")), ["h"], "doc_id").distinct()


def speaker_chain(spark: SparkSession, d: str) -> DataFrame:
    """Turns of a conversation, each joined to the next; vertices are numbered in the order of (conv_id, turn)."""
    from ..operators.order import dense_ids

    t = dense_ids(table(spark, d, "conversations").select("conv_id", "turn").dropna().distinct(), ["conv_id", "turn"], "u")
    return t.join(t.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("u").alias("v")), ["conv_id", "turn"]).select("u", "v")


def sampled(edges: DataFrame, percent: int) -> DataFrame:
    """The subgraph on a fixed part of the vertices (ids modulo five)."""
    k = percent // 20
    return edges.filter((F.col("u") % 5 < k) & (F.col("v") % 5 < k))


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "G1": copurchase, "G1s": copurchase_support, "G2": customer_part, "G3": user_coactive, "G4": vector_similar, "G5": page_link, "G6": page_cocite, "G7": geography, "G8": near_copy, "G9": speaker_chain,
}
# graphs of members that share a group: (rows, group, member)
SHARED: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str, str]] = {"G3": (minutes, "minute", "user_id"), "G6": (hrefs, "target", "page_id")}
# G1 and G2 over the orders of all years
GRAPHS |= {"G1a": lambda spark, d: copurchase(spark, d, None), "G2a": lambda spark, d: customer_part(spark, d, None)}
for _p in (20, 40, 60, 80, 100):
    GRAPHS[f"G1_p{_p}"] = lambda spark, d, _p=_p: sampled(copurchase(spark, d), _p)

_pairs = "SELECT DISTINCT a.{m} AS u, b.{m} AS v FROM {t} a JOIN {t} b ON a.{g} = b.{g} AND a.{m} < b.{m}"
_bought = "(SELECT l_orderkey, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE year(o_orderdate) = 1998)"
_hrefs = """(SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages)"""
SQL: dict[str, str] = {
    "G1": _pairs.format(m="l_partkey", g="l_orderkey", t=_bought),
    "G1s": "SELECT a.l_partkey AS u, b.l_partkey AS v FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2 HAVING count(DISTINCT a.l_orderkey) >= 2",
    "G2": "SELECT DISTINCT least(2 * o_custkey, 2 * l_partkey + 1) AS u, greatest(2 * o_custkey, 2 * l_partkey + 1) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE year(o_orderdate) = 1998",
    "G3": _pairs.format(m="user_id", g="m", t="(SELECT DISTINCT user_id, date_trunc('minute', ts) AS m FROM events)"),
    "G4": "SELECT a.vec_id AS u, b.vec_id AS v FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) >= 0.25",
    "G5": f"SELECT page_id AS u, dense_rank() OVER (ORDER BY target) + (SELECT max(page_id) FROM pages) AS v FROM {_hrefs} h",
    "G6": _pairs.format(m="page_id", g="target", t=_hrefs),
    "G7": "SELECT CAST(4 * n_regionkey AS BIGINT) AS u, CAST(4 * n_nationkey + 1 AS BIGINT) AS v FROM nation WHERE 4 * n_regionkey < 4 * n_nationkey + 1 UNION SELECT CAST(4 * n_nationkey + 1 AS BIGINT), CAST(4 * n_regionkey AS BIGINT) FROM nation WHERE 4 * n_regionkey > 4 * n_nationkey + 1 UNION SELECT least(4 * s_nationkey + 1, 4 * s_suppkey + 2), greatest(4 * s_nationkey + 1, 4 * s_suppkey + 2) FROM supplier UNION SELECT least(4 * c_nationkey + 1, 4 * c_custkey + 3), greatest(4 * c_nationkey + 1, 4 * c_custkey + 3) FROM customer",
    "G8": _pairs.format(m="doc_id", g="h", t="(SELECT doc_id, md5(trim(x)) AS h FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x FROM documents) WHERE length(trim(x)) >= 40)"),
    "G9": "WITH t AS (SELECT conv_id, turn, row_number() OVER (ORDER BY conv_id, turn) AS id FROM (SELECT DISTINCT conv_id, turn FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL)) SELECT a.id AS u, b.id AS v FROM t a JOIN t b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
}
for _g in ("G1", "G2"):
    SQL[f"{_g}a"] = SQL[_g].replace(" WHERE year(o_orderdate) = 1998", "")
for _p in (20, 40, 60, 80, 100):
    SQL[f"G1_p{_p}"] = f"SELECT * FROM ({SQL['G1']}) WHERE u % 5 < {_p // 20} AND v % 5 < {_p // 20}"


def edges(spark: SparkSession, d: str, name: str) -> DataFrame:
    return GRAPHS[name](spark, d)


