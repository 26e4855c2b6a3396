"""Disk-style baselines: fixed-order search with a block buffer, and triangles with two buffer areas."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from ..plans.symmetry import precedences
from .joins import expansion_order

EDGE_LIMIT = 20_000_000  # edges that the simulated disk may have: they are sent to every worker


class Buffer:
    """Block frames with replacement of the least recently used."""

    def __init__(self, frames: int):
        self.frames, self.held, self.requests, self.misses = frames, OrderedDict(), 0, 0

    def fetch(self, block: int) -> None:
        self.requests += 1
        if block in self.held:
            self.held.move_to_end(block)
            return
        self.misses += 1
        self.held[block] = True
        if len(self.held) > self.frames:
            self.held.popitem(last=False)


def fixed_order_dfs(p: Pattern, ranked_edges: DataFrame, per_block: int, frames: int) -> DataFrame:
    """(root_block, matches, requests, misses) of a depth-first search that fixes the order of pattern vertices.

    The buffer is one of each root block's search. The graph is broadcast, behind a check of its size: this baseline counts
    block requests, it isn't a way to search a large graph.
    """
    if (n := ranked_edges.count()) > EDGE_LIMIT:
        raise ValueError(f"{n} edges; the simulated disk holds {EDGE_LIMIT}")
    got = ranked_edges.select("u", "v").toArrow()
    u, v = (got.column(c).to_numpy() for c in ("u", "v"))
    s, d = np.concatenate([u, v]), np.concatenate([v, u])
    order = np.lexsort((d, s))
    spark = ranked_edges.sparkSession
    graph = spark.sparkContext.broadcast((s[order], d[order]))
    prec, sequence = precedences(p), expansion_order(p)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        src, dst = graph.value
        cuts = np.flatnonzero(np.diff(src)) + 1
        lists = dict(zip(src[np.concatenate([[0], cuts])].tolist() if len(src) else [], np.split(dst, cuts), strict=False))
        sets = {a: set(x.tolist()) for a, x in lists.items()}

        def search(at: int, done: dict[int, int], buf: Buffer) -> int:
            if at == len(sequence):
                return 1
            q, total = sequence[at], 0
            near = [w for w in sequence[:at] if p.adjacent(w, q)]
            for w in near:
                buf.fetch((done[w] - 1) // per_block)
            for x in lists[done[near[0]]].tolist():
                if x in done.values() or any(x not in sets[done[w]] for w in near[1:]):
                    continue
                if any(((w, q) in prec and done[w] > x) or ((q, w) in prec and done[w] < x) for w in done):
                    continue
                total += search(at + 1, {**done, q: x}, buf)
            return total

        for pdf in batches:
            out = []
            for block in pdf["root_block"]:
                buf = Buffer(frames)
                found = sum(search(1, {sequence[0]: x}, buf) for x in range(block * per_block + 1, (block + 1) * per_block + 1) if x in lists)
                out.append((block, found, buf.requests, buf.misses))
            yield pd.DataFrame(out, columns=["root_block", "matches", "requests", "misses"])

    roots = ranked_edges.select(F.explode(F.array("u", "v")).alias("r")).select(F.floor((F.col("r") - 1) / per_block).cast("long").alias("root_block")).distinct()
    return roots.repartition(8, "root_block").mapInPandas(run, "root_block long, matches long, requests long, misses long")


def external_triangles(up: DataFrame, vertices: int, area: int, stream: int) -> DataFrame:
    """(k1, k2, k3, resident) of ``up(s, d)`` between ranks 1..vertices, with two areas of memory.

    The inner area holds the upper lists of ``area`` neighbouring vertices. Past it go the upper lists of all vertices with a neighbour there, in
    portions of ``stream`` vertices: a triangle's first vertex streams by, its second is held, and its third is in both lists. It is resident
    where the first vertex is in the inner area too. A task holds one inner area and one portion, and searches sorted arrays.
    """
    lists = up.groupBy(F.col("s").alias("v")).agg(F.sort_array(F.collect_list("d")).alias("nbrs")).withColumn("area", F.floor((F.col("v") - 1) / area).cast("long"))
    wanted = F.array_distinct(F.transform("nbrs", lambda x: F.floor((x - 1) / area).cast("long")))
    passing = lists.select(F.explode(wanted).alias("area"), F.floor((F.col("v") - 1) / stream).cast("long").alias("portion"), "v", "nbrs", F.col("area").alias("own"))
    # under names of their own, so that both sides of the cogroup can come from the same lists
    inner = passing.select(F.col("area").alias("a"), F.col("portion").alias("p")).distinct().join(lists.toDF("held", "list", "a"), "a")

    def meet(key, passing: pa.Table, inner: pa.Table) -> pa.Table:
        names, here = ["k1", "k2", "k3", "resident"], key[0].as_py()
        if not inner.num_rows or not passing.num_rows:
            return pa.table([pa.array([], t) for t in (*[pa.int64()] * 3, pa.bool_())], names)
        held, size = inner.column("held").to_numpy(), np.asarray(inner.column("list").combine_chunks().value_lengths())
        known = np.sort(np.repeat(held, size) * (vertices + 1) + inner.column("list").combine_chunks().flatten().to_numpy())
        out = []
        for u, nbrs, own in zip(passing.column("v").to_numpy(), passing.column("nbrs").combine_chunks(), passing.column("own").to_numpy(), strict=True):
            x = nbrs.values.to_numpy()
            second = np.flatnonzero((x - 1) // area == here)
            a = np.repeat(second, len(x) - 1 - second)
            b = np.concatenate([np.arange(i + 1, len(x)) for i in second]) if len(second) else second
            asked = x[a] * (vertices + 1) + x[b]
            at = np.minimum(np.searchsorted(known, asked), len(known) - 1)
            hit = known[at] == asked
            n = int(hit.sum())
            out.append((np.full(n, u), x[a[hit]], x[b[hit]], np.full(n, own == here)))
        return pa.table([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names)

    return passing.groupBy("area", "portion").cogroup(inner.groupBy("a", "p")).applyInArrow(meet, "k1 long, k2 long, k3 long, resident boolean")
