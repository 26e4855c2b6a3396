"""Timed experiments: ``python -m motif_blocks.experiments [folder]`` prints a JSON row for each figure.

Threads, shuffle partitions, memory budgets, growth, storing and planning; medians of three unless a row says otherwise.
"""

from __future__ import annotations

import json
import sys

from pyspark.sql import functions as F

from . import measures
from .baselines import joins
from .operators import blocks, engine, growth, order, walk
from .operators.order import Store
from .plans.pattern import parse
from .plans.plan import prepare
from .session import local_session
from .sources import graphs

FIVE = {"q1": "triangle", "q2": "square", "q3": "chordal", "q4": "clique4", "q5": "house"}


def show(values: list[tuple]) -> None:
    names = [x.split()[0] for x in measures.SCHEMA.split(", ")]
    for v in values:
        print(json.dumps(dict(zip(names, v, strict=True))), flush=True)


def main(folder: str, threads: tuple[int, ...] = (8, 4, 2, 1)) -> None:
    first: dict[str, dict[int, float]] = {"q1": {}, "q4": {}}
    for t in threads:
        spark = local_session(t, 8)
        spark.sparkContext.setLogLevel("ERROR")
        st = order.store(graphs.edges(spark, folder, "G1"), once=True)
        for q in first:
            measures.timed(lambda q=q: engine.count(prepare(FIVE[q]), st), 1)  # code is compiled, files are known
            first[q][t] = measures.timed(lambda q=q: engine.count(prepare(FIVE[q]), st))
        if t == threads[0]:
            single(spark, folder, st)
        spark.stop()
    show([measures.row("held blocks", "G1", q, f"threads {t}", 0, "speed-up", s) for q, times in first.items() for t, s in sorted(measures.speedup(times).items())])


def single(spark, folder: str, st: Store) -> None:
    count = lambda q, s=st: engine.count(prepare(FIVE[q]), s)
    show([measures.row("held blocks", "G1", q, "", 0, "seconds", measures.timed(lambda q=q: count(q))) for q in ("q1", "q2", "q3", "q4")])
    for name, fn in (("wedge join", joins.wedge_join), ("breadth-first", joins.bfs_expand), ("edge join", joins.edge_join)):
        show([measures.row(name, "G1", q, "", 0, "seconds", measures.timed(lambda q=q, fn=fn: fn(parse(FIVE[q]), st).agg(F.count(F.lit(1))))) for q in ("q1", "q2", "q4")])
    for parts in (4, 8, 16, 32):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        show([measures.row("held blocks", "G1", q, f"shuffle partitions {parts}", 0, "seconds", measures.timed(lambda q=q: count(q))) for q in ("q1", "q4")])
    spark.conf.set("spark.sql.shuffle.partitions", 8)

    e = order.kept(graphs.edges(spark, folder, "G1"), "edges")
    show([measures.row("order", "G1", "", "", 0, "preprocessing seconds", measures.timed(lambda: blocks.pack(blocks.split_long(blocks.adjacency(order.relabel(e, order.rank_vertices(e))), 64), 4096), 1))])
    show([measures.row("plan", "", q, "", 0, "preparation seconds", measures.prepared(lambda p=p: prepare(p))) for q, p in FIVE.items()])

    late = (F.col("u") % 20 == 19) | (F.col("v") % 20 == 19)
    stores = {"sorted": Store(order.kept(growth.resort(e).up, "sorted")), "appended": Store(order.kept(growth.appended_store(e.filter(~late), e.filter(late)).up, "appended"))}
    for q in ("q1", "q4"):
        took = {k: measures.timed(lambda q=q, s=s: count(q, s)) for k, s in stores.items()}
        show([measures.row("held blocks", "G1", q, "5 % of vertices appended", 0, "slowdown percent", measures.slowdown_percent(took["appended"], took["sorted"]))])

    ranks = order.rank_vertices(e)
    n, per = ranks.count(), 256
    store = walk.write_blocks(order.relabel(e, ranks), n, per)
    took = {pc: measures.timed(lambda pc=pc: walk.Walk(prepare("triangle"), store, store.n_blocks * pc // 100).run(), 1) for pc in (25, 20, 15, 10, 5)}
    show([measures.row("slices", "G1", "q1", f"budget {pc} %, one run", 0, "relative time", r) for pc, r in measures.relative(took, 25).items()])


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1")
