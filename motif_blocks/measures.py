"""Cost and size measures; rows are (engine, graph, pattern, setting, step, name, value)."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "engine string, graph string, pattern string, setting string, step int, name string, value double"


def row(engine="", graph="", pattern="", setting="", step=0, name="", value=0.0) -> tuple:
    return engine, graph, pattern, setting, step, name, float(value)


def rows(spark: SparkSession, values: list[tuple]) -> DataFrame:
    return spark.createDataFrame(values, SCHEMA)


def timed(fn: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median seconds of a run into the sink that keeps nothing."""
    took = []
    for _ in range(repeats):
        t = time.perf_counter()
        fn().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return median(took)


def prepared(fn: Callable[[], object], repeats: int = 5) -> float:
    """Median seconds of driver-side work."""
    took = []
    for _ in range(repeats):
        t = time.perf_counter()
        fn()
        took.append(time.perf_counter() - t)
    return median(took)


def speedup(times: dict[int, float]) -> dict[int, float]:
    return {t: times[min(times)] / s for t, s in times.items()}


def relative(times: dict, ref) -> dict:
    return {k: s / times[ref] for k, s in times.items()}


def slowdown_percent(appended: float, sorted_: float) -> float:
    return 100 * (appended / sorted_ - 1)


def io_model(edges: int, memory: int, block: int, k: int, shares: list[float]) -> list[float]:
    """Modelled block reads of the levels 1..k.

    Level l reads the graph once for each combination of slices above it, of which there are (edges / (memory / (k - 1))) a
    level; ``shares[l]`` is the part of the candidates that survive at level l. Level l is reached by the product of its shares.
    """
    per_level = edges / (memory / max(1, k - 1))
    out, reach = [], 1.0
    for level in range(k):
        reach *= shares[level]
        out.append(reach * per_level**level * edges / block)
    return out


def replication(after: int, before: int) -> float:
    return after / before if before else 0.0


def q_error(estimate: float, actual: float) -> float:
    if estimate <= 0 or actual <= 0:
        return float("inf") if estimate != actual else 1.0
    return max(estimate / actual, actual / estimate)


class PartialLimitExceeded(RuntimeError):
    """An engine would have to keep more partial matches than its limit allows."""

    def __init__(self, engine: str, step: int, rows: int, limit: int):
        super().__init__(f"{engine}, step {step}: {rows} partial matches; the limit is {limit}")
        self.engine, self.step, self.rows, self.limit = engine, step, rows, limit
