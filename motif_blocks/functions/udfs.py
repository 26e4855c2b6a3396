"""Scalar, Arrow, table and cogrouped functions."""

from __future__ import annotations

from collections import defaultdict

import pandas as pd
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs as pafs
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType


def _merge_count(x: list[int], y: list[int]) -> int:
    i = j = n = 0
    while i < len(x) and j < len(y):
        if x[i] == y[j]:
            i, j, n = i + 1, j + 1, n + 1
        elif x[i] < y[j]:
            i += 1
        else:
            j += 1
    return n


common_count = F.udf(lambda x, y: _merge_count(x, y), LongType())


@F.pandas_udf(DoubleType())
def jaccard(x: pd.Series, y: pd.Series) -> pd.Series:
    """Jaccard similarity of two arrays of distinct values."""
    both = [len(set(a) & set(b)) for a, b in zip(x, y, strict=True)]
    return pd.Series([n / (len(a) + len(b) - n) if len(a) or len(b) else 0.0 for n, a, b in zip(both, x, y, strict=True)])


class _PatternRows:
    """Rows of a pattern: its edges, precedences, and roles (vertex, 0)."""

    @staticmethod
    def analyze(spec):
        from pyspark.sql.types import IntegerType, StringType, StructType
        from pyspark.sql.udtf import AnalyzeResult

        return AnalyzeResult(StructType().add("kind", StringType()).add("a", IntegerType()).add("b", IntegerType()))

    def eval(self, spec: str):
        from motif_blocks.plans.plan import prepare

        plan = prepare(spec)
        for a, b in plan.pattern.edges:
            yield "edge", a, b
        for a, b in sorted(plan.precedences):
            yield "precedence", a, b
        for v, role in plan.roles.items():
            yield role, v, 0


PatternRows = F.udtf(_PatternRows)


def triangles_within(left: pa.Table, right: pa.Table) -> pa.Table:
    """The number of triangles of upward arcs s -> d whose third side is among ``right``."""
    ups = defaultdict(set)
    for s, d in zip(left.column("s").to_pylist(), left.column("d").to_pylist(), strict=True):
        ups[s].add(d)
    n = sum(len(ups[s] & ups.get(d, set())) for s, d in zip(right.column("s").to_pylist(), right.column("d").to_pylist(), strict=True))
    return pa.table({"n": pa.array([n], pa.int64())})


class EdgeSource(DataSource):
    """Stored edges (u, v): the Parquet files of a folder that all share, a partition for each row group."""

    @classmethod
    def name(cls) -> str:
        return "stored_edges"

    def schema(self) -> str:
        return "u long, v long"

    def reader(self, schema) -> "EdgeReader":
        return EdgeReader(self.options["path"])


class EdgeReader(DataSourceReader):
    def __init__(self, uri: str):
        self.uri = uri

    def partitions(self) -> list[InputPartition]:
        fs, path = pafs.FileSystem.from_uri(self.uri)
        files = sorted(f.path for f in fs.get_file_info(pafs.FileSelector(path)) if f.path.endswith(".parquet"))
        return [InputPartition((f, k)) for f in files for k in range(pq.ParquetFile(f, filesystem=fs).num_row_groups)]

    def read(self, partition: InputPartition):
        fs, _ = pafs.FileSystem.from_uri(self.uri)
        file, group = partition.value
        for batch in pq.ParquetFile(file, filesystem=fs).iter_batches(row_groups=[group], columns=["u", "v"]):
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["u", "v"])
