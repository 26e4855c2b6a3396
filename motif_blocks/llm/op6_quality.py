"""Quality classifier: histogram gradient-boosted trees over document statistics.

The statistics are ratios and counts of characters, words and lines of the whole text. The trees
are grown on the driver from binned statistics of a bounded number of labelled documents
(``TRAIN_ROWS``, those with the smallest hash of doc_id) and flattened into arrays; workers go down all trees at
once with numpy, one level of all rows at a time.

Labels of held-out rows (crc32 of doc_id as text, mod 4, is 2) are never read for training; doc_id, lang and source are no
input of a score.

Defined cases: a null text counts as empty and gets a score; a null doc_id is not held out; documents without label are scored
only; repeated label rows of a document are averaged towards the majority, ties to 0; without any usable label, or
with labels of one kind, the score is the (smoothed) share of label 1; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import small_batches, table

TRAIN_ROWS = 20_000
CUT = 0.7
MARKS = "!#$%&*|.,?;:/@<>{}=_-"  # counted each for itself
NAMES = ["chars", "words", "mean_word", "longest_word", "distinct_words", "top_word", "repeats", "distinct_pairs", "upper", "digits", "spaces", "non_ascii", "lines", "distinct_lines", "mean_line", "packed", "caps_words", "short_words", *MARKS]


def statistics(text: str | None) -> list[float]:
    text = text or ""
    words, lines = text.split(), [x for x in text.split("\n") if x]
    n, w, raw = len(text) or 1, len(words) or 1, text.encode()
    counts = Counter(words)
    sample = "".join(words)
    letters = sum(map(str.isupper, words))
    byte = np.bincount(np.frombuffer(raw, np.uint8), minlength=256).tolist()
    pairs = len(set(zip(words, words[1:])))
    return [
        np.log1p(len(text)), np.log1p(len(words)), len(sample) / w, max(map(len, words), default=0), len(counts) / w, max(counts.values(), default=0) / w,
        sum(a == b for a, b in zip(words, words[1:])) / w, pairs / w, sum(byte[65:91]) / n, sum(byte[48:58]) / n, (len(text) - len(sample)) / n, sum(byte[128:]) / (len(raw) or 1),
        np.log1p(len(lines)), len(set(lines)) / (len(lines) or 1), len(text) / (len(lines) or 1), len(zlib.compress(raw, 1)) / (len(raw) or 1), letters / w, sum(len(x) < 3 for x in words) / w,
        *(byte[ord(m)] / w for m in MARKS),
    ]


@dataclass
class Trees:
    """All trees in flat arrays: node i asks x[feature] > threshold; children are left and left + 1; leaves point to themselves."""

    feature: np.ndarray
    threshold: np.ndarray
    left: np.ndarray
    value: np.ndarray
    roots: np.ndarray
    depth: int
    base: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        at = np.broadcast_to(self.roots, (len(x), len(self.roots))).copy()
        row = np.arange(len(x))[:, None]
        for _ in range(self.depth):
            leaf = self.left[at] < 0
            right = x[row, self.feature[at]] > self.threshold[at]
            at = np.where(leaf, at, self.left[at] + right)
        return self.base + self.value[at].sum(axis=1)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(x), -30, 30))) if len(x) else np.zeros(0)


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 80, depth: int = 5, bins: int = 64, rate: float = 0.15, ridge: float = 1.0, least: int = 20) -> Trees:
    """Boosting on the logistic loss; splits are found from histograms of gradients over quantile bins."""
    share = (y.sum() + 1) / (len(y) + 2)
    base = float(np.log(share / (1 - share)))
    feature, threshold, left, value, roots = [0], [np.inf], [-1], [0.0], [0]
    if len(y) and 0 < y.sum() < len(y):
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
        code = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)  # code <= b means x <= edges[b]
        width, m = bins, x.shape[1]
        flat = code + np.arange(m) * width
        raw = np.full(len(y), base)
        feature, threshold, left, value, roots = [], [], [], [], []

        def add() -> int:
            feature.append(0), threshold.append(np.inf), left.append(-1), value.append(0.0)
            return len(left) - 1

        for _ in range(rounds):
            p = 1 / (1 + np.exp(-raw))
            grad, hess = p - y, p * (1 - p)
            roots.append(add())
            todo = [(roots[-1], np.arange(len(y)), 0)]
            while todo:
                node, rows, level = todo.pop()
                g, h = grad[rows].sum(), hess[rows].sum()
                best = None
                if level < depth and len(rows) >= 2 * least:
                    cells = flat[rows].ravel()
                    hist = [np.bincount(cells, np.repeat(v[rows], m), m * width).reshape(m, width).cumsum(axis=1) for v in (grad, hess)]
                    seen = np.bincount(cells, minlength=m * width).reshape(m, width).cumsum(axis=1)
                    gl, hl = hist
                    gain = gl**2 / (hl + ridge) + (g - gl) ** 2 / (h - hl + ridge) - g**2 / (h + ridge)
                    gain[(seen < least) | (len(rows) - seen < least)] = -1
                    j, b = divmod(int(gain.argmax()), width)
                    best = (j, b) if gain[j, b] > 1e-6 and b < len(edges[j]) else None
                if best is None:
                    value[node] = -rate * g / (h + ridge)
                    raw[rows] += value[node]
                    continue
                j, b = best
                feature[node], threshold[node], left[node] = j, float(edges[j][b]), add()
                add()
                low = code[rows, j] <= b
                todo += [(left[node], rows[low], level + 1), (left[node] + 1, rows[~low], level + 1)]
    return Trees(np.array(feature), np.array(threshold), np.array(left), np.array(value), np.array(roots), depth, base)


def is_held_out(doc_id: Column, folds: int = 4, fold: int = 2) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(folds)) == fold, F.lit(False))


def _matrix(texts: list) -> np.ndarray:
    return np.array([statistics(t) for t in texts], dtype=np.float64).reshape(len(texts), len(NAMES))


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> Trees:
    """Fitted on at most ``rows`` labelled documents that are not held out."""
    small_batches(docs.sparkSession)
    marked = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~is_held_out(F.col("doc_id"))).groupBy("doc_id").agg((F.avg("quality") > 0.5).cast("int").alias("y"))
    chosen = F.broadcast(marked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows))

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = _matrix(batch.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(list(x), pa.list_(pa.float64())), batch.column(1)], ["x", "y"])

    # one row for each id, so that repeated rows don't enlarge what comes to the driver
    found = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(chosen, "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y"))
    got = found.select("text", "y").mapInArrow(features, "x array<double>, y int").toArrow()
    x = np.array(got.column("x").to_pylist(), dtype=np.float64).reshape(got.num_rows, len(NAMES))
    y = np.array(got.column("y").to_pylist(), dtype=np.float64)
    order = np.lexsort((*x.T, y))  # the same model however the rows arrive
    return fit(x[order], y[order])


def scored(docs: DataFrame, model: Trees, cut: float = CUT) -> DataFrame:
    """doc_id, held_out, score and predicted for each row of ``docs``."""
    small_batches(docs.sparkSession)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = model.score(_matrix(batch.column(2).to_pylist()))
            yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(s, pa.float64())], ["doc_id", "held_out", "score"])

    rows = docs.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), F.col("text").cast("string").alias("text"))
    schema = f"doc_id {dict(docs.dtypes)['doc_id']}, held_out boolean, score double"
    return rows.mapInArrow(score, schema).withColumn("predicted", F.when(F.col("score") >= cut, 1).otherwise(0))


def accepted(docs: DataFrame, model: Trees, cut: float = CUT) -> DataFrame:
    """The rows of ``docs`` that score ``cut`` or more, with all their columns, whatever these are called."""
    small_batches(docs.sparkSession)
    at = docs.columns.index("text")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(model.score(_matrix(batch.column(at).cast(pa.string()).to_pylist())) >= cut))

    return docs.mapInArrow(keep, docs.schema)


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").withColumn("doc_id", F.col("doc_id").cast("long"))
    return scored(docs, train(docs, table(spark, sf_dir, "labels")))


QUERIES = {"op6_quality": op6_quality}
ORACLES: dict[str, str] = {}
