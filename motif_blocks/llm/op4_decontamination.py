"""Benchmark decontamination by pigeonhole edit matching.

Texts become sequences of lower-cased words. A test item of m words with an error budget of k words
is split into k + 1 pieces: a passage within k edits of it holds at least one piece unchanged. One
automaton finds the exact hits of all pieces in a document; around each hit the bit-parallel recurrence of Myers
gives the least edit distance of the item to any passage there, over words as symbols, so that
punctuation, case and white space cost nothing.

The test items are read in blocks whose size is bounded and checked; each block is one pass over the
documents, which are never shuffled.

Defined cases: null or empty texts match nothing, neither as document nor as item; items repeated under several ids match under
each id; repeated document rows give repeated result rows; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import small_batches, table

BUDGET = 0.2  # errors allowed, as a share of an item's words
BLOCK_BYTES = 8 << 20  # test-item text that one automaton holds
WORDS = re.compile(r"\w+")
SCHEMA = "doc_id long, item_id long, distance int, item_words int, first_word int, last_word int"


def words_of(text: str | None) -> list[str]:
    return WORDS.findall(text.lower()) if text else []


def pieces(n: int, errors: int) -> list[tuple[int, int]]:
    """``errors + 1`` neighbouring ranges of n words, as even as can be."""
    cut = [n * i // (errors + 1) for i in range(errors + 2)]
    return list(zip(cut, cut[1:], strict=False))


class Pattern:
    """One item's words as bit masks, for the bit-parallel distance to any passage of a text."""

    def __init__(self, words: list[str], errors: int):
        self.m, self.errors = len(words), errors
        self.masks: dict[str, int] = {}
        for i, w in enumerate(words):
            self.masks[w] = self.masks.get(w, 0) | 1 << i

    def ends(self, text: list[str], anchored: bool = False) -> Iterator[tuple[int, int]]:
        """(position, distance) for each end of a passage; ``anchored``: passages begin with the text."""
        full, top = (1 << self.m) - 1, 1 << (self.m - 1)
        plus, minus, score, get = full, 0, self.m, self.masks.get
        for at, word in enumerate(text):
            eq = get(word, 0)
            vertical = eq | minus
            diagonal = (((eq & plus) + plus) ^ plus) | eq
            up = minus | (~(diagonal | plus) & full)
            down = plus & diagonal
            if up & top:
                score += 1
            elif down & top:
                score -= 1
            up = (up << 1 | anchored) & full
            down = (down << 1) & full
            plus = down | (~(vertical | up) & full)
            minus = up & vertical
            yield at, score

    def best(self, text: list[str]) -> tuple[int, int, int] | None:
        """(distance, first, last) of the closest passage within the budget, the earliest of equals."""
        found = min(((d, at) for at, d in self.ends(text)), default=None)
        if found is None or found[0] > self.errors:
            return None
        distance, last = found
        back = Pattern.__new__(Pattern)
        back.m, back.errors = self.m, self.errors
        back.masks = {w: int(format(b, f"0{self.m}b")[::-1], 2) for w, b in self.masks.items()}
        first = next(last - at for at, d in back.ends(text[last::-1], anchored=True) if d == distance)
        return distance, first, last


class Matcher:
    def __init__(self, items: list[tuple[int, str]], budget: float = BUDGET):
        import ahocorasick

        self.auto, self.patterns, self.size = ahocorasick.Automaton(), {}, 0
        keys: dict[str, list[tuple[int, int]]] = {}
        for number, (item_id, text) in enumerate(items):
            if not (words := words_of(text)):
                continue
            errors = int(budget * len(words))
            self.patterns[number] = (item_id, Pattern(words, errors))
            for a, b in pieces(len(words), errors):
                keys.setdefault(f" {' '.join(words[a:b])} ", []).append((number, a))
        for key, owners in keys.items():
            self.auto.add_word(key, (len(key), owners))
        self.auto.make_automaton()

    def matches(self, text: str | None) -> list[tuple]:
        if not self.patterns or not (words := words_of(text)):
            return []
        line = f" {' '.join(words)} "
        around: dict[int, list[list[int]]] = {}
        for end, (size, owners) in self.auto.iter(line):
            at = line.count(" ", 0, end - size + 1)
            for number, offset in owners:
                p = self.patterns[number][1]
                lo, hi = max(0, at - offset - p.errors), at - offset + p.m + p.errors
                spans = around.setdefault(number, [])
                if spans and lo <= spans[-1][1]:
                    spans[-1] = [min(spans[-1][0], lo), max(spans[-1][1], hi)]
                    while len(spans) > 1 and spans[-1][0] <= spans[-2][1]:
                        start, stop = spans.pop()
                        spans[-1] = [min(spans[-1][0], start), max(spans[-1][1], stop)]
                else:
                    spans.append([lo, hi])
        out = []
        for number, spans in around.items():
            item_id, p = self.patterns[number]
            found = [(d, lo + a, lo + b) for lo, hi in spans if (hit := p.best(words[lo:hi])) for d, a, b in [hit]]
            if found:
                out.append((item_id, *min(found), p.m))
        return out


def _blocks(items: DataFrame, block_bytes: int) -> Iterator[list[tuple[int, str]]]:
    """The test items with text, in blocks of about the given size."""
    chosen = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).filter(F.length("text") > 0)
    size = chosen.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    blocks = -(-size // block_bytes) or 1
    for b in range(blocks):
        yield [(r.item_id, r.text) for r in chosen.filter(F.pmod(F.xxhash64("text"), F.lit(blocks)) == b).collect()]


def contaminated(docs: DataFrame, items: DataFrame, budget: float = BUDGET, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """A row per document and item with a passage within the budget: distance and the passage's words."""
    small_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    results = []
    for own in _blocks(items, block_bytes):

        def find(batches: Iterator[pa.RecordBatch], own=own) -> Iterator[pa.RecordBatch]:
            matcher = Matcher(own, budget)
            for batch in batches:
                found = [(doc, item, d, m, a, z) for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for item, d, a, z, m in matcher.matches(text)]
                cols = list(zip(*found, strict=True)) if found else [[]] * 6
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 2 + [pa.int32()] * 4, strict=True)], [x.split()[0] for x in SCHEMA.split(", ")])

        results.append(rows.mapInArrow(find, SCHEMA))
    out = results[0]
    for more in results[1:]:
        out = out.union(more)
    return out


def decontaminated(docs: DataFrame, items: DataFrame, budget: float = BUDGET, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs`` without the rows that ``contaminated`` finds, in one pass for each block of items and without a join."""
    small_batches(docs.sparkSession)
    schema = docs.schema
    at = docs.columns.index("text")
    for own in _blocks(items, block_bytes):

        def keep(batches: Iterator[pa.RecordBatch], own=own) -> Iterator[pa.RecordBatch]:
            matcher = Matcher(own, budget)
            for batch in batches:
                yield batch.filter(pa.array([not matcher.matches(t) for t in batch.column(at).to_pylist()], pa.bool_()))

        docs = docs.mapInArrow(keep, schema)
    return docs


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op4_decontamination": op4_decontamination}
ORACLES: dict[str, str] = {}
