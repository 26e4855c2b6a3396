"""Token counts by a map-side two-tier lookup.

Tier one is a broadcast, compact table of frequent pre-tokens with their numbers of tokens; tier
two encodes what the table misses and keeps it in a bounded cache of the worker. No pre-token is
ever shuffled for counting, and one scan of the texts gives the result.

Defined cases: a null text counts as empty (0 bytes, 0 tokens); repeated rows give one result row
each; a null doc_id is carried through; an empty table gives an empty result; further columns are
ignored, whatever their names.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe_text
from .common import delete, materialize, small_batches, table

TABLE_ENTRIES = 1 << 16  # frequent pre-tokens that are broadcast (about 1 MB)
CACHE_ENTRIES = 400_000  # of one worker; emptied when full
LONG = 200  # pre-tokens over so many characters are not kept


class Lengths(dict):
    """Pre-token to number of tokens; misses are encoded and kept up to a bound."""

    def __init__(self, vocab: str, frequent: dict[str, int]):
        super().__init__(frequent)
        self.frequent, (self.encode, special) = frequent, bpe_text.encoder(vocab)
        self.special = special
        self.split = bpe_text.splitter(special)

    def __missing__(self, piece: str) -> int:
        n = len(self.encode(piece))
        if len(piece) <= LONG:
            if len(self) > CACHE_ENTRIES + len(self.frequent):
                self.clear()
                self.update(self.frequent)
            self[piece] = n
        return n

    def count(self, text: str) -> int:
        if self.split and any(s in text for s in self.special):
            return sum(1 if part in self.special else self.count_plain(part) for part in self.split.split(text) if part)
        return self.count_plain(text)

    def count_plain(self, text: str) -> int:
        return sum(map(self.__getitem__, bpe_text.pre_tokens(text)))


def pack(words: list[str], lengths: list[int]) -> tuple[bytes, bytes, bytes]:
    raw = [w.encode() for w in words]
    return b"".join(raw), np.array([len(w) for w in raw], "<u2").tobytes(), np.array(lengths, "<u2").tobytes()


def unpack(packed: tuple[bytes, bytes, bytes]) -> dict[str, int]:
    blob, sizes, lengths = packed
    ends = np.cumsum(np.frombuffer(sizes, "<u2").astype(np.int64))
    starts = np.concatenate([[0], ends[:-1]]) if len(ends) else ends
    return {blob[a:b].decode(): int(n) for a, b, n in zip(starts, ends, np.frombuffer(lengths, "<u2"), strict=True)}


def frequent_table(docs: DataFrame, vocab: str, entries: int = TABLE_ENTRIES) -> tuple[bytes, bytes, bytes]:
    """The ``entries`` most frequent pre-tokens of all texts; a task gives its sums whenever it holds ``16 * entries`` pre-tokens."""

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def given() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], ["piece", "n"])

        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen.update(p for p in bpe_text.pre_tokens(text) if len(p) <= LONG)
            if len(seen) > 16 * entries:
                yield given()
                seen = Counter()
        yield given()

    part = docs.select("text").filter(F.col("text").isNotNull())
    pieces, path = materialize(part.mapInArrow(sums, "piece string, n long").groupBy("piece").agg(F.sum("n").alias("n")), "op5-pieces")
    top = pieces.coalesce(4).orderBy(F.desc("n"), "piece").limit(entries).collect()  # four tasks, so that four lists at most go to the driver
    delete(docs.sparkSession, path)
    own = Lengths(vocab, {})
    words = [r.piece for r in top]
    return pack(words, [own[w] for w in words])


def token_counts(docs: DataFrame, vocab: str, limit: int = 1024, entries: int = TABLE_ENTRIES) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row of ``docs(doc_id, text, ...)``."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(frequent_table(docs, vocab, entries))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lengths = Lengths(vocab, unpack(shared.value))
        for batch in batches:
            n = [lengths.count(text) if text else 0 for text in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(count, "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from motif_blocks import _tokenizer_assets

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


QUERIES = {"op5_token_counts": op5_token_counts}
ORACLES: dict[str, str] = {}
