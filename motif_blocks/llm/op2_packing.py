"""Packing documents into sequences of bounded length by multiway differencing.

A document is its token ids and a closing id. Whole windows are cut off its front; what is left over
is cut into pieces of at most a quarter of a window, and the pieces of some thousand documents
form a block. In each block the largest differencing method builds near-equal windows: it keeps partial partitions, takes the
two with the largest imbalance and joins them with opposing orders, the fullest part of one with
the emptiest of the other. It starts from the fewest windows that could hold the block, and their
number rises whenever one exceeds the capacity.

Blocks are dealt by a row number that the tokenising task gives, so they are even whatever the ids are.

Defined cases: a null or empty text is its closing id alone; repeated rows are packed as often as they occur; a null doc_id is
carried through; an empty table gives no pieces; further columns are ignored.
"""

from __future__ import annotations

import heapq
import zlib
from bisect import insort
from collections.abc import Iterator
from itertools import count

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe_text
from .common import materialize, small_batches, table

CAPACITY = 1024
PIECE = 256  # leftovers are cut to this
BLOCK_DOCS = 2000
CACHE_ENTRIES = 300_000
END_ID = 0
SEQ_BITS = 31  # sequence ids are (block << 31) + number within it
TOKENS = "doc_id long, row_id long, doc_tokens long, whole_crcs array<long>, cut_lengths array<int>, cut_crcs array<long>"
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def largest_difference(sizes: list[int], k: int) -> list[list[int]]:
    """Indices of ``sizes`` in ``k`` parts with near-equal sums (parts without items are left out)."""
    nodes: list[tuple[int, int]] = [(i, -1) for i in range(len(sizes))]
    tie = count()
    heap = [(-s, next(tie), [(s, i)]) for i, s in enumerate(sizes)] if k > 1 else []
    if k == 1:
        return [list(range(len(sizes)))] if sizes else []
    heapq.heapify(heap)
    while len(heap) > 1:
        a, b = heapq.heappop(heap)[2], heapq.heappop(heap)[2]
        if len(a) < len(b):
            a, b = b, a
        shared = len(a) + len(b) - k
        if shared <= 0:
            if len(b) == 1:
                insort(a, b[0])
            else:
                a = sorted(a + b)
        else:
            # a falling against b rising: b's smallest meet the last (smallest) of a that have a partner
            down = a[::-1]
            first = len(a) - shared
            met = []
            for (x, i), (y, j) in zip(down[first:], b[:shared], strict=True):
                met.append((x + y, len(nodes)))
                nodes.append((i, j))
            a = sorted(down[:first] + met + b[shared:])
        heapq.heappush(heap, ((a[0][0] if len(a) == k else 0) - a[-1][0], next(tie), a))
    parts = []
    for _, top in heap[0][2] if heap else []:
        stack, own = [top], []
        while stack:
            left, right = nodes[n := stack.pop()]
            if right < 0:
                own.append(n)
            else:
                stack += [left, right]
        parts.append(own)
    return parts


def windows(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """The fewest windows, from the lower bound upwards, for which differencing keeps the capacity."""
    k = max(1, -(-sum(sizes) // capacity)) if sizes else 0
    while k:
        parts = largest_difference(sizes, k)
        worst = max(sum(sizes[i] for i in p) for p in parts)
        if worst <= capacity:
            return parts
        k += max(1, k * (worst - capacity) // (4 * capacity))
    return []


class Ids(dict):
    """Pre-token to its ids as little-endian 32-bit bytes, with a bounded cache."""

    def __init__(self, vocab: str):
        super().__init__()
        self.encode, self.special = bpe_text.encoder(vocab)
        self.split = bpe_text.splitter(self.special)

    def __missing__(self, piece: str) -> bytes:
        ids = np.array(self.encode(piece), "<u4").tobytes()
        if len(piece) <= 200:
            if len(self) > CACHE_ENTRIES:
                self.clear()
            self[piece] = ids
        return ids

    def text(self, text: str) -> bytes:
        if self.split and any(s in text for s in self.special):
            return b"".join(np.uint32(self.special[p]).astype("<u4").tobytes() if p in self.special else self.plain(p) for p in self.split.split(text) if p)
        return self.plain(text)

    def plain(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, bpe_text.pre_tokens(text)))


def tokenised(docs: DataFrame, vocab: str, capacity: int = CAPACITY, piece: int = PIECE, end_id: int = END_ID) -> DataFrame:
    """A row per document: number of tokens, checksums of its whole windows, lengths and checksums of the rest."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        ids, row = Ids(vocab), TaskContext.get().partitionId() << 33
        end, step, small = np.array([end_id], "<u4").tobytes(), 4 * capacity, 4 * piece
        for batch in batches:
            n, whole, lengths, crcs = [], [], [], []
            for text in batch.column(1).to_pylist():
                data = (ids.text(text) if text else b"") + end
                cut = len(data) // step * step
                n.append(len(data) // 4)
                whole.append([zlib.crc32(data[a : a + step]) for a in range(0, cut, step)])
                rest = [data[a : a + small] for a in range(cut, len(data), small)]
                lengths.append([len(x) // 4 for x in rest])
                crcs.append([zlib.crc32(x) for x in rest])
            rows = np.arange(row, row + len(n))
            row += len(n)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.int64()), pa.array(n, pa.int64()), pa.array(whole, pa.list_(pa.int64())), pa.array(lengths, pa.list_(pa.int32())), pa.array(crcs, pa.list_(pa.int64()))], [x.split()[0] for x in TOKENS.split(", ")])

    small_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(encode, TOKENS)


def pack_block(pdf: pd.DataFrame, capacity: int = CAPACITY) -> pd.DataFrame:
    pdf = pdf.sort_values("row_id")
    first = int(pdf["block"].iloc[0]) << SEQ_BITS
    ids = pdf["doc_id"].astype("object").where(pdf["doc_id"].notna(), None).tolist()
    out, sizes, cuts, seq = [], [], [], count(first)
    for doc, n, whole, lengths, crcs in zip(ids, pdf["doc_tokens"], pdf["whole_crcs"], pdf["cut_lengths"], pdf["cut_crcs"], strict=True):
        at = 0
        for crc in whole:
            out.append((doc, at, capacity, int(crc), n, next(seq), 0))
            at += capacity
        for size, crc in zip(lengths, crcs, strict=True):
            sizes.append(int(size))
            cuts.append((doc, at, int(size), int(crc), n))
            at += int(size)
    for part in windows(sizes, capacity):
        number, offset = next(seq), 0
        for i in part:
            out.append((*cuts[i], number, offset))
            offset += sizes[i]
    return pd.DataFrame(out, columns=[x.split()[0] for x in PIECES.split(", ")]).astype({"doc_id": "Int64"})


def pack(docs: DataFrame, vocab: str, capacity: int = CAPACITY, block_docs: int = BLOCK_DOCS) -> DataFrame:
    """The pieces of all documents with their sequence and offset."""
    rows, _ = materialize(tokenised(docs, vocab, capacity, capacity // 4), "op2-tokens")
    blocks = max(1, -(-rows.count() // block_docs))
    return rows.withColumn("block", F.pmod(F.xxhash64("row_id"), F.lit(blocks))).groupBy("block").applyInPandas(lambda pdf: pack_block(pdf, capacity), PIECES)


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from motif_blocks import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


QUERIES = {"op2_packing": op2_packing}
ORACLES: dict[str, str] = {}
