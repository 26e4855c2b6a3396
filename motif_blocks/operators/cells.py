"""Triangles of a large store in cells: part of the upper lists is held, all lists pass by.

A join of edges with lists would carry a list for each edge. Here a list goes once to each part of the vertices in which it has an
entry: lists are written once, a part's own lists are held, decoded, in a cell, and those that lead there pass by one after the other. The
parts are so many that what a cell holds stays bounded; what passes by is shared out over ``rows`` cells a part.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .order import Store, id_of, kept

HELD = 1 << 24  # entries of the lists that a cell holds, about (4 bytes each, and their compressed form while the cell is built)
LONG = 256  # from so many entries on, lists are looked through one by one


def _encode(keys: np.ndarray) -> bytes:
    """Sorted keys as differences, byte by byte of all: the high bytes are zeros."""
    steps = np.diff(keys, prepend=0).astype("<i8")
    return zlib.compress(steps.view(np.uint8).reshape(-1, 8).T.tobytes(), 1)


def _decode(blob: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(zlib.decompress(blob), np.uint8).reshape(8, -1).T.copy().view("<i8").ravel())


def _mixed(keys: np.ndarray) -> np.ndarray:
    """Keys spread evenly, whatever their bits."""
    x = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(32))


def packed_lists(store: Store) -> DataFrame:
    """(v, size, nbrs): upper lists in compressed form."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = b.column(1)
            ends, keys = col.offsets.to_numpy(), col.values.to_numpy()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.diff(ends), pa.int32()), pa.array([_encode(keys[x:y]) for x, y in zip(ends[:-1], ends[1:], strict=True)], pa.binary())], ["v", "size", "nbrs"])

    return kept(store.up_lists.mapInArrow(pack, "v long, size int, nbrs binary"), "lists")


class _Cell:
    """Held lists, and the closing edges that a list passing by has with them."""

    def __init__(self, own: list[tuple[int, bytes]]):
        own.sort(key=lambda x: x[0])
        self.keys, self.known = np.array([v for v, _ in own], np.int64), np.zeros(0, np.int64)
        sizes, some = np.zeros(len(own), np.int64), []
        for i, (_, blob) in enumerate(own):  # decoded twice, so that all keys are never held at once
            some.append(_decode(blob))
            sizes[i] = len(some[-1])
            if len(some) == 1000 or i + 1 == len(own):
                self.known, some = np.union1d(self.known, np.concatenate(some)), []
        self.ends = np.concatenate([[0], np.cumsum(sizes)])
        self.at = np.zeros(self.ends[-1], np.int32)
        for i, (_, blob) in enumerate(own):
            self.at[self.ends[i] : self.ends[i + 1]] = np.searchsorted(self.known, _decode(blob))
        self.mark = np.zeros(len(self.known), bool)

    @staticmethod
    def _found(keys: np.ndarray, among: np.ndarray) -> np.ndarray:
        """Positions in ``among``, sorted, of the keys that are there."""
        i = np.searchsorted(among, keys)
        i[i == len(among)] = 0
        return i[among[i] == keys] if len(among) else i[:0]

    def closing(self, nbrs: np.ndarray, rows: bool) -> tuple[int, np.ndarray, np.ndarray]:
        """How many triangles the list's vertex makes with held ones, and with ``rows`` their middle and last keys."""
        held, ends = self._found(nbrs, self.keys), self._found(nbrs, self.known)
        if not len(held) or not len(ends):
            return 0, held[:0], held[:0]
        self.mark[ends] = True
        starts, sizes = self.ends[held], self.ends[held + 1] - self.ends[held]
        n, mid, last = 0, [], []
        slow = sizes >= LONG
        for h, a, z in zip(held[slow], starts[slow], starts[slow] + sizes[slow], strict=True):
            hit = self.mark[self.at[a:z]]
            if rows:
                where = a + np.flatnonzero(hit)
                mid.append(np.full(len(where), self.keys[h]))
                last.append(self.known[self.at[where]])
            else:
                n += np.count_nonzero(hit)
        quick, starts, sizes = held[~slow], starts[~slow], sizes[~slow]
        if len(quick):
            where = np.arange(sizes.sum()) + np.repeat(starts - np.cumsum(sizes) + sizes, sizes)
            hit = self.mark[self.at[where]]
            if rows:
                mid.append(np.repeat(self.keys[quick], sizes)[hit])
                last.append(self.known[self.at[where[hit]]])
            else:
                n += np.count_nonzero(hit)
        self.mark[ends] = False
        if rows:
            mid, last = np.concatenate(mid), np.concatenate(last)
            return len(mid), mid, last
        return n, held[:0], held[:0]


def _dealt(store: Store, held: int, rows: int | None) -> DataFrame:
    """(cell, passing, v, nbrs), sorted by the first two within partitions: a list for the part it is held in, and for each part that it leads to."""
    lists = packed_lists(store)
    entries = lists.agg(F.sum("size")).first()[0] or 0
    parts = max(1, -(-entries // held))
    cores = store.up.sparkSession.sparkContext.defaultParallelism
    share = min(8, max(1, -(-2 * cores // parts))) if rows is None else rows

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v, blobs = b.column(0).to_numpy(), b.column(2).to_pylist()
            mine, row = (_mixed(v) % np.uint64(parts)).astype(int), (_mixed(v) // np.uint64(parts) % np.uint64(share)).astype(int)
            cells, passing, at = [], [], []
            for i, (blob, size) in enumerate(zip(blobs, b.column(1).to_pylist(), strict=True)):
                if size > 1:  # a list of one closes nothing
                    own = [int(p) * share + row[i] for p in np.unique(_mixed(_decode(blob)) % np.uint64(parts))]
                    cells += own
                    passing += [True] * len(own)
                    at += [i] * len(own)
                cells += range(mine[i] * share, (mine[i] + 1) * share)
                passing += [False] * share
                at += [i] * share
            for k in range(0, len(at), 1 << 12):
                ids = np.array(at[k : k + (1 << 12)])
                yield pa.RecordBatch.from_arrays([pa.array(cells[k : k + (1 << 12)], pa.int32()), pa.array(passing[k : k + (1 << 12)], pa.bool_()), pa.array(v[ids]), pa.array([blobs[i] for i in ids], pa.binary())], ["cell", "passing", "v", "nbrs"])

    out = lists.mapInArrow(deal, "cell int, passing boolean, v long, nbrs binary")
    return out.repartitionById(parts * share, F.col("cell")).sortWithinPartitions("cell", "passing")


def triangles(store: Store, rows: bool, held: int = HELD, share: int | None = None) -> DataFrame:
    """k1 < k2 < k3, a row per triangle, or (n) for some of them at a time."""

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, own, cell = None, [], None
        for b in batches:
            n, found = 0, []
            for c, passing, v, blob in zip(*(x.to_pylist() for x in b.columns), strict=True):
                if c != at:
                    at, own, cell = c, [], None
                if not passing:
                    own.append((v, blob))
                    continue
                if cell is None:
                    cell, own = _Cell(own), []
                k, mid, last = cell.closing(_decode(blob), rows)
                n += k
                if rows and k:
                    found.append((np.full(k, v), mid, last))
                    if n > 1 << 18:
                        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], ["k1", "k2", "k3"])
                        n, found = 0, []
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], ["k1", "k2", "k3"])
            elif not rows:
                yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], ["n"])

    return _dealt(store, held, share).mapInArrow(meet, "k1 long, k2 long, k3 long" if rows else "n long")


def match_triangles(store: Store) -> DataFrame:
    return triangles(store, True).select(*(id_of(F.col(f"k{v}")).alias(f"u{v}") for v in (1, 2, 3)))


def count_triangles(store: Store, alias: str = "n") -> DataFrame:
    return triangles(store, False).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias(alias))
