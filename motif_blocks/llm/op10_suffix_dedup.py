"""Exact removal of repeated passages by bucket-pointer refinement.

Two lengths are settled in one search. A byte goes if a string of ``LENGTH`` bytes over it also starts anywhere else. Beside it the
operator finds *passages*: runs of repeated strings of ``PASSAGE`` bytes that have ``WORDS`` words or LENGTH bytes at least, which is what
a reader would call a repeated passage of over 50 words, however short its words are. Suffixes are compared only where
either can hold:

1. Every window of PASSAGE bytes has one anchor, the leftmost of its q-grams with the least hash, so that equal windows have
   equal anchors at equal offsets. An anchor is kept if it occurs at two places, by a map-side combined minimum and
   maximum of places.
2. The windows of kept anchors are gathered by anchor, in contexts that overlap as little as the windows do. Equal contexts of
   one document are settled on the spot and sent once.
3. In each chunk of whole anchor groups the positions fall into buckets by their q-gram. Buckets are refined by sorting on the bucket
   identifiers of the positions one length further, and the refined identifiers serve for the next,
   twice as long refinement, until a bucket stands for PASSAGE bytes, and once more with an overlap for LENGTH bytes. Windows in buckets
   with two places are repeated. Equal longer windows begin with equal shorter ones, so that they meet at the same anchor.
4. Anchors with very many places are salted into groups of bounded size; one window of each bucket of such a group meets
   those of the other groups by a hash of the window, packed into as many parts as the anchor has groups.

Texts that are equal as a whole are one class: it is searched once, and removed as a whole where it is long enough.
What is written in between is deleted when the result is there, but for the last table, which the result reads.

Defined cases: a null text counts as empty; repeated rows are documents of their own (so they are copies); texts shorter than LENGTH
lose nothing; a null doc_id is carried through; an empty table gives an empty result; further columns are ignored (``cleaned`` keeps them,
whatever their names are).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import delete, free_name, materialize, small_batches, table

LENGTH = 400
PASSAGE = 240  # bytes of a string whose repetition may be part of a passage: fewer than 50 words have
WORDS = 50
GROUP = 512  # places of an anchor that meet in one group
SEGMENT = 1 << 22
CHUNK_BYTES = 1 << 20
_POSITION = np.uint64((1 << 24) - 1)
_odd = 0x9E3779B97F4A7C15  # fixed value: odd multiplier of the rolling hash
_table = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.uint64)
_powers: list[np.ndarray] = []


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(1 << 14, 1 << (n - 1).bit_length())
        inverse = pow(_odd, -1, 1 << 64)
        with np.errstate(over="ignore"):
            _powers[:] = [np.concatenate([[np.uint64(1)], np.cumprod(np.full(size - 1, b, np.uint64))]) for b in (_odd, inverse)]
    return _powers[0][:n], _powers[1][:n]


def grams(data: np.ndarray, q: int) -> np.ndarray:
    """64-bit hashes of all q-grams of ``data`` (uint8), mixed so that their order says nothing about the text."""
    n = len(data)
    up, down = _power_tables(n)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(_table[data] * up, out=sums[1:])
    h = (sums[q:] - sums[:-q]) * down[: n - q + 1]
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    return h


def anchors(data: np.ndarray, length: int, q: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(hash, position, first window, last window) of the anchors, segment by segment."""
    for base in range(0, max(0, len(data) - length + 1), SEGMENT):
        part = data[base : base + SEGMENT + length - 1]
        h = grams(part, q)
        w, n = length - q + 1, len(h)
        key = (h & ~_POSITION) | np.arange(n, dtype=np.uint64)
        grid = np.full(-(-n // w) * w, np.iinfo(np.uint64).max, np.uint64)
        grid[:n] = key
        grid = grid.reshape(-1, w)
        ahead = np.minimum.accumulate(grid, axis=1).ravel()
        behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
        starts = n - w + 1
        at = (np.minimum(behind[:starts], ahead[w - 1 : w - 1 + starts]) & _POSITION).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        last = np.concatenate([first[1:], [starts]]) - 1
        yield h[at[first]], at[first] + base, first + base, last + base


def _bytes(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode(), np.uint8)


def refine(ids: np.ndarray, at: np.ndarray, step: int) -> np.ndarray:
    """New identifiers for ``at``: sorted by own bucket, then by the bucket ``step`` further."""
    pair = ids[at].astype(np.uint64) * np.uint64(int(ids.max()) + 1 if len(ids) else 1) + ids[at + step].astype(np.uint64)
    return np.unique(pair, return_inverse=True)[1]


class Windows:
    """All windows of some contexts: place in the joined bytes, number of the context, bytes up to its end."""

    def __init__(self, contexts: list[bytes], starts: np.ndarray):
        self.data = np.frombuffer(b"".join(contexts), np.uint8)
        ends = np.cumsum([len(c) for c in contexts])
        base = ends - np.array([len(c) for c in contexts])
        self.first = np.cumsum(starts) - starts  # each context's first window
        self.row = np.repeat(np.arange(len(starts)), starts)
        self.offset = np.arange(len(self.row)) - self.first[self.row]
        self.place = base[self.row] + self.offset
        self.room = ends[self.row] - self.place

    def buckets(self, lengths: tuple[int, ...], q: int) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each length: bucket number and bucket size of all windows; size 0 where a window doesn't fit in its context."""
        levels = [q]
        while levels[-1] < lengths[0]:
            levels.append(2 * levels[-1])
        levels += lengths[1:]
        # from the longest level down: where identifiers of a level are looked up
        wanted, later = [], np.zeros(0, np.int64)
        for level, step in reversed(list(zip(levels, np.diff(levels + [levels[-1]]), strict=True))):
            marked = np.zeros(len(self.data), bool)
            marked[later] = marked[later + step] = True
            if level in lengths:
                marked[self.place[self.room >= level]] = True
            later = np.flatnonzero(marked)
            wanted.insert(0, later)
        first = grams(self.data, q)
        out, ids = [], np.zeros(len(self.data), np.int64)
        ids[wanted[0]] = np.unique(first[wanted[0]], return_inverse=True)[1]
        for k, level in enumerate(levels):
            if k:
                ids[wanted[k]] = refine(ids, wanted[k], level - levels[k - 1])
            if level in lengths:
                fits = self.room >= level
                own = ids[self.place]
                size = np.zeros(len(own), np.int64)
                size[fits] = np.bincount(own[fits])[own[fits]]
                out.append((own, size))
        return out

    def runs(self, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First and last window of each run of flagged windows in one context."""
        before, after = np.roll(flags, 1), np.roll(flags, -1)
        before[self.first] = False
        after[self.first - 1] = False
        return np.flatnonzero(flags & ~before), np.flatnonzero(flags & ~after)


def _runs(flags: np.ndarray) -> np.ndarray:
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.stack([np.flatnonzero(edge > 0), np.flatnonzero(edge < 0)], axis=1)


def _keyed(docs: DataFrame, *carried: Column) -> DataFrame:
    """Text (null: empty) and its two hashes, beside what is carried along."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(text.alias("body"), F.xxhash64(text).alias("k1"), F.hash(text).alias("k2"), *carried)


CONTEXT = "anchor long, salt int, salts int, k1 long, k2 int, lo long, starts int, context binary, wide boolean"
FOUND = "k1 long, k2 int, lo long, hi long, wide boolean, anchor long, part int, pack binary"


def _emit_anchors(length: int, q: int):
    """A row for each anchor of a text: least and greatest place (as hashes) and how many."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, k1, k2 = [], batch.column(1).to_numpy(), batch.column(2).to_numpy()
            seen: set = set()
            for i, text in enumerate(batch.column(0).to_pylist()):
                if len(text) * 4 < length or (key := (int(k1[i]), int(k2[i]))) in seen:
                    continue
                seen.add(key)
                for h, at, _, _ in anchors(_bytes(text), length, q):
                    place = ((at.astype(np.uint64) + np.uint64(key[0] & (2**64 - 1))) * np.uint64(_odd) ^ np.uint64(key[1] & 0xFFFFFFFF)).astype(np.int64)
                    order = np.argsort(h, kind="stable")
                    h, place = h[order], place[order]
                    edge = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
                    n = np.diff(np.append(edge, len(h)))
                    out.append((h[edge].astype(np.int64), np.minimum.reduceat(place, edge), np.maximum.reduceat(place, edge), n, np.full(len(edge), key[0], np.int64), np.full(len(edge), key[1], np.int32)))
            cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, t) for t in (np.int64,) * 5 + (np.int32,)]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["anchor", "a", "b", "n", "k1", "k2"])

    return run


def _emit_contexts(lengths: tuple[int, ...], q: int):
    length, reach = lengths[0], lengths[-1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in CONTEXT.split(", ")]
        types = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.bool_()]
        for batch in batches:
            rows: list[tuple] = []
            size = 0
            for text, k1, k2, kept in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                data, salts = _bytes(text), {x["anchor"]: x["salts"] for x in kept}
                wanted, raw = np.fromiter(salts, np.int64, len(salts)), data.tobytes()
                seen: dict[tuple, int] = {}
                settled: dict[bool, list[tuple[int, int]]] = {False: [], True: []}
                for h, at, first, last in anchors(data, length, q):
                    h = h.astype(np.int64)
                    for i in np.flatnonzero(np.isin(h, wanted)).tolist():
                        lo, hi, anchor = int(first[i]), int(last[i]), int(h[i])
                        context = raw[lo : hi + reach]
                        sent = (anchor, int(at[i]) - lo, hi - lo, hash(context), len(context))
                        if sent in seen:
                            settled[False] += [(x, x + hi - lo + length) for x in (lo, seen[sent])]
                            if len(context) >= reach:
                                settled[True] += [(x, x + len(context)) for x in (lo, seen[sent])]
                            continue
                        seen[sent] = lo
                        many = salts[anchor]
                        rows.append((anchor, hash((k1, lo)) % many, many, k1, k2, lo, hi - lo + 1, context, False))
                        size += len(context)
                for wide in {False, reach > length}:
                    for lo, hi in _merged(settled[wide]):
                        rows.append((k1 ^ lo, 0, 0, k1, k2, lo, hi, None, wide))
                if size > CHUNK_BYTES:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
                    rows, size = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

    return run


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, b) for a, b in out]


def _search(lengths: tuple[int, ...], q: int):
    def chunk(rows: list[tuple]) -> list[pa.RecordBatch]:
        rows = list({(r[0], r[3], r[4], r[5]): r for r in rows}.values())
        anchor, salt, salts, k1, k2, lo, starts = (np.array(c, np.int64) for c in list(zip(*rows, strict=True))[:7])
        w = Windows([r[7] for r in rows], starts)
        at, out = lo[w.row] + w.offset, []
        for level, (bucket, size) in enumerate(w.buckets(lengths, q)):
            length, wide = lengths[level], level > 0
            flags = size >= 2
            a, b = w.runs(flags)
            out.append(_found({"k1": k1[w.row[a]], "k2": k2[w.row[a]], "lo": at[a], "hi": at[b] + length}, wide))
            # windows of a salted anchor meet its other groups, in as many parts as there are groups: single ones, and one of each bucket
            salted = np.flatnonzero((salts[w.row] > 1) & (size > 0))
            one = salted[flags[salted]]
            some = np.concatenate([salted[~flags[salted]], one[np.unique(bucket[one], return_index=True)[1]]])
            if not len(some):
                continue
            row, seal = w.row[some], grams(w.data, length)[w.place[some]].astype(np.int64)
            part = seal % salts[row]
            order = np.lexsort((part, salt[row], anchor[row]))
            key = np.stack([anchor[row], salt[row], part])[:, order]
            edge = np.flatnonzero(np.concatenate([[True], (key[:, 1:] != key[:, :-1]).any(axis=0)]))
            entries = np.stack([seal, ~flags[some], k1[row], k2[row], at[some]], axis=1)[order]
            out.append(_found({"anchor": key[0, edge], "part": key[2, edge], "pack": [x.tobytes() for x in np.split(entries, edge[1:])]}, wide))
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            settled = pc.is_null(batch.column(7))
            for wide in (False, True):
                done = batch.filter(pc.and_(settled, pc.equal(batch.column(8), wide)))
                if done.num_rows:
                    yield _found({"k1": done.column(3), "k2": done.column(4), "lo": done.column(5), "hi": done.column(6)}, wide)
            for row in zip(*(c.to_pylist() for c in batch.filter(pc.invert(settled)).columns), strict=True):
                if size > CHUNK_BYTES and (held[-1][0], held[-1][1]) != (row[0], row[1]):
                    yield from chunk(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[7])
        if held:
            yield from chunk(held)

    return run


def _found(columns: dict, wide: bool) -> pa.RecordBatch:
    """A batch of FOUND with the given columns, and nulls in the others."""
    n = len(next(iter(columns.values())))
    types = {"k1": pa.int64(), "k2": pa.int32(), "lo": pa.int64(), "hi": pa.int64(), "wide": pa.bool_(), "anchor": pa.int64(), "part": pa.int32(), "pack": pa.binary()}
    columns = columns | {"wide": [wide] * n}

    def array(name: str) -> pa.Array:
        if name not in columns:
            return pa.nulls(n, types[name])
        return pa.array(columns[name]).cast(types[name]) if n else pa.nulls(0, types[name])

    return pa.RecordBatch.from_arrays([array(name) for name in types], list(types))


def _meet(lengths: tuple[int, ...]):
    """Windows that are single in their own group, but not among all groups of the anchor."""

    def settle(blobs: list[bytes], wide: bool) -> pa.RecordBatch:
        seal, own, k1, k2, lo = np.concatenate([np.frombuffer(b, np.int64).reshape(-1, 5) for b in blobs]).T
        _, inverse, n = np.unique(seal, return_inverse=True, return_counts=True)
        at = np.flatnonzero((own == 1) & (n[inverse] > 1))
        return _found({"k1": k1[at], "k2": k2[at], "lo": lo[at], "hi": lo[at] + lengths[wide]}, wide)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, blobs = None, []
        for batch in batches:
            for anchor, part, wide, pack in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if now != (anchor, part, wide):
                    if blobs:
                        yield settle(blobs, now[2])
                    now, blobs = (anchor, part, wide), []
                blobs.append(pack)
        if blobs:
            yield settle(blobs, now[2])

    return run


def spans(docs: DataFrame, length: int = PASSAGE, longer: int | None = None, group: int = GROUP) -> DataFrame:
    """(k1, k2, spans, wide): for each class of equal texts, the byte ranges that are repeated, in order; ``wide`` those for strings of ``longer`` bytes."""
    spark = docs.sparkSession
    small_batches(spark)
    q, lengths = length // 4, (length, longer) if longer else (length,)
    if length % 4 or lengths[-1] > 2 * length:
        raise ValueError("the length must be a multiple of four, and the longer one twice as long at most")
    texts = _keyed(docs, F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 62))).alias("first"), F.octet_length(F.col("text").cast("string")).alias("size")).filter(F.col("size") >= length)
    found, found_at = materialize(texts.select("body", "k1", "k2").mapInArrow(_emit_anchors(length, q), "anchor long, a long, b long, n long, k1 long, k2 int"), "op10-anchors")
    kept = found.groupBy("anchor").agg(F.min("a").alias("a"), F.max("b").alias("b"), F.sum("n").alias("n")).filter("a != b")
    # written, so that the join has plain exchanges on both sides and a common anchor can be split there
    kept, kept_at = materialize(kept.select("anchor", F.ceil(F.col("n") / group).cast("int").alias("salts")), "op10-kept")
    wanted = found.select("anchor", "k1", "k2").join(kept, "anchor").groupBy("k1", "k2").agg(F.collect_set(F.struct("anchor", "salts")).alias("kept"))
    classes = texts.groupBy("k1", "k2").agg(F.min("first").alias("first"), F.max("size").alias("size"), F.count(F.lit(1)).alias("copies"))
    chosen = wanted.join(classes.select("k1", "k2", "first"), ["k1", "k2"])
    contexts = texts.drop("size").join(chosen, ["k1", "k2", "first"]).select("body", "k1", "k2", "kept").mapInArrow(_emit_contexts(lengths, q), CONTEXT)
    dealt = contexts.repartition("anchor", "salt").sortWithinPartitions("anchor", "salt")
    seen, _ = materialize(dealt.mapInArrow(_search(lengths, q), FOUND), "op10-found")
    delete(spark, found_at)
    delete(spark, kept_at)
    parts = seen.filter("pack is not null").select("anchor", "part", "wide", "pack").repartition("anchor", "part", "wide").sortWithinPartitions("anchor", "part", "wide")
    across = parts.mapInArrow(_meet(lengths), FOUND).select("k1", "k2", "lo", "hi", "wide")
    copies = classes.filter("copies > 1").select("k1", "k2", F.lit(0).cast("long").alias("lo"), F.lit(1 << 62).alias("hi"), F.explode(F.array(F.lit(False), F.col("size") >= lengths[-1])).alias("wide"))
    rows = seen.filter("pack is null").select("k1", "k2", "lo", "hi", "wide").union(across).union(copies)
    some = lambda flag: F.array_sort(F.collect_set(F.when(F.col("wide") == flag, F.struct("lo", "hi"))))
    return rows.groupBy("k1", "k2").agg(some(False).alias("spans"), some(True).alias("wide"))


def _inside(raw: bytes, found: list | None) -> list[tuple[int, int]]:
    return [(a, min(b, len(raw))) for a, b in _merged([(x["lo"], x["hi"]) for x in found or []])]


def _passages(raw: bytes, found: list | None, words: int, length: int) -> list[tuple[int, int]]:
    """Merged ranges that hold enough words, or enough bytes where words are few and long."""
    return [(a, b) for a, b in _inside(raw, found) if b - a >= length or len(raw[a:b].split()) >= words]


def _rest(raw: bytes, gone: list[tuple[int, int]]) -> bytes:
    at, kept = 0, []
    for a, b in gone:
        kept.append(raw[at:a])
        at = b
    return b"".join([*kept, raw[at:]])


def digests(docs: DataFrame, length: int = LENGTH, passage: int = PASSAGE, words: int = WORDS) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for each document, by strings of ``length`` bytes; n_passages and passage_bytes count its repeated passages."""
    columns = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passages long, passage_bytes long"
    types = [pa.int64()] * 3 + [pa.string()] + [pa.int64()] * 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, found, wide in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
                raw = text.encode()
                gone, runs = _inside(raw, wide), _passages(raw, found, words, length)
                rows.append((len(raw), sum(b - a for a, b in gone), len(gone), hashlib.sha256(_rest(raw, gone)).hexdigest(), len(runs), sum(b - a for a, b in runs)))
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], [x.split()[0] for x in columns.split(", ")])

    joined = _keyed(docs, F.col("doc_id").cast("long").alias("doc_id")).join(spans(docs, passage, length), ["k1", "k2"], "left")
    return joined.select("doc_id", "body", "spans", "wide").mapInArrow(run, columns)


def cleaned(docs: DataFrame, passage: int = PASSAGE, words: int = WORDS, length: int = LENGTH) -> DataFrame:
    """``docs`` with the repeated passages cut out of text; bytes of a character that is cut through go with it."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = list(batch.columns)
            found = cols.pop()
            if found.null_count < len(found):
                texts = zip(cols[at], found, strict=True)  # one at a time, not all of a batch as Python objects
                cols[at] = pa.array((t.as_py() if not f.is_valid else without(t.as_py(), f.as_py()) for t, f in texts), pa.string())
            yield pa.RecordBatch.from_arrays(cols, batch.schema.names[:-1])

    def without(text: str, found: list) -> str:
        raw = text.encode()
        gone = _passages(raw, found, words, length)
        return _rest(raw, gone).decode(errors="ignore") if gone else text

    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    joined = _keyed(docs, row).drop("body").join(spans(docs, passage), ["k1", "k2"], "left")
    names = [F.col("row").getField(c).alias(c) for c in docs.columns]
    names[at] = names[at].cast("string").alias("text")
    plain = joined.select(*names)
    return joined.select(*names, F.col("spans").alias(free_name(docs, "spans"))).mapInArrow(run, plain.schema)


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))


QUERIES = {"op10_suffix_dedup": op10_suffix_dedup}
ORACLES: dict[str, str] = {}
