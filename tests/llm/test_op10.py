"""Repeated passages against a search over all pairs of windows."""

import hashlib
import random
from collections import Counter

import numpy as np

from motif_blocks.llm import op10_suffix_dedup as op


def brute(texts, length):
    raw = [(t or "").encode() for t in texts]
    seen = Counter(r[i : i + length] for r in raw for i in range(len(r) - length + 1))
    out = []
    for r in raw:
        gone = bytearray(len(r))
        for i in range(len(r) - length + 1):
            if seen[r[i : i + length]] > 1:
                gone[i : i + length] = b"\1" * length
        kept = bytes(b for b, g in zip(r, gone, strict=True) if not g)
        runs = sum(1 for i in range(len(gone)) if gone[i] and (i == 0 or not gone[i - 1]))
        out.append((len(r), sum(gone), runs, hashlib.sha256(kept).hexdigest()))
    return out


def texts():
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdé") for _ in range(r.randint(1, 8)))
    prose = lambda n: " ".join(word() for _ in range(n))
    passage, line = prose(90), prose(100)
    near = prose(150)
    out = [None, "", "short", "a" * 1500, "ab" * 700, prose(300), prose(20) + passage + prose(30), prose(10) + passage + prose(60), passage[:399], passage[:401]]
    out += [near[:k] + "X" + near[k:] for k in (5, 200, 420, 800)] + [near, near, line + line, line + prose(3) + line[:-1]]
    out += [prose(r.randint(0, 40)) + passage[20:440] + prose(r.randint(0, 40)) for _ in range(14)]
    return out


def test_against_all_windows(spark):
    ts = texts()
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(ts)], "doc_id long, text string, lo string")
    want = brute(ts, 400)
    got = {r.doc_id: tuple(r)[1:5] for r in op.digests(docs).collect()}
    assert [got[i] for i in range(len(ts))] == want


def marked(text, seen, length):
    raw = (text or "").encode()
    gone = bytearray(len(raw))
    for i in range(len(raw) - length + 1):
        if seen[raw[i : i + length]] > 1:
            gone[i : i + length] = b"\1" * length
    return [(int(a), int(b)) for a, b in op._runs(np.frombuffer(bytes(gone), np.uint8))]


def test_both_lengths_in_salted_groups(spark):
    """Groups of two places meet through the packed windows; runs of both lengths equal a search over all windows."""
    ts = texts()
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(ts)], "doc_id long, text string")
    keys = {(r.k1, r.k2): r.body for r in op._keyed(docs).collect()}
    raw = [(t or "").encode() for t in ts]
    for group in (2, 4096):
        rows = {keys[r.k1, r.k2]: r for r in op.spans(docs, 240, 400, group=group).collect()}
        for length, name in ((240, "spans"), (400, "wide")):
            seen = Counter(r[i : i + length] for r in raw for i in range(len(r) - length + 1))
            for t in ts:
                got = op._inside((t or "").encode(), getattr(rows[t or ""], name)) if (t or "") in rows else []
                assert got == marked(t, seen, length)


def test_passages(spark):
    """A passage of 51 short words goes from all texts that have it, a shorter one of 40 and a single text's words stay."""
    r = random.Random(3)
    word = lambda k=4: "".join(r.choice("abcdefgh") for _ in range(k))
    prose = lambda n, k=4: " ".join(word(k) for _ in range(n))
    long, short = prose(51, 5), prose(40, 4)
    ts = [f"{prose(60)} {p} {prose(60)}" for p in (long, long, long, short, short)] + [prose(100)]
    docs = spark.createDataFrame([(i, t, f"s{i}") for i, t in enumerate(ts)], "doc_id long, text string, spans string")
    kept = {x.doc_id: (x.text, x.spans) for x in op.cleaned(docs).collect()}
    assert all(long not in kept[i][0] and ts[i].startswith(kept[i][0][:240]) and len(ts[i]) - len(kept[i][0]) <= len(long) + 4 for i in range(3))
    assert all(kept[i] == (ts[i], f"s{i}") for i in (3, 4, 5))
    rows = {x.doc_id: x for x in op.digests(docs).collect()}
    assert [rows[i].n_passages for i in range(6)] == [1, 1, 1, 0, 0, 0] and all(rows[i].n_removed == 0 for i in range(6))


def test_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = docs.orderBy("doc_id").collect()
    want = brute([r.text for r in rows], 400)
    got = {r.doc_id: tuple(r)[1:5] for r in op.digests(docs).collect()}
    assert [got[r.doc_id] for r in rows] == want


def test_edges(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert op.digests(empty).count() == 0
    same = spark.createDataFrame([(7, "q" * 401), (7, "q" * 401), (None, None)], "doc_id long, text string")
    got = sorted(((r.doc_id, r.n_removed, r.n_spans) for r in op.digests(same).collect()), key=str)
    assert got == sorted([(7, 401, 1), (7, 401, 1), (None, 0, 0)], key=str)
    kept = op.cleaned(spark.createDataFrame([(1, "é" * 300, "k"), (2, "é" * 300 + "z", "l"), (3, None, "m")], "doc_id long, text string, spans string")).orderBy("doc_id").collect()
    assert [(r.text, r.spans) for r in kept] == [("", "k"), ("z", "l"), (None, "m")]
