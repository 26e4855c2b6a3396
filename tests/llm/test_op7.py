"""Counts and base scores against plain counting; the model on held-out documents; the mixture as a distribution."""

import math
import re
import zlib
from collections import Counter

import numpy as np

from motif_blocks.llm import op7_language_model as op

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def plain(rows):
    toks = {k: [*WORD.findall((t or "").translate(LOWER)), None] for k, (_, t) in enumerate(rows)}
    out_of = {k: i is not None and zlib.crc32(str(i).encode()) % 7 == 2 for k, (i, _) in enumerate(rows)}
    c = Counter(w for k, ws in toks.items() if not out_of[k] for w in ws)
    n, v = sum(c.values()), len(c)
    return [(i, out_of[k], len(toks[k]), sum(c[w] > 0 for w in toks[k]), n, sum(math.log10((c[w] + 1) / (n + v + 1)) for w in toks[k])) for k, (i, _) in enumerate(rows)]


def check(docs, rows):
    got = op.scored(docs).collect()
    key = lambda r: (str(r[0]), r[2], round(r[5], 6))
    for a, b in zip(sorted((tuple(r)[:6] for r in got), key=key), sorted(plain(rows), key=key), strict=True):
        assert a[:5] == b[:5] and abs(a[5] - b[5]) < 1e-6 * max(1, abs(b[5]))
    return got


def test_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = check(docs, [(r.doc_id, r.text) for r in docs.collect()])
    held = [r for r in got if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_edges(spark):
    rows = [(1, None), (2, ""), (3, " \t"), (None, "A b"), (5, "a B É"), (5, "a B É"), (9, "w" * 300_000 + " x")]
    check(spark.createDataFrame([(*r, 1.0) for r in rows], "doc_id long, text string, score double"), rows)
    assert op.scored(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def plain_scores(rows):
    """log10 probabilities of all rows by dictionaries: the same mixture, learned from the single held-out tokens."""
    toks = [[None, *WORD.findall((t or "").translate(LOWER)), None] for _, t in rows]
    role = []
    for i, _ in rows:
        crc = zlib.crc32(str(i).encode()) if i is not None else zlib.crc32(b"")
        role.append("out" if i is not None and crc % 7 == 2 else "tune" if crc // 7 % 10 == 0 else "keep")

    def counted(kinds):
        one, two = Counter(), Counter()
        for ws, r in zip(toks, role, strict=True):
            if r in kinds:
                one.update(ws[1:])
                two.update(zip(ws, ws[1:], strict=False))
        return one, two, sum(one.values())

    def parts(model, before, word, even):
        one, two, n = model
        return int(min(op.BUCKETS - 1, np.ceil(np.log2(one[before] + 1)))), np.array([two[before, word] / max(1, one[before]), one[word] / max(1, n), even])

    keep, both = counted({"keep"}), counted({"keep", "tune"})
    even = 1 / (len(both[0]) + 1)
    held = [parts(keep, a, b, even) for ws, r in zip(toks, role, strict=True) if r == "tune" for a, b in zip(ws, ws[1:], strict=False)]
    w = np.full((op.BUCKETS, 3), 1 / 3)
    w[0] = [0, 0.9, 0.1]
    for _ in range(60):
        new = np.full((op.BUCKETS, 3), 0.01)
        for b, p in held:
            joint = w[b] * p
            new[b] += joint / max(joint.sum(), 1e-300)
        new[0, 0] = 0
        w = new / new.sum(axis=1, keepdims=True)
    out = []
    for ws in toks:
        total = 0.0
        for a, b in zip(ws, ws[1:], strict=False):
            k, p = parts(both, a, b, even)
            total += math.log10(float(w[k] @ p))
        out.append(total)
    return out


def test_scores_equal_a_plain_model(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").limit(60).collect()]
    got = {r.doc_id: r for r in op.scored(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for (i, _), want in zip(rows, plain_scores(rows), strict=True):
        assert abs(got[i].score - want) < 0.002 * abs(want) and math.isclose(got[i].perplexity, 10 ** (-got[i].score / got[i].n_tokens))


def test_rows_that_fill_a_block(spark, monkeypatch):
    """Repeated rows go in once with their number, and counts, scores and rows stay the same."""
    rows = [(1, "a b c a b")] * 40 + [(2, "a b d")] * 3 + [(i, f"w{i} a b") for i in range(3, 40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = sorted(tuple(r) for r in check(docs, rows))
    monkeypatch.setattr(op, "BLOCK_BYTES", 600)
    got = sorted(tuple(r) for r in check(docs, rows))
    assert len(got) == len(want) and all(a[:5] == b[:5] and math.isclose(a[6], b[6], rel_tol=1e-9) for a, b in zip(got, want, strict=True))


def test_token_hashes_do_not_depend_on_place():
    words = ["ab", "É", "x" * 70_000, "ab", "longer-word", "y" * 200_000, "ab"]
    tok, per = op.tokens([" ".join(words), None, "ab  AB"])
    assert per.tolist() == [8, 1, 3] and tok[0] == tok[3] == tok[6] == tok[9] == tok[10] and tok[7] == tok[8] == tok[11] == op.END
    assert len(set(tok.tolist())) == 6


def test_counts_pack():
    c = np.array([0, 1, 254, 255, 256, 10**12, 3])
    assert op.unpack_counts(op.pack_counts(c)).tolist() == c.tolist()


def test_weights_follow_the_better_estimate():
    w = op.learn(np.array([5, 9]), np.array([1.0, 0.0]), np.array([1e-6, 1.0]), np.array([1000.0, 1000.0]), 1e-6)
    assert w[5].argmax() == 0 and w[9].argmax() == 1 and np.allclose(w.sum(axis=1), 1)
