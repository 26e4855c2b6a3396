"""Every stage of the pipeline against a plain version, on a table with nulls, empty texts, repeated rows and clashing columns."""

import re
import zlib

import numpy as np
from motif_blocks import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

import corpus_pipeline as pipeline
from motif_blocks.llm import op4_decontamination, op6_quality

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, score string, predicted int, held_out string, __text string, had_text int, spans string, text_hash int"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Documents of sf0.001 with odd rows and columns, beside labels and benchmark."""
    at = str(tmp_path_factory.mktemp("tables"))
    rows = [(r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    rows += rows[:3] + [(None, rows[5][1], "en", "s", 1), (9001, None, None, None, None), (9002, "", "en", "s", 0), (9003, "  ", "en", "s", 2), (None, None, None, None, None)]
    spark.createDataFrame([(*r, "x", 0, "h", "t", 3, "sp", 4) for r in rows], COLUMNS).write.parquet(f"{at}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"/root/testdata/sf0.001/{name}.parquet").write.parquet(f"{at}/{name}.parquet")
    return at


@pytest.fixture(scope="module")
def stages(spark, folder):
    """(input rows, output rows) of each stage, one after the other."""
    docs, seen = spark.read.parquet(f"{folder}/documents.parquet"), []
    for k, (_, stage) in enumerate(pipeline.STAGES):
        out, _ = pipeline.materialize(stage(spark, docs, folder), f"test-{k}")
        if k < len(pipeline.STAGES) - 1:
            assert out.columns == docs.columns and {r.predicted for r in out.collect()} == {0}
        seen.append((docs.collect(), out.collect()))
        docs = out
    return seen


def key(row):
    return str(row)


def test_quality(spark, folder, stages):
    before, after = stages[0]
    labels = spark.read.parquet(f"{folder}/labels.parquet")
    model = op6_quality.train(spark.read.parquet(f"{folder}/documents.parquet"), labels)

    def score(text):
        row, total = op6_quality.statistics(text), model.base
        for n in model.roots:
            while model.left[n] >= 0:
                n = model.left[n] + (row[model.feature[n]] > model.threshold[n])
            total += model.value[n]
        return 1 / (1 + np.exp(-total))

    assert sorted(map(key, after)) == sorted(key(r) for r in before if score(r.text) >= 0.7)


def shingles(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(str.maketrans({c: chr(c + 32) for c in range(65, 91)})))
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def test_one_document_of_each_group(stages):
    before, after = stages[1]
    ids = sorted({r.doc_id for r in before if r.doc_id is not None})
    sets = {}
    for r in before:
        if r.doc_id is not None:
            sets[r.doc_id] = shingles(r.text)
    top = {i: i for i in ids}

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    for i in ids:
        for j in ids:
            if j < i and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                top[b] = a
    assert sorted(r.doc_id for r in after if r.doc_id is not None) == sorted(i for i in ids if find(i) == i)
    assert sum(r.doc_id is None for r in after) == sum(r.doc_id is None for r in before)


def test_repeated_passages(stages):
    before, after = stages[2]
    raw = [(r.text or "").encode() for r in before]
    seen = {}
    for t in raw:
        for i in range(len(t) - 239):
            seen[t[i : i + 240]] = seen.get(t[i : i + 240], 0) + 1
    want = []
    for r, t in zip(before, raw, strict=True):
        gone = bytearray(len(t) + 1)
        for i in range(len(t) - 239):
            if seen[t[i : i + 240]] > 1:
                gone[i : i + 240] = b"\1" * 240
        for run in re.finditer(b"\1+", bytes(gone)):
            if run.end() - run.start() < 400 and len(t[run.start() : run.end()].split()) < 50:
                gone[run.start() : run.end()] = bytes(run.end() - run.start())
        kept = bytes(b for b, g in zip(t, gone, strict=False) if not g).decode(errors="ignore")
        if kept or not r.text:
            want.append((r.doc_id, r.text if r.text is None else kept, None if r.text is None else len(kept)))
    assert sorted(map(key, ((r.doc_id, r.text, r.n_chars) for r in after))) == sorted(map(key, want))


def distance(item, text):
    row = [0] * (len(text) + 1)
    for i, w in enumerate(item, 1):
        new = [i]
        for j, x in enumerate(text, 1):
            new.append(min(row[j - 1] + (w != x), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def test_decontamination(spark, folder, stages):
    before, after = stages[3]
    items = [op4_decontamination.words_of(r.text) for r in spark.read.parquet(f"{folder}/benchmark.parquet").collect()]
    items = [x for x in items if x]

    def near(text):
        words = op4_decontamination.words_of(text or "")
        return any(len(set(x) & set(words)) * 3 >= len(set(x)) and distance(x, words) <= int(op4_decontamination.BUDGET * len(x)) for x in items)

    assert sorted(map(key, after)) == sorted(key(r) for r in before if not near(r.text))


def test_packing(stages):
    before, after = stages[4]
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = sorted(key((r.doc_id, len(lib.encode(r.text or "", add_special_tokens=False).ids) + 1)) for r in before)
    pieces = {}
    for r in after:
        pieces.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all(sum(n for _, n in p) <= 1024 and [a for a, _ in sorted(p)] == list(np.cumsum([0] + [n for _, n in sorted(p)])[:-1]) for p in pieces.values())
    assert sorted(key((r.doc_id, r.doc_tokens)) for r in after if r.start == 0) == want
    texts = {r.doc_id: r.text for r in before if r.doc_id is not None}
    for r in after:
        if r.doc_id in texts:
            ids = np.array([*lib.encode(texts[r.doc_id] or "", add_special_tokens=False).ids, 0], "<u4")
            assert zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32


def test_empty_tables(spark, folder, tmp_path):
    for name in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{folder}/{name}.parquet").limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


def test_run_is_the_stages(spark, folder, stages):
    got = pipeline.run(spark, folder).collect()
    assert sum(r.length for r in got) == sum(r.length for r in stages[-1][1])
