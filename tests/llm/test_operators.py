"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns for each operator."""

import hashlib
import random
import zlib

import numpy as np
from motif_blocks import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from motif_blocks.llm import bpe_text, common, op2_packing, op3_sharding, op4_decontamination, op5_token_counts, op6_quality, op8_jaccard_join, op9_warc
from motif_blocks.llm import op1_nn_descent as op1

VOCAB = _tokenizer_assets.path("byte_bpe_50k.json")
TEXTS = [None, "", " ", "a", "Hello world, it's 12 o'clock!", "Hello world, it's 12 o'clock!", "é ß 漢字  x", "<|endoftext|>a<|endoftext|>", "w " * 3000, "x" * 5000]


@pytest.fixture(scope="module")
def lib():
    return Tokenizer.from_file(VOCAB)


def docs_of(spark, texts=TEXTS):
    return spark.createDataFrame([(i if i != 4 else None, t, "n", 7.0, 1) for i, t in enumerate(texts)], "doc_id long, text string, block string, score double, n long")


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string")


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=st.one_of(st.characters(codec="utf-8"), st.sampled_from(" \t\n\x85\xa0\x1c 'sdlvt²ªéaA1.,")), max_size=40))
def test_pre_tokens_equal_the_library(text):
    lib = Tokenizer.from_file(VOCAB) if not hasattr(test_pre_tokens_equal_the_library, "lib") else test_pre_tokens_equal_the_library.lib
    test_pre_tokens_equal_the_library.lib = lib
    assert op2_packing.Ids(VOCAB).text(text) == np.array(lib.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
    assert "".join(bpe_text.pre_tokens(text)) == text


def test_op5(spark, lib):
    got = {r.doc_id: r for r in op5_token_counts.token_counts(docs_of(spark), VOCAB).collect()}
    for i, t in enumerate(TEXTS):
        r = got[i if i != 4 else None]
        assert (r.n_bytes, r.n_tokens) == (len((t or "").encode()), len(lib.encode(t or "", add_special_tokens=False).ids)) and r.over_limit == (r.n_tokens > 1024)
    assert op5_token_counts.token_counts(empty(spark), VOCAB).count() == 0


def test_op2(spark, lib):
    rows = op2_packing.pack(docs_of(spark), VOCAB).collect()
    for i, t in enumerate(TEXTS):
        ids = np.array([*lib.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        own = sorted((r for r in rows if r.doc_id == (i if i != 4 else None)), key=lambda r: r.start)
        assert [r.start for r in own] == list(np.cumsum([0] + [r.length for r in own])[:-1]) and sum(r.length for r in own) == len(ids) == own[0].doc_tokens
        assert all(zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for r in own)
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append(r)
    for own in by.values():
        own.sort(key=lambda r: r.offset)
        assert [r.offset for r in own] == list(np.cumsum([0] + [r.length for r in own])[:-1]) and sum(r.length for r in own) <= 1024
    assert len(by) == -(-sum(r.length for r in rows) // 1024)
    assert op2_packing.pack(empty(spark), VOCAB).count() == 0


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 256), max_size=120))
def test_differencing(sizes):
    parts = op2_packing.windows(sizes)
    assert sorted(i for p in parts for i in p) == list(range(len(sizes)))
    assert all(sum(sizes[i] for i in p) <= 1024 for p in parts)


def test_op3(spark):
    docs = spark.createDataFrame([(i if i else None, f"t{i}" * (i % 7), "x") for i in range(40)], "doc_id long, text string, lang string")
    store = op3_sharding.ShardStore(spark, common.fresh_path(spark, "t3"))
    arrival = op3_sharding.F.coalesce(op3_sharding.F.floor(op3_sharding.F.col("doc_id") / 4), op3_sharding.F.lit(-1))
    v1 = store.append(docs.filter("doc_id < 20 or doc_id is null"), arrival)
    v2 = store.append(docs.filter("doc_id >= 20"), arrival)
    v3 = store.compact(target=200, fanout=2)
    assert (v1, v2) == (1, 2) and v3 == 3 and store.manifest(3).count() < store.manifest(2).count()
    want = sorted(map(str, docs.collect()))
    assert all(sorted(map(str, store.read(v).select(docs.columns).collect())) == want for v in (2, 3))
    assert store.read(1).count() == 20
    with pytest.raises(Exception, match="(?i)exist"):
        store._commit(store.manifest(3), 3, store.schema(3))
    bare = op3_sharding.ShardStore(spark, common.fresh_path(spark, "t3"))
    assert bare.append(empty(spark), arrival) == 1 and bare.compact() == 1 and bare.read().count() == 0


def test_op3_store_opened_again(spark):
    """A store opened by another object, later columns, names that are the store's own or its plan's, and what vacuum leaves."""
    F = op3_sharding.F
    root = common.fresh_path(spark, "t3")
    docs = spark.createDataFrame([(i, "t" * i, f"s{i}", i, "z") for i in range(12)], "doc_id long, text string, shard string, `into` int, tier string")
    op3_sharding.ShardStore(spark, root).append(docs.filter("doc_id < 6"), F.col("doc_id"))
    op3_sharding.ShardStore(spark, root).append(docs.filter("doc_id >= 6").withColumn("late", F.lit(1)), F.col("doc_id"))
    store = op3_sharding.ShardStore(spark, root)
    assert store.read(1).count() == 6 and "late" not in store.read(1).columns
    with pytest.raises(ValueError, match="into"):
        store.append(docs.withColumn("into", F.lit("x")), F.col("doc_id"))
    store.compact(target=1000, fanout=2)
    again = op3_sharding.ShardStore(spark, root)
    got = {r.doc_id: (r.text, r.data_shard, r["into"], r.tier, r.late) for r in again.read().collect()}
    assert got == {i: ("t" * i, f"s{i}", i, "z", None if i < 6 else 1) for i in range(12)}
    assert again.vacuum() >= 1 and {r.doc_id: r.text for r in again.read().collect()} == {i: "t" * i for i in range(12)}
    long = spark.createDataFrame([(1, "x" * 3_000_000)], "doc_id long, text string")
    other = op3_sharding.ShardStore(spark, common.fresh_path(spark, "t3"))
    other.append(long, F.col("doc_id"))
    assert other.read().first().text == "x" * 3_000_000


def edit_distance(item, text):
    row = [0] * (len(text) + 1)
    for i, w in enumerate(item, 1):
        new = [i]
        for j, x in enumerate(text, 1):
            new.append(min(row[j - 1] + (w != x), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def test_op4(spark):
    r = random.Random(2)
    words = [f"w{i}" for i in range(30)]
    items = [[r.choice(words) for _ in range(r.randint(3, 25))] for _ in range(12)]
    texts = []
    for _ in range(120):
        base = [r.choice(words) for _ in range(r.randint(0, 60))]
        item = list(r.choice(items))
        for _ in range(r.randint(0, 6)):
            k = r.randrange(len(item))
            item[k : k + 1] = r.choice([[], [r.choice(words)], [item[k], r.choice(words)]])
            item = item or ["w1"]
        at = r.randint(0, len(base))
        texts.append(base[:at] + item + base[at:])
    docs = spark.createDataFrame([*((i, ", ".join(t).upper(), 0) for i, t in enumerate(texts)), (500, None, 0), (501, "", 0)], "doc_id long, text string, item_id int")
    bench = spark.createDataFrame([*((i, " ".join(t), "") for i, t in enumerate(items)), (90, None, ""), (91, "", "")], "item_id long, text string, doc_id string")
    want = {(i, j, d) for i, t in enumerate(texts) for j, x in enumerate(items) if (d := edit_distance(x, t)) <= int(op4_decontamination.BUDGET * len(x))}
    for size in (8 << 20, 200):
        assert {(x.doc_id, x.item_id, x.distance) for x in op4_decontamination.contaminated(docs, bench, block_bytes=size).collect()} == want
    kept = op4_decontamination.decontaminated(docs, bench)
    assert kept.columns == docs.columns and {x.doc_id for x in kept.collect()} == {*range(120), 500, 501} - {i for i, _, _ in want}
    assert op4_decontamination.contaminated(empty(spark), bench).count() == 0


def test_op6(spark, sf):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = op6_quality.train(docs, labels)
    rows = op6_quality.scored(docs, model).join(labels, "doc_id").filter("held_out").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    assert sum(r.predicted == r.quality for r in rows) >= 0.93 * len(rows)
    odd = op6_quality.scored(docs_of(spark), model).collect()
    assert len(odd) == len(TEXTS) and all(0 <= r.score <= 1 for r in odd)
    none = op6_quality.train(docs, labels.limit(0))
    assert {r.score for r in op6_quality.scored(docs_of(spark), none).collect()} == {0.5}
    assert op6_quality.scored(empty(spark), model).count() == 0


def test_trees_follow_their_nodes():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(800, 3))
    y = ((x[:, 0] > 0.2) ^ (x[:, 1] > 0)).astype(float)
    t = op6_quality.fit(x, y, rounds=30, depth=3)

    def walk(row):
        total = t.base
        for n in t.roots:
            while t.left[n] >= 0:
                n = t.left[n] + (row[t.feature[n]] > t.threshold[n])
            total += t.value[n]
        return total

    assert np.allclose(t.raw(x[:50]), [walk(r) for r in x[:50]]) and ((t.score(x) > 0.5) == y).mean() > 0.95


def test_op8(spark):
    r = random.Random(4)
    words = lambda n: [f"{r.choice('abcdefg')}{r.randrange(40)}" for _ in range(n)]
    texts = [None, "", "  ", "one two", "One  TWO", "one two three", "É é", "é é"]
    hot = words(60)
    for _ in range(60):
        t = list(hot)
        for _ in range(r.randint(0, 6)):
            t[r.randrange(60)] = "zz" + str(r.randrange(999))
        texts.append(" ".join(t))
    texts += [" ".join(words(r.randint(5, 40))) for _ in range(40)] + [" ".join(hot[:50] + words(3)), " ".join(hot)]
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = [set(map(tuple, (w[i : i + 5] for i in range(len(w) - 4)))) if len(w := (t or "").translate(lower).split()) >= 5 else ({tuple(w)} if w else set()) for t in texts]
    top = list(range(len(texts)))
    find = lambda i: i if top[i] == i else find(top[i])
    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                top[b] = a
    docs = spark.createDataFrame([(i, t, 3, "k") for i, t in enumerate(texts)], "doc_id long, text string, n int, cid string")
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in op8_jaccard_join.linked(docs, group=4).collect()}
    assert got == {i: (len(sets[i]), find(i)) for i in range(len(texts))}
    kept = op8_jaccard_join.one_of_each(docs.union(docs.filter("doc_id = 3")))
    assert kept.columns == docs.columns and sorted(x.doc_id for x in kept.collect()) == sorted({find(i) for i in range(len(texts))})
    assert op8_jaccard_join.linked(empty(spark)).count() == 0
    ids = spark.createDataFrame([(None, "p q"), (None, "p q"), (9, "p q"), (None, "r")], "doc_id long, text string")
    assert sorted(((x.doc_id, x.component_id) for x in op8_jaccard_join.linked(ids).collect()), key=str) == sorted([(None, 9), (None, 9), (9, 9), (None, None)], key=str)


def test_op9(spark):
    htmls = ["<p>a</p>", "<p>a</p>", None, "", "é\r\n\r\nx", "<p>a</p>", "z" * 70_000]
    pages = spark.createDataFrame([(i, f"http://h/{i}\r\nX: y", h, "q") for i, h in enumerate(htmls)] + [(None, None, "<p>a</p>", "q")], "page_id long, url string, html string, archive string")
    folder = common.fresh_path(spark, "t9")
    index, _ = common.materialize(op9_warc.write_archives(op9_warc.with_roles(pages), folder, roll_bytes=300), "t9i")
    rows = {r.page_id: r for r in op9_warc.read_archives(index, folder, gap=10, bodies=True).collect()}
    last = {h or "": i for i, h in enumerate(htmls)}
    for i, h in enumerate(htmls):
        r, own = rows[i], last[h or ""]
        assert (r.record_type, r.refers_to) == (("response", None) if own == i else ("revisit", own))
        assert r.payload_bytes == len((h or "").encode()) and r.html == ((h or "") if own == i else None)
        assert r.payload_digest == op9_warc.base64.b32encode(hashlib.sha1((h or "").encode()).digest()).decode()
    assert (rows[None].record_type, rows[None].refers_to) == ("revisit", 5)
    assert len({r.archive for r in index.collect()}) > 1
    some = op9_warc.read_archives(index.filter("page_id in (1, 6)"), folder).collect()
    assert sorted(r.page_id for r in some) == [1, 6]


def test_op1(spark):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(6, 8))
    rows = [(i, [float(v) for v in base[i % 6] + rng.normal(size=8) * 0.25], i % 2) for i in range(120)]
    rows += [(200, rows[0][1], 0), (201, rows[0][1], 0), (201, rows[0][1], 0), (202, None, 0), (203, [0.0] * 8, 0), (204, [1.0, float("nan")], 0), (205, rows[0][1], None), (206, [1.0, None], 1), (207, [1.0], 1), (208, [2.0], 1), (209, [], 1)]
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, label int, rep string")
    ok = [i for i, (_, e, l) in enumerate(rows) if l is not None and e and all(v is not None and np.isfinite(v) for v in e) and any(e)]
    link = {i: [j for j in ok if i != j and rows[i][2] == rows[j][2] and len(rows[i][1]) == len(rows[j][1]) and np.dot(rows[i][1], rows[j][1]) / np.linalg.norm(rows[i][1]) / np.linalg.norm(rows[j][1]) >= 0.93] for i in ok}
    want = []
    for i, r in enumerate(rows):
        seen, todo = {i}, [i]
        while todo:
            for j in link.get(todo.pop(), []):
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        low = min(rows[j][0] for j in seen)
        want.append((r[0], len(link.get(i, [])), low, r[0] == low))
    got = op1.near_duplicates(df)
    assert sorted(tuple(r)[:4] for r in got.collect()) == sorted(want) and got.first().audited_recall == 1.0
    assert op1.near_duplicates(df.limit(0)).count() == 0


def test_components(spark):
    r = random.Random(8)
    pairs = [(r.randrange(60), r.randrange(60)) for _ in range(40)] + [(i, i + 1) for i in range(100, 160)]
    top = {v: v for p in pairs for v in p}
    for _ in range(100):
        for a, b in pairs:
            top[a] = top[b] = min(top[a], top[b])
    linked = {v for a, b in pairs if a != b for v in (a, b)}
    got = {x.node: x.component_id for x in common.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {v: top[v] for v in linked}
