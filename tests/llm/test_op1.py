"""Links that neighbour lists alone lose."""

import numpy as np

from motif_blocks.llm import op1_nn_descent as op1


real = op1.audited


def wanted(x, threshold=op1.THRESHOLD):
    """(n_links, component) of unit vectors of one label, by comparing all."""
    links, top = np.zeros(len(x), int), np.arange(len(x))
    a, b = [], []
    for i in range(0, len(x), 1000):
        m, n = np.nonzero(x[i : i + 1000] @ x.T >= threshold)
        a, b = [*a, *(m + i)[m + i != n]], [*b, *n[m + i != n]]
    np.add.at(links, a, 1)
    while True:
        new = top.copy()
        np.minimum.at(new, a, top[b])
        if (new == top).all():
            return links, top
        top = new


def check(spark, x, more=(), **sizes):
    got = op1.near_duplicates(spark.createDataFrame([(i, v.tolist(), "a") for i, v in enumerate(x)] + list(more), "vec_id long, embedding array<double>, label string"), **sizes).filter(f"vec_id < {len(x)}").orderBy("vec_id").collect()
    links, top = wanted(x / np.linalg.norm(x, axis=1, keepdims=True))
    assert [r.n_links for r in got] == links.tolist()
    assert [r.component_id for r in got] == top.tolist()


def test_full_lists_on_both_sides_of_a_gap(spark, monkeypatch):
    """Saturated lists are enlarged past their own part: the clusters are linked without the exact way."""
    monkeypatch.setattr(op1, "BLOCK", 64)
    found = []
    monkeypatch.setattr(op1, "audited", lambda *a, **k: found.append(real(*a, **k)) or found[-1])
    degrees = np.concatenate([np.arange(200) * 0.05, 31.3 + np.arange(200) * 0.05]) * np.pi / 180
    check(spark, np.stack([np.cos(degrees), np.sin(degrees)], axis=1))
    assert found == [1.0]


def test_the_exact_way_below_the_goal(spark, monkeypatch):
    """Without any list the audit finds what is missing, and all points of a label are compared."""
    monkeypatch.setattr(op1, "enlarged", lambda vectors, *_: vectors.select("cid", op1.F.col("cid").alias("part")))
    x = np.random.default_rng(7).normal(size=(40, 6))
    check(spark, np.concatenate([x, x + 0.02, x - 0.03]))


def test_lone_pairs_in_a_hot_label_with_a_common_direction(spark, monkeypatch):
    monkeypatch.setattr(op1, "CHUNK", 16)
    rng = np.random.default_rng(3)
    x = 2.0 * np.ones(64) + rng.normal(size=(2000, 64))
    x[1000:1100] = x[:100] + rng.normal(size=(100, 64)) * 0.3
    check(spark, x, [(10_000 + i, [1.0, float(i)], f"b{i}") for i in range(200)], rounds=1)
