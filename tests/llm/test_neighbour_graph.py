"""Neighbour search against brute force."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from viewmend.llm import common, neighbour_graph


def recall(found, ids, x, step, k=5):
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    own = {}
    for r in found:
        own.setdefault(r.query_id, set()).add(r.vec_id)
    hit = total = 0
    for i, q in enumerate(ids):
        if q % step:
            continue
        s = unit @ unit[i]
        s[i] = -2
        best = sorted(range(len(ids)), key=lambda j: (-s[j], ids[j]))[:k]
        hit += len({ids[j] for j in best} & own.get(q, set()))
        total += k
    return hit / total


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_recall_and_scores(spark, sf):
    t = common.table(spark, f"/root/testdata/{sf}", "embeddings")
    found = neighbour_graph.nearest(t, F.col("vec_id") % 50 == 0).collect()
    rows = t.select("vec_id", "embedding").collect()
    ids, x = [r.vec_id for r in rows], np.array([r.embedding for r in rows], dtype=np.float64)
    assert recall(found, ids, x, 50) >= 0.9
    at = {v: i for i, v in enumerate(ids)}
    for r in found:
        a, b = x[at[r.query_id]], x[at[r.vec_id]]
        assert r.score == pytest.approx(a @ b / (np.linalg.norm(a) * np.linalg.norm(b)), abs=1e-12)


def test_copies_ties_and_unusable_vectors(spark):
    rows = [(i, [1.0, 2.0, 3.0], 0) for i in range(40)] + [(50 + i, [float(i), 1.0, -1.0], 0) for i in range(30)]
    rows += [(200, None, 0), (250, [0.0, 0.0, 0.0], 0), (300, [float("nan"), 1.0, 1.0], 0), (350, [1.0, None, 1.0], 0), (400, [1.0], 0), (None, [1.0, 1.0, 1.0], 0), (50, [0.0, 1.0, -1.0], 0)]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>, node int")
    found = neighbour_graph.nearest(t, F.col("vec_id") % 50 == 0).collect()
    zero = sorted((r.rank, r.vec_id) for r in found if r.query_id == 0)
    assert zero == [(i, i) for i in range(1, 6)]
    assert {r.query_id for r in found} == {0, 50} and [r.vec_id for r in sorted(found, key=lambda r: r.rank) if r.query_id == 50][0] == 51
    two = spark.createDataFrame([(0, [1.0, 0.0]), (7, [1.0, 1.0])], "vec_id long, embedding array<double>")
    assert [(r.rank, r.vec_id) for r in neighbour_graph.nearest(two, F.col("vec_id") == 0).collect()] == [(1, 7)]
    assert neighbour_graph.nearest(two.limit(0), F.col("vec_id") == 0).count() == 0
    assert neighbour_graph.nearest(two.limit(1), F.col("vec_id") == 0).count() == 0


def test_graph_is_built_until_it_settles(spark):
    x = np.random.default_rng(4).normal(size=(1500, 24)).astype(np.float32)
    half = neighbour_graph._half(x.tolist(), 24)
    vectors = common.materialise(spark.createDataFrame([(i, bytearray(v.tobytes())) for i, v in enumerate(half)], "node long, v binary"))
    lists = neighbour_graph.build(vectors, 24).collect()
    assert sum(r.fresh for r in lists) <= neighbour_graph.SETTLED * len(lists)
    s = half.astype(np.float32) @ half.astype(np.float32).T
    np.fill_diagonal(s, -2)
    true = np.argsort(-s, axis=1)[:, :5]
    own = [set() for _ in x]
    for r in lists:
        own[r.node].add(r.id)
    assert sum(len(own[i] & set(true[i].tolist())) for i in range(len(x))) >= 0.95 * true.size


def test_start_cuts_in_more_directions_as_slabs_grow(spark, monkeypatch):
    monkeypatch.setattr(neighbour_graph, "SLAB", 24)
    monkeypatch.setattr(neighbour_graph, "LEAF", 24)
    half = neighbour_graph._half(np.random.default_rng(6).normal(size=(2000, 8)).tolist(), 8)
    vectors = common.materialise(spark.createDataFrame([(i, bytearray(v.tobytes())) for i, v in enumerate(half)], "node long, v binary"))
    lists = neighbour_graph._merge_lists(neighbour_graph._start(vectors, 8, 2000), 5).collect()
    s = half.astype(np.float32) @ half.astype(np.float32).T
    np.fill_diagonal(s, -2)
    true = np.argsort(-s, axis=1)[:, :5]
    own = [set() for _ in half]
    for r in lists:
        own[r.node].add(r.id)
    share = sum(len(own[i] & set(true[i].tolist())) for i in range(2000)) / true.size
    assert share >= 0.45


@pytest.mark.skipif("VIEWMEND_SLOW" not in os.environ, reason="several minutes; set VIEWMEND_SLOW to run it")
@pytest.mark.parametrize("kind", ["normal", "clustered"])
def test_recall_on_50000_vectors(spark, kind):
    rng = np.random.default_rng(17)
    x = rng.normal(size=(50_000, 64))
    if kind == "clustered":
        x = x * 0.3 + rng.normal(size=(200, 64))[rng.integers(0, 200, len(x))]
    rows = common.materialise(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>").repartition(16))
    found = neighbour_graph.nearest(rows, F.col("vec_id") % 50 == 0).collect()
    assert recall(found, list(range(len(x))), x, 50) >= 0.9
