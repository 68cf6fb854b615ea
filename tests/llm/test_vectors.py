"""Exact search against all products; graph search by recall."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from fieldindex.llm import exact_topk, nn_descent
from fieldindex.llm.vectors import clean, matrix


@pytest.mark.parametrize("kind", ["random", "peaked", "ties", "huge"])
def test_shard_equals_brute_force(kind):
    rng = np.random.default_rng(2)
    n, d = 900, 12
    x = {"random": rng.integers(-500, 500, (n, d)), "peaked": np.where(rng.random((n, d)) < 0.02, 900, rng.integers(0, 3, (n, d))), "ties": rng.integers(-1, 2, (n, d)), "huge": rng.integers(-(1 << 28), 1 << 28, (n, d))}[kind].astype(np.int64)
    ids = rng.permutation(5000)[:n]
    shard, read = exact_topk.Shard(ids, x), 0
    for i in range(0, n, 90):
        q = x[i]
        got, scores, entries = shard.top(q, int(ids[i]), 10)
        read += entries
        s = x @ q
        order = [j for j in np.lexsort((ids, -s)) if j != i][:10]
        assert got.tolist() == ids[order].tolist() and scores.tolist() == s[order].tolist()
    if kind == "peaked":
        assert read < 0.7 * 10 * n * d  # reading stops early where scores stand out


def test_search_tables(spark):
    rows = [(i, [float(i % 7), -1.5, i / 3]) for i in range(40)] + [(100, None), (101, [1.0, None, 2.0]), (102, [1.0, float("nan"), 2.0]), (None, [1.0, 1.0, 1.0]), (103, [0.0, 0.0, 0.0]), (5, [5.0, -1.5, 5 / 3])]
    v = spark.createDataFrame([(*r, 1) for r in rows], "vec_id long, embedding array<double>, rank int")
    q = clean(v)
    got = exact_topk.top_k(q, q.where("vec_id < 3"), k=50).collect()
    assert {r.query_id for r in got} == {0, 1, 2} and len(got) == 3 * 40  # 40 and the zero vector, less itself
    assert exact_topk.top_k(q.limit(0), q.limit(0)).count() == 0
    coded = nn_descent.written(nn_descent.codes(v), "c")
    assert coded.count() == 40
    few = coded.where("vec_id in (0, 1, 2)")  # fewer candidates than asked for, and ties
    graph = nn_descent.build(few)
    found, _, share = nn_descent.search_well(graph, few, few.selectExpr("vec_id as query_id", "code"), 5)
    got = nn_descent.measured(found, v, 5, 24).collect()
    assert share == 1 and sorted((r.query_id, r.vec_id) for r in got) == [(i, j) for i in range(3) for j in range(3) if i != j]
    same = spark.createDataFrame([(i, [1.0, 2.0]) for i in range(9)], "vec_id long, embedding array<double>")
    nodes = nn_descent.written(nn_descent.codes(same), "c")
    found, _, _ = nn_descent.search_well(nn_descent.build(nodes), nodes, nodes.selectExpr("vec_id as query_id", "code").where("query_id = 4"), 5)
    assert [(r.rank, r.vec_id) for r in sorted(nn_descent.measured(found, same, 5, 24).collect())] == [(1, 0), (2, 1), (3, 2), (4, 3), (5, 5)]
    none = coded.limit(0)
    assert nn_descent.search_well(nn_descent.build(none), none, none.selectExpr("vec_id as query_id", "code"), 5)[0].count() == 0
    assert nn_descent.build(nn_descent.codes(v.limit(0))).count() == 0


def test_graph_search_recall(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((1200, 24)) + 2 * rng.standard_normal((12, 24))[rng.integers(0, 12, 1200)]
    v = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, embedding array<double>").repartition(3)
    coded = nn_descent.written(nn_descent.codes(v), "c")
    graph = nn_descent.build(coded, k=16)
    asked = coded.where(F.col("vec_id") % 20 == 0).select(F.col("vec_id").alias("query_id"), "code")
    found, _, share = nn_descent.search_well(graph, coded, asked, 5, probes=40, beam=16)
    found = nn_descent.measured(found, v, 5, 20).collect()
    assert share >= nn_descent.TARGET
    u = x / np.linalg.norm(x, axis=1)[:, None]
    hit = 0
    for q in range(0, 1200, 20):
        s = u @ u[q]
        s[q] = -9
        own = {r.vec_id: r.score for r in found if r.query_id == q}
        assert len(own) == 5 and all(abs(c - s[i]) < 1e-12 for i, c in own.items())
        hit += len(set(np.argsort(-s)[:5].tolist()) & set(own))
    assert hit / 300 >= 0.9


def test_wide_and_uneven_vectors(spark):
    big = 3.0 * 2.0**70
    rows = [(0, [big, 1.0]), (1, [big, -1.0]), (2, [-big, 0.5]), (3, [0.25]), (4, [1.0, 2.0, 3.0]), (5, [2.0**40, 7.0]), (100, [2.0**40, 5.0]), (200, [0.5, 0.5, 0.5])]
    v = clean(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    got = {}
    for r in exact_topk.top_k(v, v.where("vec_id % 100 = 0"), k=10).collect():
        got.setdefault(r.query_id, {})[r.vec_id] = (r.score, r.rank)
    top = (1 << 63) - 1
    for i, x in rows:
        if i % 100 == 0:
            want = {j: max(-top - 1, min(top, sum(int(np.floor(a * 1024)) * int(np.floor(b * 1024)) for a, b in zip(x, y)))) for j, y in rows if j != i}
            order = sorted(want, key=lambda j: (-want[j], j))
            assert got[i] == {j: (want[j], n + 1) for n, j in enumerate(order)}


def test_registered_search_on_the_given_embeddings(spark):
    sf = "/root/testdata/sf0.01"
    rows = [(r.vec_id, np.array(r.embedding, float)) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    ids, x = np.array([i for i, _ in rows]), np.array([e for _, e in rows])
    u = x / np.linalg.norm(x, axis=1)[:, None]
    got = {}
    for r in nn_descent.op2_nn_descent(spark, sf).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    hit = 0
    for q in np.flatnonzero(ids % 50 == 0):
        s = u @ u[q]
        s[q] = -9
        own = sorted(got[int(ids[q])])
        assert [n for n, _, _ in own] == [1, 2, 3, 4, 5] and all(abs(c - s[np.flatnonzero(ids == i)[0]]) < 1e-9 for _, i, c in own)
        hit += len({i for _, i, _ in own} & set(ids[np.argsort(-s)[:5]].tolist()))
    assert hit / (5 * len(got)) >= 0.9


def test_matrix_fills_up():
    import pyarrow as pa

    a = pa.array([[9.0], [1.0, 2.0], [], [3.0]], pa.list_(pa.float64())).slice(1)
    assert matrix(a, 3).tolist() == [[1, 2, 0], [0, 0, 0], [3, 0, 0]]
