"""Nearest neighbours against brute force."""

import math

import numpy as np
import pytest

from cuberange.llm import neighbours

SCHEMA = "vec_id long, embedding array<float>, label int"


def exact(ids, x, queries, k):
    out = {}
    for q in queries:
        s = x @ x[ids.index(q)]
        out[q] = sorted(((-s[i], v) for i, v in enumerate(ids) if v != q))[:k]
    return out


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_recall_on_the_table(spark, sf):
    d = f"/root/testdata/{sf}"
    rows = spark.read.parquet(f"{d}/embeddings.parquet").collect()
    ids, x = [r.vec_id for r in rows], np.array([r.embedding for r in rows], dtype=np.float64)
    queries = [i for i in ids if i % 20 == 0]
    truth = exact(ids, x, queries, 20)
    got = {}
    for r in neighbours.op2_nearest_neighbours(spark, d).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
        assert math.isclose(r.score, float(x[ids.index(r.query_id)] @ x[ids.index(r.vec_id)]), abs_tol=1e-12)
    assert set(got) == set(queries)
    hits = sum(len({v for _, v, _ in got[q]} & {v for _, v in truth[q]}) for q in queries)
    assert hits >= 0.95 * 20 * len(queries)
    for found in got.values():
        assert [r for r, _, _ in sorted(found)] == list(range(1, 21))
        assert sorted(found) == [(i + 1, v, s) for i, (r, v, s) in enumerate(sorted(found, key=lambda f: (-f[2], f[1])))]


def test_ties_hot_vectors_and_rows_that_take_no_part(spark, monkeypatch):
    monkeypatch.setattr(neighbours, "SPLIT_ROWS", 16)
    rng = np.random.default_rng(2)
    rows = [(i, [1.0, 2.0, 0.5], 0) for i in range(120)] + [(200 + i, [float(v) for v in rng.normal(size=3)], 0) for i in range(60)]
    bad = [(400, None, 0), (420, [0.0, 0.0, 0.0], 0), (440, [1.0, None, 2.0], 0), (460, [1.0, math.nan, 2.0], 0), (480, [math.inf, 1.0, 1.0], 0), (500, [1.0], 0), (None, [1.0, 1.0, 1.0], 0), (0, [1.0, 2.0, 0.5], 0)]
    v = neighbours.clean_vectors(spark.createDataFrame(rows + bad, SCHEMA)).cache()
    assert v.count() == 180
    found = {}
    for r in neighbours.nearest(v, v.where("vec_id % 20 = 0"), k=20, probes=8).collect():
        found.setdefault(r.query_id, []).append((r.rank, r.vec_id))
    assert [i for _, i in sorted(found[0])] == list(range(1, 21)) and [i for _, i in sorted(found[20])] == [*range(20)]
    few = v.where("vec_id < 5 or vec_id >= 255")
    assert neighbours.nearest(few, few.where("vec_id = 0"), k=20, probes=1).count() == few.count() - 1
    assert neighbours.nearest(v.limit(0), v.limit(0)).count() == 0
    assert neighbours.nearest(v.where("vec_id = 0"), v.where("vec_id = 0")).count() == 0
