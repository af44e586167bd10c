import numpy as np
from pyspark.sql import functions as F

from edgestream.llm import neighbours


def frame(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>")


def exact(rows, ids, k):
    good = [(i, np.array(v, float)) for i, v in rows if v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    out = {}
    for q, u in good:
        if q in ids:
            s = sorted(((-round(float(u @ v / np.linalg.norm(u) / np.linalg.norm(v)), 9), i) for i, v in good if i != q))[:k]
            out[q] = [i for _, i in s]
    return out


def test_recall(spark):
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(12, 32))
    rows = [(i, (centres[i % 12] + 0.4 * rng.normal(size=32)).astype(np.float32).tolist()) for i in range(1500)]
    want = exact(rows, set(range(0, 1500, 50)), 5)
    got = {}
    for r in neighbours.search(frame(spark, rows), F.col("vec_id") % 50 == 0, block=200).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    assert all(len(v) == 5 for v in got.values()) and set(got) == set(want)
    assert sum(len(set(got[q]) & set(want[q])) for q in want) / (5 * len(want)) >= 0.9


def test_odd_rows(spark):
    v = [1.0, 2.0, 3.0]
    rows = [(0, v), (50, v), (1, v), (2, v), (3, v), (4, v), (5, [2.0, 4.0, 6.0]), (6, None), (7, [0.0, 0.0, 0.0]), (8, [float("nan"), 1.0, 1.0]), (9, [None, 1.0, 1.0]), (100, [0.0, 0.0, 0.0]), (10, [3.0, 2.0, 1.0])]
    got = {}
    for r in neighbours.search(frame(spark, rows), F.col("vec_id") % 50 == 0).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    assert got == {0: [1, 2, 3, 4, 5], 50: [0, 1, 2, 3, 4]}
    assert neighbours.search(frame(spark, rows).limit(0), F.col("vec_id") % 50 == 0).count() == 0
    few = neighbours.search(frame(spark, [(0, v), (1, v)]), F.col("vec_id") % 50 == 0).collect()
    assert [(r.query_id, r.rank, r.vec_id) for r in few] == [(0, 1, 1)]


def test_fit_sees_distinct_vectors(spark, monkeypatch):
    """Copies of one vector don't crowd the sample of the fit."""
    rng = np.random.default_rng(5)
    rows = [(i, [1.0, 2.0, 3.0, 4.0]) for i in range(200)] + [(200 + i, rng.normal(size=4).astype(np.float32).tolist()) for i in range(30)]
    seen, fit = [], neighbours.fit
    monkeypatch.setattr(neighbours, "fit", lambda vectors, *rest: (seen.append([tuple(r.v) for r in vectors.select("v").collect()]), fit(vectors, *rest))[1])
    neighbours.search(frame(spark, rows), F.col("vec_id") % 50 == 0)
    assert len(seen[0]) == len(set(seen[0])) == 31
