"""All close pairs of vectors, against a nested loop."""

import numpy as np

import __spark_entry__ as driver
from shelljoin.operators import joins


def _nested(rows, limit):
    good = [(i, v) for i, v in rows if i is not None and v is not None and None not in v and np.isfinite(v).all()]
    return {(a, b) for a, v in good for b, w in good if a != b and len(v) == len(w) and sum((x - y) * (x - y) for x, y in zip(v, w, strict=True)) < limit}


def test_every_vector_is_joined(spark):
    rows = [(r.vec_id, list(map(float, r.embedding))) for r in spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet").collect()]
    m = np.array([v for _, v in rows])
    d2 = ((m[:, None] - m) ** 2).sum(axis=2)
    ids = np.array([i for i, _ in rows])
    want = {(ids[i], ids[j]): d2[i, j] for i, j in zip(*np.nonzero(d2 < 1.5), strict=True) if i != j}
    found = driver.queries()["distance_join_embeddings"](spark, "/root/testdata/sf0.001").collect()
    got = {(r.a, r.b): r.d2 for r in found}
    assert len(found) == len(got) and got.keys() == want.keys() and any(a % 50 and b % 50 for a, b in got)
    assert all(abs(got[k] - want[k]) < 1e-12 for k in want)


def test_odd_vectors_and_many_groups(spark, monkeypatch):
    monkeypatch.setattr(joins, "VECTORS", 50)
    monkeypatch.setattr(joins, "TILE", (3, 7))
    rng = np.random.default_rng(4)
    rows = [(i, rng.integers(0, 4, 5).astype(float).tolist()) for i in range(200)]
    rows += [(200, None), (201, [float("nan")] * 5), (202, [None] * 5), (203, [1.0, 2.0]), (204, [1.0, 2.0]), (205, []), (206, []), (None, [0.0] * 5), (207, [1e200] * 5), (208, [1e200] * 5), (209, [1e9] * 5), (210, [1e9 + 0.5] * 5)]
    df = spark.createDataFrame(rows, "id long, v array<double>").repartition(7)
    for limit in (1.5, 4.0):
        got = [(r.a, r.b) for r in joins.close_vectors(df, limit).collect()]
        assert len(got) == len(set(got)) and set(got) == _nested(rows, limit)
    assert joins.close_vectors(df.limit(0), 1.5).count() == 0
