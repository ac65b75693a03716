"""Exact nearest vectors: against brute force on copies, near ties and odd vectors, and without a nested-loop join of vectors."""

import numpy as np
import pytest

from slimgraph.sources import build, nearest


def brute(rows, k):
    good = {i: np.array(x, float) for i, x in rows if x is not None and None not in x and np.isfinite(x).all() and np.any(x)}

    def cos(a, b):
        if a not in good or b not in good:
            return None
        p, q = good[a], good[b]
        dot = n = m = 0.0
        for x, y in zip(p, q, strict=True):
            dot, n, m = dot + x * y, n + x * x, m + y * y
        return round(dot / (n**0.5 * m**0.5), 6)

    out = set()
    for a, _ in rows:
        found = sorted((c is None, -(c or 0.0), b) for b, c in ((b, cos(a, b)) for b, _ in rows if b != a))
        out |= {(a, b) for *_, b in found[:k]}
    return out


@pytest.mark.parametrize("k", [1, 2, 5])
def test_equals_brute_force(spark, monkeypatch, k):
    for name, value in (("BLOCK", 40), ("ROWS", 16), ("COLUMNS", 24)):
        monkeypatch.setattr(nearest, name, value)
    r = np.random.default_rng(k)
    x = r.normal(size=(110, 6))
    x[10:40] = x[0]  # equal vectors
    x[40:60] = x[1] * r.uniform(1, 2, (20, 1))  # one direction
    x[60:80] = x[2] + r.normal(size=(20, 6)) * 1e-7  # ties once rounded
    rows = [(int(i), v.tolist()) for i, v in zip(r.permutation(110), x, strict=True)]
    rows += [(200, None), (201, [0.0] * 6), (202, [1.0, None, 1.0, 1.0, 1.0, 1.0]), (203, [float("nan")] * 6)]
    table = spark.createDataFrame(rows, "vec_id long, x array<double>")
    assert {(p.a, p.b) for p in nearest.nearest(table, k).collect()} == brute(rows, k)


def test_few_vectors(spark):
    rows = [(1, [1.0, 0.0]), (2, [0.0, 1.0])]
    assert {(p.a, p.b) for p in nearest.nearest(spark.createDataFrame(rows, "vec_id long, x array<double>"), 3).collect()} == {(1, 2), (2, 1)}
    assert nearest.nearest(spark.createDataFrame([], "vec_id long, x array<double>"), 3).isEmpty()


def test_graph_joins_no_vectors(spark, small):
    """What is left of the graph's plan reads pairs; before, every use of its edges compared all pairs of vectors again, value by value."""
    plan = build.knn(spark, small).edges._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "embedding" not in plan
