"""Counts made inside tasks equal those of the paths' rows, by every plan."""

import numpy as np
import pytest

from slimgraph.model.graph import LabeledGraph
from slimgraph.operators import counted
from slimgraph.operators.paths import PathTables, summary
from slimgraph.plans.request import Support


def _graph(spark, seed=3, n=40, labels="aab", far=0):
    r = np.random.default_rng(seed)
    ends = {tuple(sorted(map(int, x))) for x in r.integers(0, n, (n + 12, 2))} | {(0, v) for v in range(20, 32)}
    return LabeledGraph.from_rows(spark, [(0, v * (far or 1), labels[v % len(labels)]) for v in range(n)], [(0, a * (far or 1), b * (far or 1)) for a, b in ends if a != b])


def _rows(df):
    return sorted(map(tuple, df.select("code", "embeddings", "transactions", "min_image").collect()))


@pytest.mark.parametrize(("length", "plan"), [(2, "merge"), (3, "merge"), (4, "merge"), (5, "merge"), (6, "merge"), (7, "merge"), (3, "binary"), (7, "binary"), (4, "incremental")])
def test_counts_equal_rows(spark, monkeypatch, length, plan):
    g = _graph(spark)
    monkeypatch.setattr(counted, "PAIRS", 50)
    got = counted.PathCounts(g).of(length, plan)
    assert _rows(got) == _rows(summary(PathTables(g, 1, Support.EMBEDDINGS, False).of(length)))


def test_last_join_is_not_written(spark, monkeypatch):
    made, write = [], counted.materialise
    monkeypatch.setattr(counted, "materialise", lambda df, tag: made.append(tag) or write(df, tag))
    assert counted.PathCounts(_graph(spark)).of(7).count()
    assert made == ["coded1", "coded2", "coded4"]


@pytest.mark.parametrize(("length", "plan"), [(6, "merge"), (7, "binary")])
def test_sequences_of_several_tasks(spark, monkeypatch, length, plan):
    g = _graph(spark)
    monkeypatch.setattr(counted, "HEAVY_ROWS", 30)
    assert _rows(counted.PathCounts(g).of(length, plan)) == _rows(summary(PathTables(g, 1, Support.EMBEDDINGS, False).of(length)))


def test_one_palindrome(spark):
    g = LabeledGraph.from_rows(spark, [(0, v, x) for v, x in enumerate("abbac")], [(0, v, v + 1) for v in range(4)])
    assert _rows(counted.PathCounts(g).of(3)) == [("a b b a", 1, 1, 2), ("b b a c", 1, 1, 1)]


def test_large_ids_and_other_graphs(spark, monkeypatch):
    far = _graph(spark, far=1 << 55)
    assert _rows(counted.PathCounts(far).of(5)) == _rows(summary(PathTables(far, 1, Support.EMBEDDINGS, False).of(5)))
    two = LabeledGraph.from_rows(spark, [(g, v, "ab"[v % 2]) for g in (0, 1) for v in range(5)], [(g, v, v + 1) for g in (0, 1) for v in range(4)])
    assert _rows(counted.PathCounts(two).of(3)) == [("a b a b", 4, 2, 2)]
    monkeypatch.setattr(counted, "SENT", 1)
    g = _graph(spark)
    assert _rows(counted.PathCounts(g).of(4)) == _rows(summary(PathTables(g, 1, Support.EMBEDDINGS, False).of(4)))
