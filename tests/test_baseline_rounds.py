"""Baselines grow no patterns that they do not look at."""

from slimgraph.model.graph import LabeledGraph
from slimgraph.operators import baselines


def _counted(monkeypatch):
    calls, grow = [], baselines.Enumerator.grow
    monkeypatch.setattr(baselines.Enumerator, "grow", lambda self, *a: calls.append(1) or grow(self, *a))
    return calls


def _graph(spark):
    labels = [(0, v, "abc"[v % 3]) for v in range(12)]
    return LabeledGraph.from_rows(spark, labels, [(0, v, v + 1) for v in range(11)])


def test_balls_of_most_edges_are_not_grown(spark, monkeypatch):
    calls = _counted(monkeypatch)
    found = baselines.mine_by_balls(_graph(spark), k=5, n_seeds=12, max_edges=2).collect()
    assert len(calls) == 1
    assert {r["n_e"] for r in found} == {1, 2} and max(r["n_v"] for r in found) == 3


def test_last_beam_is_not_grown(spark, monkeypatch):
    calls = _counted(monkeypatch)
    found = baselines.mine_by_compression(_graph(spark), beam=2, limit=4, max_edges=8).collect()
    assert len(calls) == 1
    assert found and max(r["n_e"] for r in found) == 2
