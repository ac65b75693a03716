"""Balls: no frequent pattern that belongs to the k largest is left out."""

import random

import pytest

from slimgraph.model.graph import LabeledGraph
from slimgraph.model.pattern import Pattern
from slimgraph.operators import baselines
from slimgraph.operators.grow import parse_code
from slimgraph.plans.request import Support


def _graph(spark, seed, labels, n=14, edges=16):
    r = random.Random(seed)
    ends = {tuple(sorted(r.sample(range(n), 2))) for _ in range(edges)}
    return LabeledGraph.from_rows(spark, [(0, v, labels[r.randrange(len(labels))]) for v in range(n)], [(0, a, b) for a, b in ends])


def _largest(graph, k, cap, max_edges):
    """Of all frequent patterns, grown without any order."""
    found = baselines.mine_complete(graph, 2, max_edges, Support.MIN_IMAGE).patterns.collect()
    fits = [(-r["n_v"], -r["n_e"], r["code"], r["support"]) for r in found if parse_code(r["code"]).diameter <= cap]
    return [(code, -v, -e, s) for v, e, code, s in sorted(fits)[:k]]


@pytest.mark.parametrize("seed, labels, k", [(1, "abc", 1), (2, "abcd", 7)])
def test_balls_are_the_largest_of_all(spark, monkeypatch, seed, labels, k):
    monkeypatch.setattr(baselines, "AT_ONCE", 1)
    monkeypatch.setattr(baselines, "BALLS_AT_ONCE", 1)
    graph = _graph(spark, seed, labels)
    found = baselines.mine_by_balls(graph, k=k, n_seeds=14, max_edges=2)
    assert [tuple(r) for r in found.select("code", "n_v", "n_e", "support").collect()] == _largest(graph, k, 4, 2)


def test_what_can_come_of_a_ball_is_never_underrated():
    b = baselines._Balls(None, 1, 4, 3, "a", False)
    for code, n_v, n_e, grown in [("b c|0-1", 2, 1, Pattern.path(["a", "c", "b", "c"])), ("a b b|0-1 0-2", 3, 2, Pattern.of("abb", [(0, 1), (0, 2), (1, 2)]))]:
        full = baselines.text_code(grown.renamed(baselines.canonical_order(grown)))
        assert b.best_of(code, n_v, n_e) <= (-grown.n, -len(grown.edges), full)


def test_rare_balls_that_grow_are_not_crowded_out(spark):
    often = [(x, y) for x, y in ("mn", "op", "qr", "st", "uv") for _ in range(3)]
    labels = [x for pair in often for x in pair] + list("abc") * 2
    edges = [(2 * i, 2 * i + 1) for i in range(15)] + [(30, 31), (31, 32), (33, 34), (34, 35)]
    graph = LabeledGraph.from_rows(spark, [(0, v, x) for v, x in enumerate(labels)], [(0, a, b) for a, b in edges])
    found = baselines.mine_by_balls(graph, k=1, n_seeds=36, max_edges=2).collect()
    assert [(r["n_v"], r["n_e"], r["support"]) for r in found] == [(3, 2, 2)]
