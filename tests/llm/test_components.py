import random

import pytest

from slimgraph.llm import common
from slimgraph.llm.components import connected_components


def brute(edges):
    up = {}

    def top(x):
        up.setdefault(x, x)
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        if a is not None and b is not None and a != b:
            x, y = top(a), top(b)
            up[max(x, y)] = min(x, y)
    return {(x, top(x)) for x in up}


@pytest.mark.parametrize("edges", [
    [(i, i + 1) for i in range(60)], [(100, i) for i in range(40)], [(i, (i * 7) % 50) for i in range(50)], [(1, 1), (None, 2), (3, None)], [],
    [(random.Random(4).randrange(300), random.Random(i).randrange(300)) for i in range(200)],
])
@pytest.mark.parametrize("one_task", [0, 20, 10_000])
def test_components(spark, edges, one_task):
    """By rounds alone, by rounds and one task at the end, and by one task."""
    got = connected_components(spark.createDataFrame(edges, "a long, b long"), one_task=one_task).collect()
    assert set(map(tuple, got)) == brute(edges) and len(got) == len(brute(edges))


def test_text_nodes(spark):
    got = connected_components(spark.createDataFrame([("b", "a"), ("c", "b"), ("y", "z")], "a string, b string")).collect()
    assert set(map(tuple, got)) == {("a", "a"), ("b", "a"), ("c", "a"), ("y", "y"), ("z", "y")}


def test_shared_folder_is_never_local_on_a_cluster(monkeypatch):
    class Session:
        conf = type("conf", (), {"get": staticmethod(lambda key, default=None: default)})
        sparkContext = type("context", (), {"master": "spark://host:7077", "applicationId": "x"})

    with pytest.raises(RuntimeError):
        common.shared_dir(Session())
    Session.sparkContext.master = "local[4]"
    assert common.shared_dir(Session()).startswith("file://")
