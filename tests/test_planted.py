"""Growth of whole patterns from backbones: which embeddings and which twigs are taken."""

from slimgraph.catalog_workloads import _disjoint, grow_whole
from slimgraph.model.graph import LabeledGraph


def test_disjoint_takes_more_than_the_first():
    # The first by its ids shares a vertex with each of the two others.
    assert _disjoint([(0, (1, 4, 7)), (0, (4, 5, 6)), (0, (7, 8, 9))]) == [1, 2]
    assert _disjoint([(0, (4, 5)), (0, (1, 2)), (1, (1, 2))]) == [1, 0, 2]
    assert _disjoint([]) == []


def test_twig_seen_by_two_embeddings(spark):
    # 8 is a twig of both embeddings, and the only one of the first: the second has 7, too.
    labels = [(0, v, x) for v, x in zip(range(1, 9), "abdabdzz", strict=True)]
    edges = [(0, 1, 2), (0, 2, 3), (0, 4, 5), (0, 5, 6), (0, 2, 8), (0, 5, 7), (0, 5, 8)]
    graph = LabeledGraph.from_rows(spark, labels, edges)
    backbones = spark.createDataFrame([(2, list("abd"), 0, [1, 2, 3]), (2, list("abd"), 0, [4, 5, 6])], "len int, lcodes array<string>, gid long, vids array<long>")
    found = grow_whole(graph, backbones).collect()
    assert [(r["l"], r["n_v"], r["n_e"], r["support"]) for r in found] == [(2, 4, 3, 2)]
