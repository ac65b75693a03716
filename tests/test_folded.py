"""Embeddings with equal surroundings are grown once; long conversations are trees."""

from pyspark.sql import functions as F

from slimgraph.catalog import graph
from slimgraph.model.graph import LabeledGraph
from slimgraph.operators import measures
from slimgraph.operators.colocated import folded, surroundings
from slimgraph.operators.paths import PathTables
from slimgraph.plans.mine import mine
from slimgraph.plans.request import MiningRequest, Support


def copies(spark):
    """Three equal trees with other ids, a fourth with another twig, and one with a cycle."""
    labels, ends = "abcabdd", [(0, 1), (1, 2), (2, 3), (3, 4), (2, 5), (1, 6)]
    v = [(g, 10 * g + i, x) for g in range(5) for i, x in enumerate(labels[:6] + ("e" if g == 3 else "d"))]
    e = [(g, 10 * g + a, 10 * g + b) for g in range(5) for a, b in ends + [(5, 6)] * (g == 4)]
    return LabeledGraph.from_rows(spark, v, e)


def test_equal_surroundings_are_one_kind(spark):
    g = copies(spark)
    paths = PathTables(g, 2, Support.TRANSACTIONS, True).of(4).select("lcodes", "gid", "vids").where("gid < 4")
    kinds, members = folded(surroundings(g, paths, 1))
    assert members.count() > 2 * kinds.count()
    assert kinds.agg(F.max(F.size("gids"))).head()[0] == 3


def test_folded_growth_equals_dataflow(spark):
    g = copies(spark)
    for delta in (1, None):
        for length in (2, 4):
            a, b = (mine(g, MiningRequest(length=length, delta=delta, support=Support.TRANSACTIONS, engine=x)) for x in ("auto", "dataflow"))
            assert measures.same_results(a.patterns.select("code", "support", "n_e"), b.patterns.select("code", "support", "n_e"))
            assert measures.same_results(a.embeddings.select("code", "gid", "subkey"), b.embeddings.select("code", "gid", "subkey"))


def test_long_conversations_are_trees(spark, tmp_path):
    rows = [(1, t, "user" if t % 2 else "assistant", "x" * (60 * (t % 3))) for t in range(150)]
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    found = graph("talks", spark, str(tmp_path)).stats().head()
    assert (found["n_vertices"], found["n_edges"], found["max_degree"]) == (300, 299, 3)
