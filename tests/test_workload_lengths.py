"""Workloads mine every length that the graphs have."""

from types import SimpleNamespace

from slimgraph import catalog_workloads
from slimgraph.operators.paths import PathTables, lengths_of


def test_conversations_are_mined_up_to_their_longest_backbone(spark, tmp_path, monkeypatch):
    def lengths_only(graph, request):
        found = lengths_of(PathTables(graph, request.sigma, request.support, request.prunes), request)
        return SimpleNamespace(patterns=spark.createDataFrame([(n, n + 1) for n in found], "l int, n_v int"))

    monkeypatch.setattr(catalog_workloads, "mine", lengths_only)
    rows = [(c, t, ("user", "assistant")[t % 2], "x") for c in range(2) for t in range(7)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    found = catalog_workloads.queries()["w18_conversations"](spark, str(tmp_path)).collect()
    # Seven turns in a chain with a twig each: eight edges from the first twig to the last.
    assert sorted(r["l"] for r in found) == [4, 5, 6, 7, 8]
