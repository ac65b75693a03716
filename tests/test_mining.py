import random
from collections import defaultdict
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from slimgraph.model.graph import LabeledGraph
from slimgraph.model.pattern import Pattern, is_long_skinny, pattern_code
from slimgraph.operators import baselines, measures
from slimgraph.operators.grow import closed, duplicates, maximal
from slimgraph.operators.paths import PathTables, merged_once, mine_backbones, summary
from slimgraph.plans.index import BackboneIndex
from slimgraph.plans.mine import mine
from slimgraph.plans.request import Limits, MiningRequest, Support, path_plan
from slimgraph.sources import build, io
from slimgraph.sources.synth import Planted, plant, random_graph

#: Known counts at sf0.01: instances, label paths, those with two embeddings.
GOLD = {"knn": [(687, 55, 55), (1447, 470, 365), (2823, 1819, 683)], "sup": [(775, 30, 30), (3284, 178, 151), (2406, 662, 533)], "conv": [(972, 10, 10), (1208, 14, 14), (1352, 24, 22)], "week": [(3919, 16, 16), (11938, 106, 106), (16787, 136, 136)]}


@pytest.mark.parametrize("name", GOLD)
def test_known_path_counts(spark, sf, name):
    t = PathTables(build.FIXTURES[name].build(spark, sf), 2, Support.EMBEDDINGS, False)
    for n, want in enumerate(GOLD[name], 1):
        got = summary(t.of(n)).agg(F.sum("embeddings"), F.count("*"), F.sum((F.col("embeddings") >= 2).cast("int"))).head()
        assert tuple(got) == want
    assert merged_once(t.of(3)).isEmpty()


def test_path_plan():
    assert path_plan(6) == [("edges", 1), ("double", 2), ("double", 4), ("merge", 2)] and path_plan(8)[-1] == ("double", 8) and path_plan(15)[-1] == ("merge", 1)


def tiny(seed, n=7, graphs=2, labels="ab"):
    r = random.Random(seed)
    v, e = [], []
    for g in range(graphs):
        v += [(g, i, r.choice(labels)) for i in range(n)]
        e += [(g, r.randrange(i), i) for i in range(1, n)] + [(g, *sorted(r.sample(range(n), 2))) for _ in range(2)]
    return v, sorted(set(e))


def brute(v, e, length, delta, sigma, kind):
    """Every connected sub-graph, its code, and three supports."""
    label = {(g, i): x for g, i, x in v}
    found = defaultdict(set)
    for g in {x[0] for x in v}:
        edges = [(a, b) for h, a, b in e if h == g]
        for k in range(length, len(edges) + 1):
            for some in combinations(edges, k):
                used = sorted({x for ab in some for x in ab})
                p = Pattern.of([label[g, x] for x in used], [(used.index(a), used.index(b)) for a, b in some])
                if p.connected and is_long_skinny(p, length, delta):
                    found[pattern_code(p)].add((g, some))
    count = (lambda s: len(s)) if kind is Support.EMBEDDINGS else (lambda s: len({g for g, _ in s}))
    return {c: count(s) for c, s in found.items() if count(s) >= sigma}


@pytest.mark.parametrize("seed,length,delta,kind", [(1, 2, 1, Support.TRANSACTIONS), (2, 3, 1, Support.EMBEDDINGS), (3, 3, 2, Support.TRANSACTIONS), (4, 4, 1, Support.EMBEDDINGS)])
def test_complete_mode_equals_brute_force(spark, seed, length, delta, kind):
    v, e = tiny(seed, 6)
    r = mine(LabeledGraph.from_rows(spark, v, e), MiningRequest(length=length, delta=delta, sigma=1, support=kind))
    assert {x["code"]: x["support"] for x in r.patterns.collect()} == brute(v, e, length, delta, 1, kind)
    assert duplicates(r.patterns).isEmpty() and r.complete


def test_engines_agree(spark):
    v, e = tiny(9, 6)
    g = LabeledGraph.from_rows(spark, v, e)
    for mode in ("complete", "published"):
        runs = [mine(g, MiningRequest(length=3, delta=1, sigma=1, support=Support.TRANSACTIONS, mode=mode, engine=x)).patterns.select("code", "support", "n_e") for x in ("dataflow", "colocated")]
        assert measures.same_results(*runs)


def test_engines_agree_on_the_edge_limit(spark):
    """Patterns below the limit go on growing at the second level when others have met it at the first."""
    vertices = [(k, i, x) for k in (0, 1) for i, x in enumerate("abcdexyb")]
    edges = [(k, a, b) for k in (0, 1) for a, b in ((0, 1), (1, 2), (2, 3), (3, 4), (2, 5), (5, 6), (1, 7))]
    g, got = LabeledGraph.from_rows(spark, vertices, edges), {}
    for x in ("dataflow", "colocated"):
        r = mine(g, MiningRequest(length=4, delta=2, sigma=2, support=Support.TRANSACTIONS, engine=x, limits=Limits(max_edges=6)))
        got[x] = {(p["code"], p["n_e"], p["support"]) for p in r.patterns.collect()}
        assert not r.complete and max(n for _, n, _ in got[x]) == 6
    assert got["dataflow"] == got["colocated"] and len(got["dataflow"]) == 16


def test_cycles_are_missed_by_the_published_rules(spark):
    g = LabeledGraph.from_rows(spark, [(0, i, "a") for i in range(4)], [(0, i, (i + 1) % 4) for i in range(4)])
    assert [mine(g, MiningRequest(length=2, delta=1, sigma=1, mode=m)).patterns.count() for m in ("published", "complete")] == [1, 2]


def test_conversations(spark, sf):
    g = build.conv(spark, sf)
    r = mine(g, MiningRequest(length=4, delta=1, support=Support.TRANSACTIONS))
    assert r.patterns.count() == 156 and measures.largest(r.patterns).head()["largest_vertices"] == 8
    assert r.patterns.where("n_e = 4").count() == 23
    tree = mine(g, MiningRequest(length=4, delta=1, support=Support.TRANSACTIONS, mode="tree"))
    assert measures.same_results(r.patterns.select("code", "support"), tree.patterns.select("code", "support"))
    every = baselines.enumerate_then_filter(g, MiningRequest(length=2, delta=1, support=Support.TRANSACTIONS), max_edges=3)
    ours = mine(g, MiningRequest(length=2, delta=1, support=Support.TRANSACTIONS)).patterns.where("n_e <= 3")
    assert measures.same_results(every.patterns.select("code", "support"), ours.select("code", "support"))
    c, m = closed(r.patterns), maximal(r.patterns)
    assert m.join(c, "code", "left_anti").isEmpty() and 0 < m.count() < c.count() < 156


def test_limits_say_so(spark, sf):
    r = mine(build.conv(spark, sf), MiningRequest(length=3, delta=1, support=Support.TRANSACTIONS, limits=Limits(max_edges=4)))
    assert not r.complete and r.patterns.agg(F.max("n_e")).head()[0] == 4


def test_index_answers_like_mining(spark, sf, tmp_path):
    g = build.conv(spark, sf)
    index = BackboneIndex.build(g, [2], 2, Support.TRANSACTIONS, f"file://{tmp_path}/index")
    request = MiningRequest(length=3, delta=1, sigma=5, support=Support.TRANSACTIONS)
    got = index.serve([request])[0]
    assert measures.same_results(got.patterns.select("code", "support"), mine(g, request).patterns.select("code", "support"))
    assert sorted(r["len"] for r in index.manifest().collect()) == [2, 3]


def test_planted_patterns_are_recovered(spark):
    specs = [Planted(1, 14, 8, 2), Planted(2, 12, 9, 2)]
    g, patterns = plant(random_graph(spark, 200, 2, 60), specs, 200, 60)
    from slimgraph.catalog_workloads import _whole

    assert all(r["found"] for r in measures.recovery(_whole(g, 7), patterns).collect())


def test_baselines_run(spark, sf):
    g = build.knn(spark, sf)
    balls = baselines.mine_by_balls(g, k=3, n_seeds=20, max_edges=3).collect()
    assert balls and all(r["n_v"] <= 5 for r in balls)
    assert baselines.mine_by_compression(g, beam=2, limit=4, max_edges=2).count() > 0
    candidates, found = baselines.mine_by_summary(g, 15)
    assert 0 < found.count() <= candidates.count() and found.agg(F.max("n_v")).head()[0] <= 3
    assert baselines.sample_maximal(build.conv(spark, sf), 40, n_walks=2, max_edges=2).count() > 0


def test_requests_are_checked():
    with pytest.raises(ValueError):
        MiningRequest()
    with pytest.raises(ValueError):
        MiningRequest(length=2, mode="other")


def test_readers(spark, sf):
    from slimgraph import catalog_operators as ops

    for name in ("op_read_json", "op_read_graph_text"):
        assert ops.OPERATORS[name][0](spark, sf).head() == build.conv(spark, sf).stats().head()
    assert ops.OPERATORS["op_read_csv"][0](spark, sf).head() == build.sup(spark, sf).stats().head()
    assert io.load(spark, sf, "nation").count() == 25


def test_longest_and_families(spark, sf):
    found = mine_backbones(build.conv(spark, sf), MiningRequest(longest=True, support=Support.TRANSACTIONS))
    assert found.select("len").distinct().count() == 1
