"""The experiments, at sizes for a laptop, with the measures they report."""

from __future__ import annotations

import time
from collections import Counter
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model.graph import LabeledGraph
from .operators import baselines, measures
from .operators.counted import PathCounts
from .operators.paths import PathTables, mine_backbones, with_support
from .plans.mine import mine
from .plans.request import Limits, MiningRequest, Support
from .sources import build
from .sources.synth import Planted, plant

#: Fixed values, the data sets of the comparison: vertices, labels, degree; long patterns are 5 of 40 vertices, diameter 18, 2 copies; short ones count, copies.
SETS = {1: (500, 80, 2, 5, 2), 2: (500, 80, 4, 5, 2), 3: (1000, 240, 2, 5, 20), 4: (1000, 240, 4, 5, 20), 5: (600, 150, 4, 20, 2)}
#: Vertices and diameter of ten patterns of falling skinniness.
VARIED = [(60, 50), (60, 45), (60, 40), (60, 35), (60, 30), (20, 8), (30, 8), (40, 8), (50, 8), (60, 8)]
LONG, SHORT = (40, 18), (3, 2)
#: Graphs up to so many edges are sent to the tasks that grow whole patterns.
SMALL_GRAPH = 500_000
#: Depth to which twigs with one label are compared before one is taken.
LOOK_AHEAD = 4


def planted_set(spark: SparkSession, sf_dir: str, k: int) -> tuple[LabeledGraph, dict]:
    v, labels, degree, n_short, copies = SETS[k]
    specs = [Planted(i, *LONG, 2) for i in range(1, 6)] + [Planted(100 + i, *SHORT, copies) for i in range(n_short)]
    graph, patterns = plant(build.rnd(spark, sf_dir, v, degree, labels), specs, v, labels, seed=k)
    return graph, {i: p for i, p in patterns.items() if i < 100}


def longest_patterns(graph: LabeledGraph, least: int, sigma: int = 2, support: Support = Support.MIN_IMAGE, most: int | None = None) -> DataFrame:
    """Embeddings of frequent backbones of `least` edges or more (up to `most`); grow_whole makes patterns of them."""
    return mine_backbones(graph, MiningRequest(l_min=least, l_max=most, sigma=sigma, support=support), tables=PathTables(graph, sigma, support, True))


def grow_whole(graph: LabeledGraph, backbones: DataFrame, sigma: int = 2) -> DataFrame:
    """(code, l, n_v, n_e, support): for every backbone the closed pattern that all its embeddings share.

    Embeddings of a backbone (len, lcodes, gid, vids) are grown side by side: a twig is taken if every embedding has an
    unused neighbour with that label at that position and the backbone stays canonical."""
    import pandas as pd

    from .operators.colocated import surroundings

    width = backbones.agg(F.coalesce(F.max("len"), F.lit(0))).head()[0] // 2
    edges = graph.edges.count()
    if edges <= SMALL_GRAPH:
        # A small graph goes to the tasks whole.
        near: dict = {}
        for r in graph.arcs().select("gid", "src", "dst", "dlabel").toLocalIterator():
            near.setdefault((r["gid"], r["src"]), []).append((r["dlabel"], r["dst"]))
        sent = graph.vertices.sparkSession.sparkContext.broadcast({k: sorted(v) for k, v in near.items()})
        own = backbones.select("lcodes", "gid", "vids")
    else:
        sent, own = None, surroundings(graph, backbones, width)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        from .model.pattern import GrowthState, pattern_code

        labels = list(frame["lcodes"].iloc[0])
        state = GrowthState.backbone(labels)
        frame = frame.iloc[_disjoint([(g, tuple(v)) for g, v in zip(frame["gid"], frame["vids"], strict=True)])]
        if len(frame) < sigma:
            return pd.DataFrame([], columns=["code", "l", "n_v", "n_e", "support"])
        maps, gids = [list(v) for v in frame["vids"]], list(frame["gid"])
        if sent is not None:
            look = [lambda v, g=g: sent.value.get((g, v), []) for g in frame["gid"]]
        else:
            look = []
            for around in frame["around"]:
                own_near: dict = {}
                for x in around:
                    own_near.setdefault(x["src"], []).append((x["label"], x["dst"]))
                look.append(lambda v, m=own_near: sorted(m.get(v, [])))
        at = 0
        while at < state.pattern.n:
            options = []
            for m, at_ in zip(maps, look, strict=True):
                free: dict = {}
                for label, dst in at_(m[at]):
                    if dst not in m:
                        free.setdefault(label, []).append(dst)
                options.append(free)
            moved, ways = False, []
            for label in sorted(set.intersection(*(set(o) for o in options))):
                for x in options[0][label]:
                    picks, worth = [x], []
                    for i in range(1, len(maps)):
                        # A vertex that two embeddings see goes to one of them: the other takes its next best.
                        free = [y for y in options[i][label] if (gids[i], y) not in zip(gids, picks)]
                        if not free:
                            break
                        size, y = max((_common(look[0], x, set(maps[0]), look[i], y, set(maps[i]), LOOK_AHEAD), y) for y in free)
                        picks.append(y)
                        worth.append(size)
                    else:
                        ways.append((-min(worth, default=1), label, picks))
            for _, label, picks in sorted(ways):
                new = state.forward(at, label)
                if new.passes_published((state.pattern.n, at), True):
                    state, moved = new, True
                    for m, x in zip(maps, picks, strict=True):
                        m.append(x)
                    break
            if not moved:
                at += 1
        p = state.pattern
        return pd.DataFrame([(pattern_code(p), state.length, p.n, len(p.edges), len(maps))], columns=["code", "l", "n_v", "n_e", "support"])

    return own.groupBy("lcodes").applyInPandas(run, "code string, l int, n_v int, n_e int, support long")


def _disjoint(embeddings: list[tuple]) -> list[int]:
    """Indices of embeddings that share no vertex: taken in the order of their ids, or those first whose vertices fewer others hold, if that makes more."""
    held = Counter((gid, v) for gid, vids in embeddings for v in vids)

    def taken_in(order: list[int]) -> list[int]:
        taken, out = set(), []
        for i in order:
            gid, vids = embeddings[i]
            if not any((gid, v) in taken for v in vids):
                taken.update((gid, v) for v in vids)
                out.append(i)
        return out

    by_id = sorted(range(len(embeddings)), key=embeddings.__getitem__)
    crowd = [sum(held[gid, v] for v in vids) for gid, vids in embeddings]
    return max(taken_in(by_id), taken_in(sorted(by_id, key=crowd.__getitem__)), key=len)


def _common(near_a, x, used_a: set, near_b, y, used_b: set, depth: int) -> int:
    """Size of a common labelled tree that hangs at x in one embedding and at y in another, outside what is used."""
    if not depth:
        return 1
    used_a, used_b, total = used_a | {x}, used_b | {y}, 1
    left: dict = {}
    for label, v in near_b(y):
        if v not in used_b:
            left.setdefault(label, []).append(v)
    for label, u in near_a(x):
        if u not in used_a and left.get(label):
            size, v = max((_common(near_a, u, used_a, near_b, w, used_b, depth - 1), w) for w in left[label])
            left[label].remove(v)
            total += size
    return total


def _whole(graph: LabeledGraph, least: int, sigma: int = 2, support: Support = Support.MIN_IMAGE, most: int | None = None) -> DataFrame:
    found = longest_patterns(graph, least, sigma, support, most)
    return grow_whole(graph, found, sigma).dropDuplicates(["code"])


def planted_recovery(k: int):
    def run(spark, sf_dir):
        graph, patterns = planted_set(spark, sf_dir, k)
        return measures.recovery(_whole(graph, LONG[1], most=LONG[1]), patterns).withColumn("data_set", F.lit(k))

    return run


def w6(spark, sf_dir):
    """Ten patterns of varied skinniness: the long ones come from long backbones, the ball baseline finds none with its diameter cap."""
    specs = [Planted(i + 1, v, d, 2) for i, (v, d) in enumerate(VARIED)]
    graph, patterns = plant(build.rnd(spark, sf_dir, 2000, 3, 100), specs, 2000, 100, seed=6)
    ours = measures.recovery(_whole(graph, 24), patterns).withColumnRenamed("found", "miner")
    balls = measures.recovery(baselines.mine_by_balls(graph, k=5, n_seeds=200, max_edges=6), patterns).select("pid", F.col("found").alias("balls"))
    return ours.join(balls, "pid")


def transactions(extra: int):
    def run(spark, sf_dir):
        gids = tuple(range(10))
        parts = []
        for g in gids:
            b = build.rnd(spark, sf_dir, 400, 3, 80)
            shift = (F.col("vid") * 37 + 11 * g) % 80
            parts.append(LabeledGraph(b.vertices.select(F.lit(g).cast("long").alias("gid"), "vid", F.concat(F.lit("r"), F.lpad(shift.cast("string"), 3, "0")).alias("label")), b.edges.withColumn("gid", F.lit(g).cast("long"))))
        every = LabeledGraph(reduce(DataFrame.unionByName, (p.vertices for p in parts)), reduce(DataFrame.unionByName, (p.edges for p in parts)))
        specs = [Planted(i, 40, 20, 5) for i in range(1, 6)] + [Planted(100 + i, 5, 2, 5) for i in range(extra)]
        graph, patterns = plant(every, specs, 400, 80, seed=7, gids=gids)
        long = {i: p for i, p in patterns.items() if i < 100}
        return measures.recovery(_whole(graph, 20, 5, Support.TRANSACTIONS, 20), long)

    return run


def timed_vs(baseline: str, sizes, degree: int, labels: int):
    """(v, miner_seconds, baseline_seconds) with growing graphs."""

    def run(spark, sf_dir):
        rows = []
        for v in sizes:
            g = build.rnd(spark, sf_dir, v, degree, labels)
            began = time.perf_counter()
            n = _whole(g, 3, 2, Support.EMBEDDINGS if baseline == "none" else Support.MIN_IMAGE).count()
            mid = time.perf_counter()
            if baseline == "complete":
                other = baselines.mine_complete(g, 2, 4, Support.MIN_IMAGE).patterns.count()
            elif baseline == "compression":
                other = baselines.mine_by_compression(g, beam=2, limit=4, max_edges=3).count()
            else:
                other = baselines.mine_by_balls(g, k=10, n_seeds=100, max_edges=4).count()
            rows.append((v, n, other, mid - began, time.perf_counter() - mid))
        return spark.createDataFrame(rows, "v int, miner_patterns long, baseline_patterns long, miner_seconds double, baseline_seconds double")

    return run


def w12(spark, sf_dir):
    """Growing single graphs: times and counts of both stages."""
    rows = []
    for v in (500, 1000, 2000):
        g = build.rnd(spark, sf_dir, v, 3, 80)
        r = mine(g, MiningRequest(l_min=4, l_max=4, delta=1, support=Support.MIN_IMAGE, limits=Limits(max_edges=6)))
        rows.append((v, r.patterns.count(), r.metrics.seconds("backbones"), r.metrics.seconds("growth")))
    return spark.createDataFrame(rows, "v int, patterns long, backbone_seconds double, growth_seconds double")


def w13(spark, sf_dir):
    """Numbers of frequent paths by length on ten labels."""
    counts = PathCounts(build.knn(spark, sf_dir))
    rows = None
    for n in range(2, 7):
        r = counts.of(n).where("embeddings >= 2").agg(F.count("*").alias("paths")).withColumn("l", F.lit(n))
        rows = r if rows is None else rows.unionByName(r)
    return rows


def w14(spark, sf_dir):
    """Largest pattern by width on planted graphs: 10 patterns of 24 vertices, length 12, depth up to 3, 5 copies each."""
    specs = [Planted(i, 24, 12, 5, 3) for i in range(10)]
    graph, _ = plant(build.rnd(spark, sf_dir, 4000, 3, 100), specs, 4000, 100, seed=14)
    rows = None
    for delta in (0, 1, 2):
        limits = Limits(max_edges=12 + 2 * delta)
        r = mine(graph, MiningRequest(length=12, delta=delta, sigma=5, support=Support.MIN_IMAGE, limits=limits))
        x = measures.largest(r.patterns).withColumn("delta", F.lit(delta)).withColumn("patterns", F.lit(r.patterns.count()))
        rows = x if rows is None else rows.unionByName(x)
    return rows


def timeline_patterns(name: str, least: int, sigma_share: float):
    """Long frequent backbones of timeline graphs with up to one twig, counted by size, and their largest support."""

    def run(spark, sf_dir):
        g = build.FIXTURES[name].build(spark, sf_dir)
        n = g.vertices.agg(F.count_distinct("gid")).head()[0]
        sigma = max(2, int(n * sigma_share))
        r = mine(g, MiningRequest(length=least, delta=1, sigma=sigma, support=Support.TRANSACTIONS, limits=Limits(max_edges=least + 1)))
        return r.patterns.groupBy("l", "n_e").agg(F.count("*").alias("patterns"), F.max("support").alias("support"))

    return run


def w18(spark, sf_dir):
    """Conversations with enough turns: the patterns of all backbones of four edges or more, up to the longest."""
    g = build.conv(spark, sf_dir, min_turns=6, apart=True)
    r = mine(g, MiningRequest(l_min=4, delta=1, support=Support.TRANSACTIONS))
    return r.patterns.groupBy("l").agg(F.count("*").alias("patterns"), F.max("n_v").alias("largest"))


def w19(spark, sf_dir):
    """Requests served from the index: seconds of building and of serving, and answers."""
    from .catalog import _index

    began = time.perf_counter()
    index = _index(spark, sf_dir)
    built = time.perf_counter() - began
    rows = []
    for n in (2, 3, 4):
        began = time.perf_counter()
        r = index.serve([MiningRequest(length=n, delta=1, sigma=8, support=Support.MIN_IMAGE, limits=Limits(max_edges=n + 1))])[0]
        rows.append((n, r.patterns.count(), time.perf_counter() - began, built))
    return spark.createDataFrame(rows, "l int, patterns long, seconds double, build_seconds double")


def w20(spark, sf_dir):
    """The worked example: which of three edges each constraint forbids."""
    from .model.pattern import GrowthState

    s = fig3()
    far, near, small = s.forward(10, "z"), s.closing(7, 10), s.forward(5, "a")
    checks = [("longer", far, (14, 10), True), ("shorter", near, (7, 10), False), ("smaller", small, (14, 5), True)]
    rows = [(name, t.passes_published(e, new), t.is_target()) for name, t, e, new in checks] + [("itself", s.is_target(), s.is_target())]
    assert isinstance(s, GrowthState)
    return spark.createDataFrame(rows, "edge string, published boolean, exact boolean")


def fig3():
    """A 6-long 2-skinny graph: backbone 0-6, six vertices at level 1, one at level 2; 10 hangs on 5, as the worked example says."""
    from .model.pattern import GrowthState

    s = GrowthState.backbone(["a", "b", "c", "d", "e", "f", "g"])
    for at, label in ((1, "h"), (2, "i"), (3, "j"), (5, "h"), (4, "k"), (2, "l")):
        s = s.forward(at, label)
    return s.forward(9, "m")


def w23(spark, sf_dir):
    """Path strategies: seconds and results of doubling, one-edge steps, overlap merge and sums of powers."""
    rows = []
    for name in ("sup", "knn"):
        g = build.FIXTURES[name].build(spark, sf_dir)
        for how in ("of", "incremental", "concat_binary"):
            t = PathTables(g, 2, Support.EMBEDDINGS, False)
            for n in (3, 5):
                began = time.perf_counter()
                rows.append((name, how, n, getattr(t, how)(n).count(), time.perf_counter() - began))
    return spark.createDataFrame(rows, "graph string, strategy string, l int, paths long, seconds double").withColumn("strategy", F.regexp_replace("strategy", "^of$", "doubling_merge"))


def w24(spark, sf_dir):
    """Constraint tests on the same extensions: by two indices, by all pairs, and by a search from the head."""
    from .model.pattern import GrowthState, check_by_all_pairs, check_ends_by_search, keeps_ends_apart

    rows, states = [], []
    for first in "ab":
        s = GrowthState.backbone([first, "b", "c", "d", "e"])
        for at in range(5):
            for label in "abcz":
                t = s.forward(at, label)
                states.append(((5, at), t))
                states += [((6, b), t.forward(b, "b")) for b in range(1, 4)]
    for name, test in (("indices", lambda e, t: t.passes_published(e, True)), ("all_pairs", lambda e, t: check_by_all_pairs(t.pattern, 4, range(5)))):
        began = time.perf_counter()
        kept = sum(test(e, t) for e, t in states)
        rows.append((name, len(states), kept, time.perf_counter() - began))
    assert all(keeps_ends_apart(4, t.hd, t.td) == check_ends_by_search(t.pattern, 4) for _, t in states)
    return spark.createDataFrame(rows, "test string, extensions long, kept long, seconds double")


def queries():
    q = {f"w0{k}_planted_set": planted_recovery(k) for k in SETS}
    return q | {
        "w06_varied_skinniness": w6, "w07_transactions": transactions(0), "w08_transactions_small_patterns": transactions(12),
        "w09_vs_complete": timed_vs("complete", (100, 200, 400), 2, 70), "w10_vs_compression": timed_vs("compression", (200, 400), 3, 100), "w11_vs_balls": timed_vs("balls", (200, 400), 3, 100),
        "w12_scalability": w12, "w13_length_sweep": w13, "w14_width_sweep": w14,
        "w16_careers": timeline_patterns("career", 5, 0.2), "w17_weeks": timeline_patterns("week", 4, 0.2), "w17_days": timeline_patterns("day", 19, 0.9), "w18_conversations": w18,
        "w19_index": w19, "w20_worked_example": w20, "w23_path_strategies": w23, "w24_constraint_tests": w24,
    }


def oracle_sql():
    from . import catalog_sql

    # All five patterns of each set are planted.
    planted = {f"w0{k}_planted_set": f"select i::int as pid, 40 as n_v, 18 as diameter, true as found, {k} as data_set from range(1, 6) t(i)" for k in SETS}
    lengths = " union all ".join(f"select count(*) filter (where embeddings >= 2) as paths, {n} as l from ({catalog_sql.summary('knn', n)})" for n in range(2, 7))
    return planted | {
        "w07_transactions": "select i::int as pid, 40 as n_v, 20 as diameter, true as found from range(1, 6) t(i)", "w08_transactions_small_patterns": "select i::int as pid, 40 as n_v, 20 as diameter, true as found from range(1, 6) t(i)",
        "w13_length_sweep": lengths, "w20_worked_example": "select * from (values ('longer', false, false), ('shorter', false, false), ('smaller', false, false), ('itself', true, true)) as t(edge, published, exact)",
    }
