"""Random graphs and planted patterns."""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..model.pattern import Pattern


def random_graph(spark: SparkSession, n: int, degree: float, labels: int, seed: int = 1, gid: int = 0) -> LabeledGraph:
    """G(n, p) with the given mean degree, by geometric skipping: every source vertex draws its gaps, so that work follows the edges and not n squared."""
    p = degree / max(1, n - 1)

    def draw(batches):
        import math

        import pandas as pd

        for batch in batches:
            src, dst = [], []
            for v in batch["id"]:
                r = random.Random(f"{seed}|{gid}|{v}")
                w = v
                while True:
                    w += 1 + int(math.log(1 - r.random()) / math.log(1 - p)) if 0 < p < 1 else n if p <= 0 else 1
                    if w >= n:
                        break
                    src.append(v)
                    dst.append(w)
            yield pd.DataFrame({"src": src, "dst": dst}, dtype="int64")

    ids = spark.range(n)
    edges = ids.mapInPandas(draw, "src long, dst long").withColumn("gid", F.lit(gid).cast("long"))
    label = F.concat(F.lit("r"), F.lpad(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(labels)).cast("string"), 3, "0"))
    return LabeledGraph.of(ids.select(F.lit(gid).cast("long").alias("gid"), F.col("id").alias("vid"), label.alias("label")), edges)


@dataclass(frozen=True)
class Planted:
    """A pattern to plant: its vertices, the length of its diameter, and how many copies."""

    pid: int
    n_v: int
    diameter: int
    copies: int
    delta: int | None = None


def skinny_tree(spec: Planted, labels: int, seed: int) -> Pattern:
    """A tree with the given diameter: a path, then leaves that hang where no way gets longer than it.

    A vertex at depth d may hang below backbone position i if d <= min(i, l - i), which keeps the diameter."""
    r = random.Random(f"{seed}|{spec.pid}")
    name = lambda: f"r{r.randrange(labels):03d}"
    l = spec.diameter  # noqa: E741
    vlabels, edges = [name() for _ in range(l + 1)], [(i, i + 1) for i in range(l)]
    room, depth = [min(i, l - i) for i in range(l + 1)], [0] * (l + 1)
    if spec.delta is not None:
        room = [min(x, spec.delta) for x in room]
    while len(vlabels) < spec.n_v:
        open_ = [v for v in range(len(vlabels)) if depth[v] < room[v]]
        at = r.choice(open_)
        edges.append((at, len(vlabels)))
        room.append(room[at])
        depth.append(depth[at] + 1)
        vlabels.append(name())
    return Pattern.of(vlabels, edges)


def plant(graph: LabeledGraph, specs: list[Planted], n: int, labels: int, seed: int = 1, gids: tuple[int, ...] = (0,)) -> tuple[LabeledGraph, dict[int, Pattern]]:
    """Put copies of patterns on disjoint blocks of vertices of a background of n vertices a graph.

    Vertices of a block are relabelled; background edges inside a block go, those across blocks stay. Copies
    go round the graphs. Returns the graph and the patterns by id."""
    spark = graph.vertices.sparkSession
    patterns = {s.pid: skinny_tree(s, labels, seed) for s in specs}
    free = {g: random.Random(f"{seed}|blocks|{g}").sample(range(n), n) for g in gids}
    labels_, edges, blocks, turn = [], [], [], 0
    for s in specs:
        p = patterns[s.pid]
        for c in range(s.copies):
            gid = gids[turn % len(gids)]
            turn += 1
            if len(free[gid]) < p.n:
                raise ValueError("the background has too few vertices for all copies")
            spot = [free[gid].pop() for _ in range(p.n)]
            labels_ += [(gid, v, x) for v, x in zip(spot, p.vlabels, strict=True)]
            edges += [(gid, spot[a], spot[b]) for a, b, _ in p.edges]
            blocks += [(gid, v, f"{s.pid}-{c}") for v in spot]
    new = spark.createDataFrame(labels_, "gid long, vid long, label string")
    block = F.broadcast(spark.createDataFrame(blocks, "gid long, vid long, block string"))
    vertices = graph.vertices.join(F.broadcast(new.withColumnRenamed("label", "planted")), ["gid", "vid"], "left")
    vertices = vertices.select("gid", "vid", F.coalesce("planted", "label").alias("label"))
    ends = graph.edges.join(block.withColumnsRenamed({"vid": "src", "block": "bs"}), ["gid", "src"], "left").join(block.withColumnsRenamed({"vid": "dst", "block": "bd"}), ["gid", "dst"], "left")
    kept = ends.where("bs is null or bd is null or bs <> bd").select("gid", "src", "dst")
    return LabeledGraph.of(vertices, kept.unionByName(spark.createDataFrame(edges, "gid long, src long, dst long"))), patterns


def planted_table(spark: SparkSession, patterns: dict[int, Pattern]) -> DataFrame:
    from ..model.pattern import pattern_code

    return spark.createDataFrame([(i, pattern_code(p), p.n, p.diameter) for i, p in patterns.items()], "pid int, code string, n_v int, diameter int")
