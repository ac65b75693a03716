"""Distances, diameters, canonical diameters and levels of whole data graphs, by joins; meant for databases of small graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..plans.runtime import materialise


def all_distances(graph: LabeledGraph) -> DataFrame:
    """(gid, a, b, d) for every pair of vertices that a path joins: one round of breadth-first search a step."""
    arcs = materialise(graph.edges.select("gid", "src", "dst").union(graph.edges.select("gid", "dst", "src")), "arcs")
    seen = materialise(graph.vertices.select("gid", F.col("vid").alias("a"), F.col("vid").alias("b"), F.lit(0).alias("d")), "distances")
    front, d = seen, 0
    while True:
        d += 1
        hop = front.join(arcs.select("gid", F.col("src").alias("b"), "dst"), ["gid", "b"]).select("gid", "a", F.col("dst").alias("b")).distinct()
        front = materialise(hop.join(seen.select("gid", "a", "b"), ["gid", "a", "b"], "left_anti").withColumn("d", F.lit(d)), "front")
        if front.isEmpty():
            return seen
        seen = materialise(seen.unionByName(front), "distances")


def distances_to(graph: LabeledGraph, sources: DataFrame) -> DataFrame:
    """(gid, vid, d): multi-source search from (gid, vid)."""
    arcs = materialise(graph.edges.select("gid", "src", "dst").union(graph.edges.select("gid", "dst", "src")), "arcs")
    seen = materialise(sources.select("gid", "vid").distinct().withColumn("d", F.lit(0)), "levels")
    front, d = seen, 0
    while True:
        d += 1
        hop = front.join(arcs.select("gid", F.col("src").alias("vid"), "dst"), ["gid", "vid"]).select("gid", F.col("dst").alias("vid")).distinct()
        front = materialise(hop.join(seen.select("gid", "vid"), ["gid", "vid"], "left_anti").withColumn("d", F.lit(d)), "front")
        if front.isEmpty():
            return seen
        seen = materialise(seen.unionByName(front), "levels")


def diameter_per_graph(graph: LabeledGraph, distances: DataFrame | None = None) -> DataFrame:
    return (distances if distances is not None else all_distances(graph)).groupBy("gid").agg(F.max("d").alias("diameter"))


def canonical_diameters(graph: LabeledGraph) -> DataFrame:
    """(gid, diameter, lcodes, vids): each graph's smallest diametral path by labels, then ids.

    Paths are rolled out from both ends of every farthest pair along vertices one step nearer to the other end; after each
    step only those with the smallest labels so far stay."""
    dist = all_distances(graph)
    far = diameter_per_graph(graph, dist)
    name = graph.vertices.select("gid", F.col("vid").alias("x"), "label")
    arcs = materialise(graph.arcs().select("gid", F.col("src").alias("x"), F.col("dst").alias("y"), F.col("dlabel")), "arcs")
    rows = dist.join(far, "gid").where("d = diameter").join(name.withColumnRenamed("x", "a"), ["gid", "a"])
    rows = materialise(rows.select("gid", "diameter", F.col("a").alias("x"), "b", F.col("d").alias("left"), F.array("a").alias("vids"), F.array("label").alias("lcodes")), "roll")
    for _ in range(rows.agg(F.coalesce(F.max("diameter"), F.lit(0))).head()[0]):
        nearer = dist.select("gid", F.col("a").alias("y"), "b", (F.col("d") + 1).alias("left"))
        step = rows.where("left > 0").join(arcs, ["gid", "x"]).join(nearer, ["gid", "y", "b", "left"])
        step = step.select("gid", "diameter", F.col("y").alias("x"), "b", (F.col("left") - 1).alias("left"), F.concat("vids", F.array("y")).alias("vids"), F.concat("lcodes", F.array("dlabel")).alias("lcodes"))
        # Graphs that have reached their diameter wait.
        rows = step.unionByName(rows.where("left = 0"))
        least = rows.groupBy("gid").agg(F.min("lcodes").alias("lcodes"))
        rows = materialise(rows.join(least, ["gid", "lcodes"], "left_semi"), "roll")
    return rows.groupBy("gid", "diameter").agg(F.min(F.struct("lcodes", "vids")).alias("p")).select("gid", "diameter", F.col("p.lcodes").alias("lcodes"), F.col("p.vids").alias("vids"))


def vertex_levels(graph: LabeledGraph, diameters: DataFrame) -> DataFrame:
    """(gid, vid, level): distance to the graph's canonical diameter."""
    return distances_to(graph, diameters.select("gid", F.explode("vids").alias("vid"))).withColumnRenamed("d", "level")


def skinny_flags(graph: LabeledGraph, delta: int, diameters: DataFrame | None = None) -> DataFrame:
    """(gid, diameter, width, skinny)."""
    d = diameters if diameters is not None else materialise(canonical_diameters(graph), "diameters")
    width = vertex_levels(graph, d).groupBy("gid").agg(F.max("level").alias("width"))
    return d.select("gid", "diameter").join(width, "gid").withColumn("skinny", F.col("width") <= delta)
