"""A labelled undirected graph, or many of them, as two tables."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VERTICES = "gid long, vid long, label string"
EDGES = "gid long, src long, dst long, elabel string"


@dataclass(frozen=True)
class LabeledGraph:
    """vertices (gid, vid, label) and edges (gid, src, dst, elabel) with src < dst, distinct, without loops.

    A single graph has one gid; a database of graphs has many. Labels may be strings or ordered integer codes."""

    vertices: DataFrame
    edges: DataFrame

    @staticmethod
    def of(vertices: DataFrame, edges: DataFrame) -> LabeledGraph:
        """Normalise: missing gid is 0, ends are ordered, loops and repeats go."""
        v = vertices if "gid" in vertices.columns else vertices.withColumn("gid", F.lit(0).cast("long"))
        e = edges if "gid" in edges.columns else edges.withColumn("gid", F.lit(0).cast("long"))
        e = e if "elabel" in e.columns else e.withColumn("elabel", F.lit(None).cast("string"))
        e = e.select(F.col("gid").cast("long"), F.least("src", "dst").cast("long").alias("src"), F.greatest("src", "dst").cast("long").alias("dst"), "elabel")
        return LabeledGraph(v.select(F.col("gid").cast("long"), F.col("vid").cast("long"), "label"), e.where("src <> dst").distinct())

    @staticmethod
    def from_rows(spark: SparkSession, labels: Iterable[tuple[int, int, str]], edges: Iterable[tuple]) -> LabeledGraph:
        """labels: (gid, vid, label); edges: (gid, src, dst) or (gid, src, dst, elabel)."""
        full = [(*e, None) if len(e) == 3 else e for e in edges]
        return LabeledGraph.of(spark.createDataFrame(list(labels), VERTICES), spark.createDataFrame(full, EDGES))

    def arcs(self) -> DataFrame:
        """Both directions of every edge with both ends' labels: gid, src, dst, slabel, dlabel, elabel."""
        s = self.vertices.select("gid", F.col("vid").alias("src"), F.col("label").alias("slabel"))
        d = self.vertices.select("gid", F.col("vid").alias("dst"), F.col("label").alias("dlabel"))
        one = self.edges.join(s, ["gid", "src"]).join(d, ["gid", "dst"]).select("gid", "src", "dst", "slabel", "dlabel", "elabel")
        turned = one.select("gid", F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("dlabel").alias("slabel"), F.col("slabel").alias("dlabel"), "elabel")
        return one.unionByName(turned)

    def encoded(self) -> tuple[LabeledGraph, DataFrame]:
        """The graph with labels as integer codes that keep their order, and the dictionary (label, code)."""
        from pyspark.sql.window import Window as W

        names = self.vertices.select("label").distinct()
        codes = names.select("label", F.row_number().over(W.orderBy("label")).alias("code"))
        small = F.broadcast(codes)
        return LabeledGraph(self.vertices.join(small, "label").select("gid", "vid", F.col("code").alias("label")), self.edges), codes

    def stats(self) -> DataFrame:
        """One row: graphs, n_vertices, n_edges, n_labels, mean_degree, max_degree."""
        degree = self.edges.select("gid", F.explode(F.array("src", "dst")).alias("vid")).groupBy("gid", "vid").agg(F.count("*").alias("d"))
        v = self.vertices.agg(F.countDistinct("gid").alias("graphs"), F.count("*").alias("n_vertices"), F.countDistinct("label").alias("n_labels"))
        e = self.edges.agg(F.count("*").alias("n_edges"))
        d = degree.agg(F.coalesce(F.max("d"), F.lit(0)).alias("max_degree"))
        mean = F.when(F.col("n_vertices") > 0, F.round(2 * F.col("n_edges") / F.col("n_vertices"), 6)).otherwise(0.0)
        return v.crossJoin(e).crossJoin(d).select("graphs", "n_vertices", "n_edges", "n_labels", mean.alias("mean_degree"), "max_degree")

    def capped(self, most: int) -> tuple[LabeledGraph, DataFrame]:
        """Without vertices of more than `most` edges (a user's option), and the table of those left out."""
        degree = self.edges.select("gid", F.explode(F.array("src", "dst")).alias("vid")).groupBy("gid", "vid").agg(F.count("*").alias("degree"))
        out = degree.where(F.col("degree") > most)
        e = self.edges
        for end in ("src", "dst"):
            e = e.join(out.select("gid", F.col("vid").alias(end)), ["gid", end], "left_anti")
        return LabeledGraph(self.vertices.join(out.select("gid", "vid"), ["gid", "vid"], "left_anti"), e.select("gid", "src", "dst", "elabel")), out

    def frequent_arcs(self, sigma: int, transactions: bool) -> LabeledGraph:
        """Edges whose pair of labels alone is frequent; sound before mining under anti-monotone support."""
        arcs = self.arcs()
        n = F.countDistinct("gid") if transactions else F.count_distinct("gid", "src")
        keep = arcs.groupBy("slabel", "dlabel").agg(n.alias("n")).where(F.col("n") >= sigma).select("slabel", "dlabel")
        e = arcs.where("src < dst").join(F.broadcast(keep), ["slabel", "dlabel"], "left_semi").select("gid", "src", "dst", "elabel")
        return LabeledGraph(self.vertices, e)
