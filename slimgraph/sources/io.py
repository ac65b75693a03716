"""Readers and writers of graphs and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.window import Window as W

from ..model.graph import LabeledGraph


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_edge_csv(spark: SparkSession, edges: str, labels: str, sep: str = ",", header: bool = True) -> LabeledGraph:
    """edges: src, dst[, elabel]; labels: vid, label."""
    e = spark.read.option("sep", sep).option("header", header).schema("src long, dst long, elabel string").csv(edges)
    return LabeledGraph.of(spark.read.option("sep", sep).option("header", header).schema("vid long, label string").csv(labels), e)


def read_graph_json(spark: SparkSession, path: str) -> LabeledGraph:
    """One graph a line: {"gid": 1, "vertices": [{"vid": 0, "label": "a"}], "edges": [{"src": 0, "dst": 1, "elabel": null}]}."""
    rows = spark.read.schema("gid long, vertices array<struct<vid: long, label: string>>, edges array<struct<src: long, dst: long, elabel: string>>").json(path)
    v = rows.select("gid", F.explode("vertices").alias("v")).select("gid", "v.vid", "v.label")
    return LabeledGraph.of(v, rows.select("gid", F.explode("edges").alias("e")).select("gid", "e.src", "e.dst", "e.elabel"))


def read_graph_text(spark: SparkSession, path: str) -> LabeledGraph:
    """Lines 't # gid', 'v vid label', 'e src dst [elabel]'; every record belongs to the last t line above it in its file."""
    lines = spark.read.text(path).select("value", F.input_file_name().alias("file"), F.monotonically_increasing_id().alias("line"))
    gid = F.regexp_extract("value", r"^t # (-?\d+)", 1).try_cast("long")
    own = lines.withColumn("gid", F.last(gid, ignorenulls=True).over(W.partitionBy("file").orderBy("line"))).withColumn("w", F.split("value", " +"))
    v = own.where("w[0] = 'v'").select("gid", F.col("w")[1].cast("long").alias("vid"), F.col("w")[2].alias("label"))
    e = own.where("w[0] = 'e'").select("gid", F.col("w")[1].cast("long").alias("src"), F.col("w")[2].cast("long").alias("dst"), F.get("w", F.lit(3)).alias("elabel"))
    return LabeledGraph.of(v, e)


def write_graph_json(graph: LabeledGraph, path: str) -> None:
    v = graph.vertices.groupBy("gid").agg(F.collect_list(F.struct("vid", "label")).alias("vertices"))
    e = graph.edges.groupBy("gid").agg(F.collect_list(F.struct("src", "dst", "elabel")).alias("edges"))
    v.join(e, "gid", "left").withColumn("edges", F.coalesce("edges", F.array())).write.mode("overwrite").json(path)


def write_patterns(patterns: DataFrame, path: str, form: str = "parquet") -> None:
    """Results by length, as Parquet or JSON."""
    patterns.write.mode("overwrite").partitionBy("l").format(form).save(path)


class _Block(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _RandomReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.degree = int(options.get("n", 1000)), float(options.get("degree", 2))
        self.seed, self.blocks = options.get("seed", "1"), int(options.get("blocks", 4))

    def partitions(self):
        cut = [self.n * i // self.blocks for i in range(self.blocks + 1)]
        return [_Block(a, b) for a, b in zip(cut, cut[1:], strict=False)]

    def read(self, partition):
        import math
        import random

        p = self.degree / max(1, self.n - 1)
        for v in range(partition.first, partition.last):
            r, w = random.Random(f"{self.seed}|0|{v}"), v
            while True:
                w += 1 + int(math.log(1 - r.random()) / math.log(1 - p)) if 0 < p < 1 else self.n if p <= 0 else 1
                if w >= self.n:
                    break
                yield (v, w)


class RandomGraphSource(DataSource):
    """spark.read.format('randomgraph').option('n', ...).option('degree', ...): edges of G(n, p), every block by itself."""

    @classmethod
    def name(cls):
        return "randomgraph"

    def schema(self):
        return "src long, dst long"

    def reader(self, schema):
        return _RandomReader(self.options)


def register_sources(spark: SparkSession) -> None:
    spark.dataSource.register(RandomGraphSource)
