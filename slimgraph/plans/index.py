"""Backbones made once, stored by length, and served to many requests."""

from __future__ import annotations

import hashlib
from collections.abc import Iterable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..operators.grow import MiningResult
from ..operators.paths import PathTables, with_support
from .mine import one_length
from .request import MiningRequest, Support
from .runtime import Metrics, materialise

MANIFEST = "len int, sigma int, support string, backbones long, embeddings long, fingerprint string"


def fingerprint(graph: LabeledGraph) -> str:
    """Changes with any vertex or edge, whatever the order of rows."""
    v = graph.vertices.agg(F.count("*"), F.bit_xor(F.xxhash64("gid", "vid", "label"))).head()
    e = graph.edges.agg(F.count("*"), F.bit_xor(F.xxhash64("gid", "src", "dst", F.coalesce("elabel", F.lit(""))))).head()
    return hashlib.sha256(repr((tuple(v), tuple(e))).encode()).hexdigest()[:16]


class BackboneIndex:
    """A Parquet table of path embeddings, partitioned by length, with a manifest row for each length.

    A request reads the partitions of its lengths and nothing else, grows them, and never sees shorter or longer
    paths. Lengths that are missing are mined and added, once."""

    def __init__(self, spark: SparkSession, graph: LabeledGraph, path: str, sigma: int, support: Support, prune: bool):
        self.spark, self.graph, self.path, self.sigma, self.support = spark, graph, path.rstrip("/"), sigma, support
        self.fingerprint = fingerprint(graph)
        self.metrics = Metrics()
        self.tables = PathTables(graph, sigma, support, prune, self.metrics)

    @staticmethod
    def build(graph: LabeledGraph, lengths: Iterable[int], sigma: int, support: Support, path: str) -> BackboneIndex:
        index = BackboneIndex(graph.vertices.sparkSession, graph, path, sigma, support, support.anti_monotone)
        for n in sorted(set(lengths)):
            index.add(n)
        return index

    def add(self, length: int) -> None:
        found = with_support(self.tables.of(length), self.support, self.sigma).select("lcodes", "support", "gid", "vids")
        found.sortWithinPartitions("lcodes").write.mode("overwrite").parquet(f"{self.path}/paths/len={length}")
        stored = self.spark.read.parquet(f"{self.path}/paths/len={length}")
        n = stored.agg(F.count_distinct("lcodes").alias("b"), F.count("*").alias("e")).head()
        row = self.spark.createDataFrame([(length, self.sigma, self.support.value, n["b"], n["e"], self.fingerprint)], MANIFEST)
        row.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/manifest/{length}")

    def manifest(self) -> DataFrame:
        """Rows of this very graph, threshold and support; others are stale and count as missing."""
        try:
            rows = self.spark.read.schema(MANIFEST).parquet(f"{self.path}/manifest/*")
        except Exception as e:  # noqa: BLE001
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return self.spark.createDataFrame([], MANIFEST)
        return rows.where((F.col("fingerprint") == self.fingerprint) & (F.col("sigma") == self.sigma) & (F.col("support") == self.support.value))

    def fetch(self, length: int) -> DataFrame:
        if not self.manifest().where(F.col("len") == length).head():
            self.add(length)
        return self.spark.read.parquet(f"{self.path}/paths/").where(F.col("len") == length).select("lcodes", "support", "gid", "vids")

    def serve(self, requests: Iterable[MiningRequest]) -> list[MiningResult]:
        """One result for each request of an exact length or a bounded range; thresholds below the index's cannot be served."""
        out = []
        for r in requests:
            if r.sigma < self.sigma or r.support is not self.support:
                raise ValueError("the index has a higher threshold or another support; rebuild it")
            lengths = [r.length] if r.length is not None else list(range(r.l_min, (r.l_max or r.l_min) + 1))
            parts = []
            for n in lengths:
                paths = self.fetch(n).where(F.col("support") >= r.sigma)
                exact = replace(r, length=n, l_min=None, l_max=None)
                parts.append(one_length(self.graph, paths.select("lcodes", "gid", "vids"), exact, n, self.metrics))
            first = parts[0]
            for p in parts[1:]:
                first = MiningResult(first.patterns.unionByName(p.patterns), first.embeddings.unionByName(p.embeddings), self.metrics, first.complete and p.complete, first.reasons + p.reasons)
            out.append(first)
        return out

    def serve_table(self, requests: DataFrame) -> DataFrame:
        """requests: (request, l1, l2). Backbones of every request by a range join on the length, which prunes partitions."""
        lengths = materialise(requests.select(F.explode(F.sequence("l1", "l2")).alias("len")).distinct(), "lengths")
        for row in lengths.collect():
            self.fetch(row["len"])
        stored = self.spark.read.parquet(f"{self.path}/paths/")
        hit = stored.join(F.broadcast(requests), F.col("len").between(F.col("l1"), F.col("l2")))
        return hit.select("request", "len", "lcodes", "support", "gid", "vids")


def serve_without_index(graph: LabeledGraph, requests: Iterable[MiningRequest]) -> list[MiningResult]:
    """Every request mined anew by exhaustive growth and a final test: what the index is compared with."""
    from ..operators.baselines import enumerate_then_filter

    return [enumerate_then_filter(graph, r) for r in requests]
