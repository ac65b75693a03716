"""Frequent simple paths of a requested length: doubling joins, then one overlap merge.

A path is one row (gid, head, tail, vids, lcodes) per sub-graph, in the direction of is_oriented, so
that embeddings are counted without a distinct."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.paths import both_ways, code_text, is_oriented, is_palindrome
from ..model.graph import LabeledGraph
from ..plans.request import MiningRequest, Support, path_plan
from ..plans.runtime import Metrics, materialise
from .support import frequent, path_support


def edge_paths(graph: LabeledGraph) -> DataFrame:
    """All edges as paths of length one."""
    one = graph.arcs().select("gid", F.col("src").alias("head"), F.col("dst").alias("tail"), F.array("src", "dst").alias("vids"), F.array("slabel", "dlabel").alias("lcodes"))
    return one.where(is_oriented()).dropDuplicates(["gid", "head", "tail"])


def frequent_edges(graph: LabeledGraph, sigma: int, support: Support = Support.EMBEDDINGS, prune: bool = True) -> DataFrame:
    return frequent(edge_paths(graph), support, sigma, prune)


def _kept(joined: DataFrame, vids: Column, lcodes: Column) -> DataFrame:
    made = joined.select("gid", vids.alias("vids"), lcodes.alias("lcodes"))
    made = made.select("gid", F.col("vids")[0].alias("head"), F.element_at("vids", -1).alias("tail"), "vids", "lcodes")
    return made.where(is_oriented())


def _sides(left: DataFrame, right: DataFrame, left_key: Column, right_key: Column) -> DataFrame:
    a = left.select("gid", left_key.alias("key"), F.col("vids").alias("va"), F.col("lcodes").alias("la"))
    b = right.select("gid", right_key.alias("key"), F.col("vids").alias("vb"), F.col("lcodes").alias("lb"))
    return a.join(b, ["gid", "key"])


def concatenate(left: DataFrame, right: DataFrame) -> DataFrame:
    """Paths that continue one of `left` at its end with one of `right`, both in any direction, without meeting itself."""
    pairs = _sides(both_ways(left), both_ways(right), F.col("tail"), F.col("head"))
    rest_v, rest_l = F.slice("vb", F.lit(2), F.size("vb")), F.slice("lb", F.lit(2), F.size("lb"))
    pairs = pairs.where(~F.arrays_overlap("va", rest_v))
    return _kept(pairs, F.concat("va", rest_v), F.concat("la", rest_l))


def double_paths(paths: DataFrame, sigma: int, support: Support = Support.EMBEDDINGS, prune: bool = True) -> DataFrame:
    """Paths of twice the length: the end of one is the start of another."""
    return frequent(concatenate(paths, paths), support, sigma, prune)


def merge_overlap(paths: DataFrame, length: int, sigma: int, support: Support = Support.EMBEDDINGS, prune: bool = True, role: str = "both") -> DataFrame:
    """Paths of `length` from two of size s that overlap: the last vertices of one are the first of the other.

    Each result has one prefix and one suffix of size s, so no pair is made twice. role 'head' makes
    only results whose prefix is stored in the direction kept, 'tail' only the others; both together are all."""
    size = _length_of(paths)
    if size is None:
        return paths
    overlap = 2 * size - length
    if not 0 < overlap < size:
        raise ValueError(f"length {length} is no overlap merge of paths of {size}")
    both = both_ways(paths)
    left = paths if role == "head" else both_ways(paths).exceptAll(paths) if role == "tail" else both
    own = overlap + 1
    pairs = _sides(left, both, F.slice("vids", -own, own), F.slice("vids", 1, own))
    # Pruned label sequences never meet: overlapping labels are those of the shared vertices.
    rest_v, rest_l = F.slice("vb", own + 1, size), F.slice("lb", own + 1, size)
    pairs = pairs.where(~F.arrays_overlap(F.slice("va", 1, length - size), rest_v))
    return frequent(_kept(pairs, F.concat("va", rest_v), F.concat("la", rest_l)), support, sigma, prune)


def _length_of(paths: DataFrame) -> int | None:
    row = paths.select((F.size("vids") - 1).alias("k")).head()
    return row["k"] if row else None


def extend_paths_by_edge(paths: DataFrame, edges: DataFrame, sigma: int, support: Support = Support.EMBEDDINGS, prune: bool = True) -> DataFrame:
    """One edge more: the incremental comparator of doubling."""
    made = concatenate(paths, edges)
    # A path is reached from its prefix and from its suffix.
    return frequent(made.dropDuplicates(["gid", "vids"]), support, sigma, prune)


class PathTables:
    """The tables of lengths that are powers of two, made once and shared by requests of many lengths."""

    def __init__(self, graph: LabeledGraph, sigma: int, support: Support, prune: bool, metrics: Metrics | None = None, limits=None):
        self.graph, self.sigma, self.support, self.prune = graph, sigma, support, prune
        self.metrics, self.powers, self.others = metrics or Metrics(), {}, {}

    def _done(self, df: DataFrame, length: int) -> DataFrame:
        with self.metrics.timed("backbones", length) as counts:
            out = materialise(df, f"paths{length}")
            counts["kept"] = out.count()
        return out

    def power(self, length: int) -> DataFrame:
        if length not in self.powers:
            made = frequent_edges(self.graph, self.sigma, self.support, self.prune) if length == 1 else double_paths(self.power(length // 2), self.sigma, self.support, self.prune)
            self.powers[length] = self._done(made, length)
        return self.powers[length]

    def of(self, length: int) -> DataFrame:
        base = path_plan(length)
        top = max(n for step, n in base if step != "merge")
        if top == length:
            return self.power(length)
        if length not in self.others:
            self.others[length] = self._done(merge_overlap(self.power(top), length, self.sigma, self.support, self.prune), length)
        return self.others[length]

    def concat_binary(self, length: int) -> DataFrame:
        """length as a sum of powers of two, largest first: the comparator of the overlap merge."""
        parts = [1 << i for i in range(length.bit_length() - 1, -1, -1) if length >> i & 1]
        out = self.power(parts[0])
        for size in parts[1:]:
            made = concatenate(out, self.power(size))
            if size != _length_of(out):
                made = made.dropDuplicates(["gid", "vids"])
            out = materialise(frequent(made, self.support, self.sigma, self.prune), "binary")
        return out

    def incremental(self, length: int) -> DataFrame:
        out = edges = self.power(1)
        for _ in range(length - 1):
            out = materialise(extend_paths_by_edge(out, edges, self.sigma, self.support, self.prune), "incremental")
        return out


def lengths_of(tables: PathTables, request: MiningRequest, most: int = 1 << 12) -> list[int]:
    """The lengths that a request asks for and that have frequent paths, as far as they must be tried.

    Under a monotone support a frequent path contains frequent ones of every smaller length, so
    families end at the first empty length, and the longest is found by doubling and then halving the gap."""
    some = lambda n: not _answers(tables, n).isEmpty()
    if request.length is not None:
        return [request.length]
    if request.longest:
        low, high = 0, 1
        while high <= most and some(high):
            low, high = high, 2 * high
        if low and not request.support.anti_monotone and not request.prunes:
            found = [n for n in range(1, high) if some(n)]
            return found[-1:]
        while high - low > 1:
            mid = (low + high) // 2
            low, high = (mid, high) if some(mid) else (low, mid)
        return [low] if low else []
    out, n = [], request.l_min
    while request.l_max is None or n <= request.l_max:
        found = some(n)
        if found:
            out.append(n)
        elif request.support.anti_monotone or tables.of(n).isEmpty():
            break
        n += 1
    return out


def _answers(tables: PathTables, length: int) -> DataFrame:
    """Paths of a length that are frequent, whether or not intermediates were pruned."""
    return frequent(tables.of(length), tables.support, tables.sigma)


def mine_backbones(graph: LabeledGraph, request: MiningRequest, metrics: Metrics | None = None, tables: PathTables | None = None) -> DataFrame:
    """(len, code, lcodes, support, gid, vids): every embedding of every frequent path of the lengths asked for."""
    tables = tables or PathTables(graph, request.sigma, request.support, request.prunes, metrics)
    out = None
    for n in lengths_of(tables, request):
        found = with_support(tables.of(n), request.support, request.sigma).withColumn("len", F.lit(n))
        out = found if out is None else out.unionByName(found)
    if out is None:
        out = with_support(tables.power(1), request.support, request.sigma).withColumn("len", F.lit(1)).limit(0)
    return out.select("len", code_text().alias("code"), "lcodes", "support", "gid", "vids")


def with_support(paths: DataFrame, kind: Support, sigma: int = 1) -> DataFrame:
    return paths.join(path_support(paths, kind).where(F.col("support") >= sigma), "lcodes")


def summary(paths: DataFrame) -> DataFrame:
    """(code, embeddings, transactions, min_image) of each label sequence."""
    a = paths.groupBy("lcodes").agg(F.count("*").alias("embeddings"), F.count_distinct("gid").alias("transactions"))
    b = path_support(paths, Support.MIN_IMAGE).withColumnRenamed("support", "min_image")
    return a.join(b, "lcodes").select(code_text().alias("code"), "embeddings", "transactions", "min_image")


def merged_once(paths: DataFrame) -> DataFrame:
    """Sub-graphs that occur more than once; empty if every path was made from one pair only."""
    return paths.groupBy("gid", "vids").count().where("count > 1")


def palindromes(paths: DataFrame) -> DataFrame:
    return paths.where(is_palindrome())
