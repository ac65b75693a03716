"""Cost and accuracy measures of mining runs."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.pattern import Pattern, contains
from .grow import MiningResult, parse_code


def time_action(df: DataFrame) -> float:
    """Seconds to compute all rows, without keeping them."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def stage_times(result: MiningResult) -> DataFrame:
    """(stage, seconds, candidates, kept) summed over rounds."""
    rows = result.metrics.table(result.patterns.sparkSession)
    return rows.groupBy("stage").agg(F.round(F.sum("seconds"), 3).alias("seconds"), F.sum("candidates").alias("candidates"), F.sum("kept").alias("kept"))


def stage_counts(backbones: DataFrame, patterns: DataFrame) -> DataFrame:
    """(l, backbones, patterns): distinct frequent paths and patterns of each length."""
    b = backbones.groupBy(F.col("len").alias("l")).agg(F.count_distinct("code").alias("backbones"))
    return b.join(patterns.groupBy("l").agg(F.count("*").alias("patterns")), "l", "left").na.fill(0, ["patterns"])


def size_distribution(patterns: DataFrame) -> DataFrame:
    return patterns.groupBy("n_v").agg(F.count("*").alias("patterns"))


def largest(patterns: DataFrame) -> DataFrame:
    return patterns.agg(F.max("n_e").alias("largest_edges"), F.max("n_v").alias("largest_vertices"))


def recovery(patterns: DataFrame, planted: dict[int, Pattern]) -> DataFrame:
    """(pid, n_v, diameter, found): whether a planted pattern is part of a result; only results large enough are compared."""
    spark = patterns.sparkSession
    least = min(p.n for p in planted.values())
    big = [parse_code(r["code"]) for r in patterns.where(F.col("n_v") >= least).select("code").toLocalIterator()]
    rows = [(i, p.n, p.diameter, any(contains(q, p) for q in big)) for i, p in planted.items()]
    return spark.createDataFrame(rows, "pid int, n_v int, diameter int, found boolean")


def completion(results: dict[str, MiningResult], spark) -> DataFrame:
    rows = [(name, r.complete, ",".join(r.reasons)) for name, r in results.items()]
    return spark.createDataFrame(rows, "run string, complete boolean, reasons string")


def linearity(points: DataFrame, x: str = "patterns", y: str = "seconds") -> DataFrame:
    """Slope and R squared of y on x."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"), F.count("*").alias("n"))


def compare_modes(published: DataFrame, complete: DataFrame) -> DataFrame:
    """(published, complete, missed, false_accepts): codes that only one of two runs has, by a full outer join."""
    a = published.select("code", F.lit(1).alias("p"))
    b = complete.select("code", F.lit(1).alias("c"))
    j = a.join(b, "code", "full_outer")
    n = lambda e: F.coalesce(F.sum(F.when(e, 1).otherwise(0)), F.lit(0)).cast("long")
    has_p, has_c = F.col("p").isNotNull(), F.col("c").isNotNull()
    return j.agg(n(has_p).alias("published"), n(has_c).alias("complete"), n(~has_p).alias("missed"), n(~has_c).alias("false_accepts"))


def precision_ratio(result: MiningResult) -> DataFrame:
    """(candidates, patterns, ratio): patterns returned over candidates looked at during growth."""
    seen = sum(r[2] or 0 for r in result.metrics.rows if r[0] == "growth")
    n = result.patterns.count()
    return result.patterns.sparkSession.createDataFrame([(seen, n, round(n / seen, 6) if seen else None)], "candidates long, patterns long, ratio double")


def entities(result: MiningResult) -> DataFrame:
    """Graphs that hold at least one pattern."""
    return result.embeddings.agg(F.count_distinct("gid").alias("entities"))


def same_results(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def join_key_strength(paths: DataFrame, lengths: list[int]) -> DataFrame:
    """(l, overlap, candidates): pairs that share an overlap key before the test for simplicity."""
    from ..functions.paths import both_ways

    size = paths.select(F.size("vids") - 1).head()[0]
    both, out = both_ways(paths), None
    for n in lengths:
        own = 2 * size - n + 1
        key = both.groupBy("gid", F.slice("vids", 1, own).alias("key")).agg(F.count("*").alias("a"))
        end = both.groupBy("gid", F.slice("vids", -own, own).alias("key")).agg(F.count("*").alias("b"))
        row = key.join(end, ["gid", "key"]).agg(F.sum(F.col("a") * F.col("b")).alias("candidates")).select(F.lit(n).alias("l"), F.lit(own - 1).alias("overlap"), "candidates")
        out = row if out is None else out.unionByName(row)
    return out
