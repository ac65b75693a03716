"""Support of paths and patterns: embeddings, transactions, minimum image, disjoint embeddings."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.paths import is_palindrome
from ..plans.request import Support


def path_support(paths: DataFrame, kind: Support) -> DataFrame:
    """(lcodes, support) of paths stored once per sub-graph."""
    if kind is Support.EMBEDDINGS:
        return paths.groupBy("lcodes").agg(F.count("*").alias("support"))
    if kind is Support.TRANSACTIONS:
        return paths.groupBy("lcodes").agg(F.count_distinct("gid").alias("support"))
    if kind is Support.MIN_IMAGE:
        # A palindrome maps onto itself both ways, so mirrored positions share their images.
        last = F.size("lcodes") - 1
        spot = paths.select("gid", "lcodes", is_palindrome().alias("same"), last.alias("last"), F.posexplode("vids").alias("pos", "vid"))
        spot = spot.withColumn("pos", F.when(F.col("same"), F.least("pos", F.col("last") - F.col("pos"))).otherwise(F.col("pos")))
        images = spot.groupBy("lcodes", "pos").agg(F.count_distinct("gid", "vid").alias("images"))
        return images.groupBy("lcodes").agg(F.min("images").alias("support"))
    return disjoint_support(paths.select("lcodes", "gid", F.col("vids").alias("vmap")), "lcodes")


def frequent(paths: DataFrame, kind: Support, sigma: int, prune: bool = True) -> DataFrame:
    """Paths whose label sequence has enough support; all of them where pruning is not sound."""
    if not prune:
        return paths
    good = path_support(paths, kind).where(F.col("support") >= sigma).select("lcodes")
    return paths.join(good, "lcodes", "left_semi")


def measure(embeddings: DataFrame, patterns: DataFrame, kind: Support) -> DataFrame:
    """(code, support). embeddings: (code, gid, vmap, subkey), one row or more per sub-graph; patterns: (code, orbits)."""
    if kind is Support.EMBEDDINGS:
        return embeddings.select("code", "gid", "subkey").distinct().groupBy("code").agg(F.count("*").alias("support"))
    if kind is Support.TRANSACTIONS:
        return embeddings.groupBy("code").agg(F.count_distinct("gid").alias("support"))
    if kind is Support.MIN_IMAGE:
        spot = embeddings.join(patterns.select("code", "orbits"), "code").select("code", "gid", "orbits", F.posexplode("vmap").alias("pos", "vid"))
        images = spot.select("code", "gid", "vid", F.col("orbits")[F.col("pos")].alias("orbit")).groupBy("code", "orbit").agg(F.count_distinct("gid", "vid").alias("images"))
        return images.groupBy("code").agg(F.min("images").alias("support"))
    return disjoint_support(embeddings.select("code", "gid", "vmap"), "code")


def _greedy(frame: pd.DataFrame) -> pd.DataFrame:
    key = frame.columns[0]
    taken, n = set(), 0
    for gid, vmap in sorted((g, tuple(sorted(v))) for g, v in zip(frame["gid"], frame["vmap"], strict=True)):
        if not any((gid, v) in taken for v in vmap):
            taken.update((gid, v) for v in vmap)
            n += 1
    return pd.DataFrame({key: [frame[key].iloc[0]], "support": [n]})


def disjoint_support(embeddings: DataFrame, key: str) -> DataFrame:
    """Vertex-disjoint embeddings taken greedily in the order of their ids: a lower bound, reported and never pruned by."""
    kind = embeddings.schema[key].dataType.simpleString()
    return embeddings.groupBy(key).applyInPandas(_greedy, f"`{key}` {kind}, support long")
