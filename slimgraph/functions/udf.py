"""Pattern functions for SQL: Arrow-batched, for pattern tables only."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..model import pattern as P
from ..operators.grow import parse_code


@pandas_udf("string")
def canonical_code(code: pd.Series) -> pd.Series:
    return code.map(lambda c: P.pattern_code(parse_code(c)), na_action="ignore")


@pandas_udf("int")
def diameter(code: pd.Series) -> pd.Series:
    return code.map(lambda c: parse_code(c).diameter, na_action="ignore").astype("Int32")


@pandas_udf("boolean")
def is_pattern(code: pd.Series, length: pd.Series, delta: pd.Series) -> pd.Series:
    return pd.Series([P.is_long_skinny(parse_code(c), int(n), int(d)) for c, n, d in zip(code, length, delta, strict=True)])


@pandas_udf("array<int>")
def levels(code: pd.Series) -> pd.Series:
    """Distance of every vertex to the pattern's canonical diameter."""
    return pd.Series([P.vertex_levels(p, P.canonical_diameter(p)) for p in map(parse_code, code)])


@pandas_udf("boolean")
def contains(big: pd.Series, small: pd.Series) -> pd.Series:
    return pd.Series([P.contains(parse_code(a), parse_code(b)) for a, b in zip(big, small, strict=True)])


@pandas_udf("long")
def min_image(vmaps: pd.Series) -> int:
    """Grouped: smallest number of distinct images over positions; a cross-check of the join-based measure for patterns without symmetry."""
    return int(min(len(set(x)) for x in zip(*vmaps, strict=True))) if len(vmaps) else 0


@udtf(returnType="code: string")
class OneEdgeDeletions:
    """Every connected pattern with one edge less."""

    def eval(self, code: str) -> Iterator[tuple[str]]:
        for c in sorted({P.pattern_code(q) for q in parse_code(code).deletions()}):
            yield (c,)


@udtf(returnType="vids: string")
class AllPaths:
    """All simple paths of a pattern with so many edges, one direction each."""

    def eval(self, code: str, length: int) -> Iterator[tuple[str]]:
        p = parse_code(code)
        todo = [(v,) for v in range(p.n)]
        for _ in range(length):
            todo = [(*t, w) for t in todo for w, _ in p.adjacency[t[-1]] if w not in t]
        for t in todo:
            if t <= t[::-1]:
                yield (" ".join(map(str, t)),)


def register_functions(spark: SparkSession) -> None:
    """slim_* names for SQL."""
    for name, f in {"slim_canonical_code": canonical_code, "slim_diameter": diameter, "slim_is_pattern": is_pattern, "slim_levels": levels, "slim_contains": contains, "slim_min_image": min_image}.items():
        spark.udf.register(name, f)
    spark.udtf.register("slim_one_edge_deletions", OneEdgeDeletions)
    spark.udtf.register("slim_all_paths", AllPaths)


def register_views(backbones, patterns, embeddings) -> None:
    """slim_backbones, slim_patterns and slim_embeddings as temporary views."""
    backbones.createOrReplaceTempView("slim_backbones")
    patterns.createOrReplaceTempView("slim_patterns")
    embeddings.createOrReplaceTempView("slim_embeddings")
