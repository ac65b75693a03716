"""Column expressions of path order, orientation and simplicity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def path_key(lcodes: str = "lcodes", vids: str = "vids") -> Column:
    """Total order of paths: length, labels, ids; all positions count, the last one, too."""
    return F.struct(F.size(lcodes), F.col(lcodes), F.col(vids))


def is_oriented(lcodes: str = "lcodes", head: str = "head", tail: str = "tail") -> Column:
    """The direction that is kept: the smaller labels, for palindromes the smaller end id first."""
    turned = F.reverse(lcodes)
    return (F.col(lcodes) < turned) | ((F.col(lcodes) == turned) & (F.col(head) < F.col(tail)))


def orient(paths: DataFrame) -> DataFrame:
    """Paths in any direction turned to the one that is kept."""
    good = is_oriented()
    turn = lambda c: F.when(good, F.col(c)).otherwise(F.reverse(c)).alias(c)
    return paths.select("gid", F.when(good, F.col("head")).otherwise(F.col("tail")).alias("head"), F.when(good, F.col("tail")).otherwise(F.col("head")).alias("tail"), turn("vids"), turn("lcodes"))


def both_ways(paths: DataFrame) -> DataFrame:
    """Every path in both directions."""
    return paths.unionByName(paths.select("gid", F.col("tail").alias("head"), F.col("head").alias("tail"), F.reverse("vids").alias("vids"), F.reverse("lcodes").alias("lcodes")))


def is_palindrome(lcodes: str = "lcodes") -> Column:
    return F.col(lcodes) == F.reverse(lcodes)


def code_text(lcodes: str = "lcodes") -> Column:
    return F.array_join(F.transform(lcodes, lambda x: x.cast("string")), " ")
