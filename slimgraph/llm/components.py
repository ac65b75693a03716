"""Connected components of an edge table by repeated hooking and contraction, DataFrame operations only."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

#: At most so many edges are finished by one task, whatever the number of partitions.
ONE_TASK = 500_000


def smallest_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ends of the edges (a, b), distinct and sorted, and for each the smallest node it reaches."""
    node, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    i, j, up = place[: len(a)], place[len(a) :], np.arange(len(node))
    while True:
        low, high = np.minimum(up[i], up[j]), np.maximum(up[i], up[j])
        if (low == high).all():
            return node, node[up]
        np.minimum.at(up, high, low)
        while (up[up] != up).any():
            up = up[up]


def _in_one_task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    parts = [(x["a"].to_numpy(), x["b"].to_numpy()) for x in batches]
    if parts:
        node, up = smallest_reachable(*map(np.concatenate, zip(*parts, strict=True)))
        yield pd.DataFrame({"node": node, "up": up})


def _renamed(label: DataFrame | None, hook: DataFrame, tag: str) -> DataFrame:
    """The labels (node, component) after components have moved up as hook (node, up) says."""
    if label is None:
        return hook.select("node", F.col("up").alias("component"))
    step = hook.select(F.col("node").alias("component"), "up")
    return written(label.join(step, "component", "left").select("node", F.coalesce("up", "component").alias("component")), tag)


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", tag: str = "cc", one_task: int = 0) -> DataFrame:
    """(node, component) for every node that has an edge; component is the smallest node reachable.

    Each round every node hooks to its smallest neighbour if that is smaller, the hooks are
    shortcut once, and the edges are rewritten between the hooked nodes; loops and repeats go.
    Rounds stop when no edge is left, so their number is logarithmic in the longest chain.
    A node with many neighbours meets only partial minima, never its whole neighbour list.
    With `one_task`, rounds end as soon as no more than so many edges are left: one task finishes these in arrays. That
    needs ids of type long, and changes no component.
    Null ends and loops are ignored; node ids may be of any ordered type."""
    live = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a is not null and b is not null and a <> b")
    live = written(live.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), f"{tag}-edges")
    label = None
    while not live.isEmpty():
        if one_task and live.count() <= one_task:
            hook = written(live.coalesce(1).mapInPandas(_in_one_task, "node long, up long"), f"{tag}-rest")
            return _renamed(label, hook, f"{tag}-label")
        both = live.union(live.select("b", "a"))
        hook = both.groupBy("a").agg(F.min("b").alias("near")).select(F.col("a").alias("node"), F.least("a", "near").alias("up"))
        hook = written(hook, f"{tag}-hook")
        above = hook.select(F.col("node").alias("up"), F.col("up").alias("top"))
        hook = written(hook.join(above, "up", "left").select("node", F.coalesce("top", "up").alias("up")), f"{tag}-jump")
        label = _renamed(label, hook, f"{tag}-label")
        left, right = hook.select(F.col("node").alias("a"), F.col("up").alias("x")), hook.select(F.col("node").alias("b"), F.col("up").alias("y"))
        moved = live.join(left, "a").join(right, "b").where("x <> y")
        live = written(moved.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), f"{tag}-edges")
    if label is None:
        return live.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return label
