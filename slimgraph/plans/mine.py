"""The two-stage miner: backbones first, then growth."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..model.graph import LabeledGraph
from ..operators.colocated import choose, folds, grow_colocated
from ..operators.grow import MiningResult, grow
from ..operators.paths import PathTables, lengths_of, with_support
from .request import MiningRequest
from .runtime import Metrics


def one_length(graph: LabeledGraph, backbones: DataFrame, request: MiningRequest, length: int, metrics: Metrics) -> MiningResult:
    from dataclasses import replace

    exact = replace(request, length=length, l_min=None, l_max=None, longest=False)
    width = request.delta if request.delta is not None else length
    if request.engine == "auto" and folds(exact) and width <= 6:
        found = grow_colocated(graph, backbones, exact, metrics, auto=True)
        return found if found is not None else grow(graph, backbones, exact, metrics)
    engine = choose(backbones, exact) if request.engine == "auto" else request.engine
    return (grow_colocated if engine == "colocated" else grow)(graph, backbones, exact, metrics)


def mine(graph: LabeledGraph, request: MiningRequest, tables: PathTables | None = None) -> MiningResult:
    """Every pattern of the lengths asked for: mine_backbones, then grow for each length, results side by side.

    Lengths share the tables of powers of two; requests that differ in length or width only may share them, too. Intermediate tables are not pruned where the support is not
    anti-monotone, unless the published rule is asked for."""
    metrics = Metrics()
    tables = tables or PathTables(graph, request.sigma, request.support, request.prunes, metrics)
    out: MiningResult | None = None
    for n in lengths_of(tables, request):
        paths = tables.of(n)
        if request.prunes:
            paths = with_support(paths, request.support, request.sigma)
        found = one_length(graph, paths.select("lcodes", "gid", "vids"), request, n, metrics)
        out = found if out is None else MiningResult(
            out.patterns.unionByName(found.patterns), out.embeddings.unionByName(found.embeddings), metrics, out.complete and found.complete, out.reasons + found.reasons
        )
    if out is None:
        empty = tables.power(1).limit(0).select("lcodes", "gid", "vids")
        out = one_length(graph, empty, request, 1, metrics)
    return out
