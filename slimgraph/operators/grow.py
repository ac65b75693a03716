"""Growth of backbones into long, skinny patterns, one edge and one level at a time.

Embeddings are extended by joins; the pattern kernel sees each distinct (pattern, extension) once.
A growing pattern is anchored: its code keeps the backbone it was grown from at positions
0..length, so levels have one meaning. Results are named by the code without anchor."""

from __future__ import annotations

import json
import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..model.pattern import GrowthState, Pattern, orbits, pattern_code, text_code
from ..plans.request import Limits, MiningRequest, Support
from ..plans.runtime import Metrics, materialise
from .support import measure

#: Descriptors and patterns are small; more rows than this are joined by shuffle.
BROADCAST_PATTERNS = 200_000


@dataclass
class MiningResult:
    """patterns: (code, l, n_v, n_e, support, backbone, pattern); embeddings: (code, gid, subkey, vmap). complete is False if a limit was met."""

    patterns: DataFrame
    embeddings: DataFrame
    metrics: Metrics
    complete: bool = True
    reasons: list[str] = field(default_factory=list)


def dump(state: GrowthState) -> str:
    p = state.pattern
    return json.dumps([list(p.vlabels), [list(e) for e in p.edges], state.length, state.levels, state.hd, state.td])


def load(text: str) -> GrowthState:
    labels, edges, length, levels, hd, td = json.loads(text)
    return GrowthState(Pattern.of(labels, edges), length, levels, hd, td)


_STATE = "code string, state string, n_v int, n_e int, level array<int>, pedges array<struct<a: int, b: int>>, orbits array<int>, plain string, ok boolean"


def _row(state: GrowthState, ok: bool, images: bool) -> dict:
    p = state.pattern
    return {
        "code": text_code(p), "state": dump(state), "n_v": p.n, "n_e": len(p.edges), "level": list(state.levels), "pedges": [{"a": a, "b": b} for a, b, _ in p.edges],
        "orbits": orbits(p) if images else [], "plain": pattern_code(p), "ok": ok,
    }


def _seeds(images: bool):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for labels in batch["lcodes"]:
                state = GrowthState.backbone([x if isinstance(x, str) else int(x) for x in labels])
                rows.append({"lcodes": list(labels), **_row(state, state.is_target(), images)})
            yield pd.DataFrame(rows, columns=["lcodes", *_STATE_COLUMNS])

    return run


_STATE_COLUMNS = ["code", "state", "n_v", "n_e", "level", "pedges", "orbits", "plain", "ok"]


def _extend(request: MiningRequest, level: int):
    """Descriptors -> the patterns they make, in canonical order, or nothing where a constraint forbids them."""
    images = request.support is Support.MIN_IMAGE

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for r in batch.itertuples(index=False):
                old = load(r.state)
                forward = r.b < 0
                label = r.label if isinstance(r.label, str) else int(r.label)
                new = old.forward(r.a, label, r.elabel or "") if forward else old.closing(r.a, r.b, r.elabel or "")
                edge = (old.pattern.n, r.a) if forward else (r.a, r.b)
                if new.hd[new.length] != new.length:
                    continue  # permanent: distances never grow again
                if request.mode in ("published", "tree") and not new.passes_published(edge, forward):
                    continue
                state, order = new.canonical()
                ok = True if request.mode == "published" else state.is_target()
                rows.append({"old": r.code, "a": r.a, "b": r.b, "label": r.label, "elabel": r.elabel, "perm": order, **_row(state, ok, images)})
            yield pd.DataFrame(rows, columns=["old", "a", "b", "label", "elabel", "perm", *_STATE_COLUMNS])

    return run


def _small(df: DataFrame, n: int) -> DataFrame:
    return F.broadcast(df) if n <= BROADCAST_PATTERNS else df


def _subkey(vmap: str, pedges: str) -> F.Column:
    ends = F.transform(pedges, lambda e: F.struct(F.least(F.col(vmap)[e["a"]], F.col(vmap)[e["b"]]).alias("u"), F.greatest(F.col(vmap)[e["a"]], F.col(vmap)[e["b"]]).alias("v")))
    return F.array_sort(ends)


def _anchor(length: int) -> F.Column:
    """The backbone's vertices, whichever way they are read."""
    own = F.slice("vmap", 1, length + 1)
    return F.least(own, F.reverse(own))


def seeds(backbones: DataFrame, request: MiningRequest) -> tuple[DataFrame, DataFrame]:
    """backbones: (lcodes, gid, vids). Patterns and embeddings of level 0."""
    images = request.support is Support.MIN_IMAGE
    kind = backbones.schema["lcodes"].dataType.simpleString()
    made = materialise(backbones.select("lcodes").distinct().mapInPandas(_seeds(images), f"lcodes {kind}, {_STATE}"), "seeds")
    embeddings = backbones.join(_small(made.select("lcodes", "code", "pedges"), made.count()), "lcodes")
    embeddings = embeddings.select("code", "gid", F.col("vids").alias("vmap"), _subkey("vids", "pedges").alias("subkey"))
    return made.drop("lcodes"), materialise(embeddings, "seed-embeddings")


def candidates(embeddings: DataFrame, patterns: DataFrame, arcs: DataFrame, level: int, closing: bool) -> DataFrame:
    """(code, gid, vmap, a, b, label, elabel, dst): each embedding with each edge that the level allows.

    Forward (b = -1): from a vertex of level - 1 to a new one. Closing: between present vertices of levels
    (level - 1, level) or (level, level) that have no edge yet."""
    own = embeddings.join(_small(patterns.select("code", "level", "pedges"), patterns.count()), "code")
    spot = own.select("code", "gid", "vmap", "level", "pedges", F.posexplode("vmap").alias("a", "src"))
    at = F.get("level", F.col("a"))
    spot = spot.where(at == level) if closing else spot.where(at == level - 1)
    met = spot.join(arcs.select("gid", "src", "dst", F.col("dlabel").alias("label"), "elabel"), ["gid", "src"])
    present = F.array_position("vmap", F.col("dst")) - 1
    if not closing:
        return met.where(~F.array_contains("vmap", F.col("dst"))).select("code", "gid", "vmap", "a", F.lit(-1).alias("b"), "label", "elabel", "dst")
    met = met.withColumn("b", present.cast("int")).where("b >= 0")
    other = F.get("level", F.col("b"))
    met = met.where((other == level - 1) | ((other == level) & (F.col("a") < F.col("b"))))
    pair = F.struct(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return met.where(~F.array_contains("pedges", pair)).select("code", "gid", "vmap", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "label", "elabel", "dst")


def _step(embeddings: DataFrame, patterns: DataFrame, arcs: DataFrame, level: int, closing: bool, request: MiningRequest, counts: dict) -> tuple[DataFrame, DataFrame] | None:
    rows = candidates(embeddings, patterns, arcs, level, closing)
    # An extension seen too seldom may make the same pattern as others do, so only patterns are pruned, not extensions.
    found = rows.select("code", "a", "b", "label", "elabel").distinct()
    found = materialise(found.join(_small(patterns.select("code", "state"), patterns.count()), "code"), "descriptors")
    label = found.schema["label"].dataType.simpleString()
    shape = f"old string, a int, b int, label {label}, elabel string, perm array<int>, {_STATE}"
    made = materialise(found.repartition("code", "a", "label").mapInPandas(_extend(request, level), shape), "extended")
    n = made.count()
    counts["candidates"] = found.count()
    if not n:
        return None
    ways = made.select(F.col("old").alias("code"), "a", "b", "label", "elabel", "perm", F.col("code").alias("code2"), "pedges")
    same = (F.col("c.code") == F.col("w.code")) & (F.col("c.a") == F.col("w.a")) & (F.col("c.b") == F.col("w.b")) & F.col("c.label").eqNullSafe(F.col("w.label")) & F.col("c.elabel").eqNullSafe(F.col("w.elabel"))
    grown = rows.alias("c").join(_small(ways, n).alias("w"), same)
    full = F.when(F.col("c.b") < 0, F.concat("c.vmap", F.array("c.dst"))).otherwise(F.col("c.vmap"))
    grown = grown.select(F.col("w.code2").alias("code"), "c.gid", full.alias("full"), "w.perm", "w.pedges")
    grown = grown.select("code", "gid", F.transform("perm", lambda i: F.col("full")[i]).alias("vmap"), "pedges")
    grown = grown.select("code", "gid", "vmap", _subkey("vmap", "pedges").alias("subkey"), _anchor(request.length).alias("anchor"))
    grown = materialise(grown.dropDuplicates(["code", "gid", "subkey", "anchor"]).drop("anchor"), "grown")
    patterns2 = made.select(*_STATE_COLUMNS).dropDuplicates(["code"])
    if request.prunes:
        good = measure(grown, patterns2, request.support).where(F.col("support") >= request.sigma).select("code")
        good = materialise(good, "good")
        patterns2, grown = patterns2.join(good, "code", "left_semi"), grown.join(good, "code", "left_semi")
    return materialise(patterns2, "patterns"), materialise(grown, "embeddings")


def grow(graph: LabeledGraph, backbones: DataFrame, request: MiningRequest, metrics: Metrics | None = None) -> MiningResult:
    """All patterns whose canonical diameter is one of the given backbones, within delta of it.

    backbones: (lcodes, gid, vids) of one length. published: the published rules, tested after every edge. complete:
    only what can never be repaired is pruned (a shortened backbone, and support where that is anti-monotone);
    the exact test comes last. tree: no closing edges; there both agree.

    Rounds go on until no pattern is left at any level up to delta; an unset delta ends with the first empty level."""
    metrics = metrics or Metrics()
    began, limits = time.monotonic(), request.limits
    patterns, embeddings = seeds(backbones, request)
    arcs = materialise(graph.arcs(), "arcs")
    every_p, every_e, reasons, rounds = [patterns], [embeddings], [], 0
    frontier = (patterns, embeddings)
    level, most = 1, request.delta if request.delta is not None else request.length
    while level <= most and not reasons:
        level_p, level_e = [], []
        # New vertices first; then edges between present vertices, which cannot bring new vertices.
        for closing in (False, True) if request.mode != "tree" else (False,):
            todo = frontier if not closing else _union_pairs([frontier, *zip(level_p, level_e, strict=True)])
            while todo is not None:
                if limits.max_edges is not None:
                    # Patterns at the limit stay results and are not grown; the others go on, as in the other engine.
                    todo = _under(todo, limits.max_edges)
                    if todo is None:
                        break
                with metrics.timed("growth", rounds) as counts:
                    step = _step(todo[1], todo[0], arcs, level, closing, request, counts)
                    counts["kept"] = step[0].count() if step else 0
                rounds += 1
                if step is None or counts["kept"] == 0:
                    break
                level_p.append(step[0])
                level_e.append(step[1])
                todo = step
                if (why := _met(limits, began, rounds, step)) is not None:
                    reasons.append(why)
                    break
            if reasons:
                break
        every_p += level_p
        every_e += level_e
        if not level_p and request.delta is None:
            break
        frontier = _union_pairs([frontier, *zip(level_p, level_e, strict=True)])
        level += 1
    patterns = _union(every_p).dropDuplicates(["code"])
    embeddings = _union(every_e)
    if limits.max_edges is not None:
        reasons.append("max_edges")
    return finish(patterns, embeddings, request, metrics, reasons)


def _under(todo: tuple[DataFrame, DataFrame], max_edges: int) -> tuple[DataFrame, DataFrame] | None:
    """The patterns of fewer edges, with their embeddings."""
    small = todo[0].where(F.col("n_e") < max_edges)
    n = small.count()
    return (small, todo[1].join(_small(small.select("code"), n), "code", "left_semi")) if n else None


def _met(limits: Limits, began: float, rounds: int, step) -> str | None:
    if limits.seconds is not None and time.monotonic() - began > limits.seconds:
        return "seconds"
    if limits.max_rounds is not None and rounds >= limits.max_rounds:
        return "max_rounds"
    if limits.max_embeddings is not None:
        most = step[1].groupBy("code").count().agg(F.max("count")).head()[0]
        if most > limits.max_embeddings:
            return "max_embeddings"
    return None


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _union_pairs(pairs) -> tuple[DataFrame, DataFrame]:
    return materialise(_union([p for p, _ in pairs]).dropDuplicates(["code"]), "frontier"), _union([e for _, e in pairs])


def finish(patterns: DataFrame, embeddings: DataFrame, request: MiningRequest, metrics: Metrics, reasons: list[str]) -> MiningResult:
    """Exact targets only (but for the published mode), without anchors, with support; then the closed or maximal ones."""
    good = patterns.where("ok")
    n = good.count()
    plain = embeddings.join(_small(good.select("code", "plain"), n), "code").select(F.col("plain").alias("code"), "gid", "subkey", "vmap", F.col("code").alias("anchored"))
    names = good.groupBy(F.col("plain").alias("code")).agg(F.min(F.struct("code", "state", "n_v", "n_e", "orbits")).alias("p"))
    first = names.select("code", F.col("p.code").alias("anchored"), F.col("p.orbits").alias("orbits"))
    plain = materialise(plain, "plain")
    # Positions and orbits belong to one anchored form; the other forms of a pattern are the same sub-graphs.
    own = plain.join(_small(first.select("code", "anchored"), n), ["code", "anchored"], "left_semi")
    support = measure(own if request.support is not Support.EMBEDDINGS else plain, first, request.support).where(F.col("support") >= request.sigma)
    table = names.join(support, "code").select(
        "code", F.lit(request.length).alias("l"), F.col("p.n_v").alias("n_v"), F.col("p.n_e").alias("n_e"), "support",
        F.array_join(F.slice(F.split(F.split_part(F.col("p.code"), F.lit("|"), F.lit(1)), " "), 1, request.length + 1), " ").alias("backbone"), F.col("p.code").alias("pattern"),
    )
    table = materialise(table, "result")
    if request.emit != "all":
        table = closed(table) if request.emit == "closed" else maximal(table)
    kept = plain.join(table.select("code"), "code", "left_semi").dropDuplicates(["code", "gid", "subkey"]).drop("anchored")
    return MiningResult(table, kept, metrics, not reasons, reasons)


def parse_code(text: str) -> Pattern:
    labels, _, edges = text.partition("|")
    out = []
    for e in edges.split():
        ends, _, elabel = e.partition(":")
        a, b = ends.split("-")
        out.append((int(a), int(b), elabel))
    return Pattern.of(labels.split(" "), out)


def _deleted(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        rows = [(pattern_code(q), n) for code, n in zip(batch["code"], batch["support"], strict=True) for q in parse_code(code).deletions()]
        yield pd.DataFrame(rows, columns=["code", "above"]).drop_duplicates()


def smaller(patterns: DataFrame) -> DataFrame:
    """(code, above): every pattern with one edge less, and the larger one's support."""
    return patterns.select("code", "support").mapInPandas(_deleted, "code string, above long")


def closed(patterns: DataFrame) -> DataFrame:
    """Without patterns that have a one-edge-larger result of the same support."""
    same = smaller(patterns).withColumnRenamed("above", "support").distinct()
    return patterns.join(same, ["code", "support"], "left_anti")


def maximal(patterns: DataFrame) -> DataFrame:
    """Without patterns that have any one-edge-larger result."""
    return patterns.join(smaller(patterns).select("code").distinct(), "code", "left_anti")


def duplicates(patterns: DataFrame) -> DataFrame:
    """Codes under more than one backbone; empty, as backbones part the results."""
    return patterns.groupBy("code").agg(F.count_distinct("backbone").alias("n")).where("n > 1")

