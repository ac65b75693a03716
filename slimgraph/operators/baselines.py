"""Miners to compare with: exhaustive, compression beam, label summary, ball merging, random maximal patterns."""

from __future__ import annotations

import heapq
import math
import random
import time
from collections.abc import Callable, Iterator
from dataclasses import replace
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..model.pattern import Pattern, canonical_order, contains, is_long_skinny, orbits, text_code
from ..plans.request import MiningRequest, Support
from ..plans.runtime import Metrics, materialise
from .grow import MiningResult, parse_code
from .paths import edge_paths
from .support import measure

_GROWN = "code string, n_v int, n_e int, pedges array<struct<a: int, b: int>>, orbits array<int>"
_COLUMNS = ["code", "n_v", "n_e", "pedges", "orbits"]


def _facts(p: Pattern, images: bool) -> dict:
    return {"code": text_code(p), "n_v": p.n, "n_e": len(p.edges), "pedges": [{"a": a, "b": b} for a, b, _ in p.edges], "orbits": orbits(p) if images else []}


def _start(images: bool):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = [{"lcodes": list(x), **_facts(Pattern.path([str(y) for y in x]), images)} for x in batch["lcodes"]]
            yield pd.DataFrame(rows, columns=["lcodes", *_COLUMNS])

    return run


def _more(images: bool):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for r in batch.itertuples(index=False):
                old = parse_code(r.code)
                new = old.with_leaf(r.a, str(r.label), r.elabel or "") if r.b < 0 else old.with_edge(r.a, r.b, r.elabel or "")
                order = canonical_order(new)
                rows.append({"old": r.code, "a": r.a, "b": r.b, "label": r.label, "elabel": r.elabel, "perm": order, **_facts(new.renamed(order), images)})
            yield pd.DataFrame(rows, columns=["old", "a", "b", "label", "elabel", "perm", *_COLUMNS])

    return run


def _subkey() -> F.Column:
    return F.array_sort(F.transform("pedges", lambda e: F.struct(F.least(F.col("vmap")[e["a"]], F.col("vmap")[e["b"]]).alias("u"), F.greatest(F.col("vmap")[e["a"]], F.col("vmap")[e["b"]]).alias("v"))))


class Enumerator:
    """Growth by any edge at any vertex, one pattern per isomorphism class; the state that several baselines share."""

    def __init__(self, graph: LabeledGraph, sigma: int, support: Support, prune: bool = True):
        self.graph, self.sigma, self.support, self.prune = graph, sigma, support, prune
        self.images = support is Support.MIN_IMAGE
        self.arcs = materialise(graph.arcs().withColumn("elabel", F.coalesce("elabel", F.lit(""))), "arcs")

    def edges(self) -> tuple[DataFrame, DataFrame]:
        paths = edge_paths(self.graph)
        kind = paths.schema["lcodes"].dataType.simpleString()
        made = materialise(paths.select("lcodes").distinct().mapInPandas(_start(self.images), f"lcodes {kind}, {_GROWN}"), "edges")
        e = paths.join(made.select("lcodes", "code", "pedges"), "lcodes").select("code", "gid", F.col("vids").alias("vmap"), "pedges")
        return self._frequent(made.drop("lcodes"), e.select("code", "gid", "vmap", _subkey().alias("subkey")))

    def _frequent(self, patterns: DataFrame, embeddings: DataFrame) -> tuple[DataFrame, DataFrame]:
        embeddings = materialise(embeddings, "all-embeddings")
        support = measure(embeddings, patterns, self.support)
        if self.prune:
            support = support.where(F.col("support") >= self.sigma)
        patterns = materialise(patterns.dropDuplicates(["code"]).join(support, "code"), "all-patterns")
        return patterns, embeddings.join(patterns.select("code"), "code", "left_semi")

    def grow(self, patterns: DataFrame, embeddings: DataFrame, pick: Callable[[DataFrame, DataFrame], DataFrame] | None = None) -> tuple[DataFrame, DataFrame]:
        """All patterns with one edge more than the given ones; with `pick` those only whose ways it returns, of all that it is given with the rows that embed() needs."""
        spot = embeddings.join(F.broadcast(patterns.select("code", "pedges")), "code").select("code", "gid", "vmap", "pedges", F.posexplode("vmap").alias("a", "src"))
        met = spot.join(self.arcs.select("gid", "src", "dst", F.col("dlabel").alias("label"), "elabel"), ["gid", "src"])
        met = met.withColumn("b", (F.array_position("vmap", F.col("dst")) - 1).cast("int"))
        rows = met.where((F.col("b") < 0) | ((F.col("a") < F.col("b")) & ~F.array_contains("pedges", F.struct("a", "b")))).drop("pedges", "src")
        found = rows.select("code", "a", "b", "label", "elabel").distinct()
        label = found.schema["label"].dataType.simpleString()
        made = materialise(found.mapInPandas(_more(self.images), f"old string, a int, b int, label {label}, elabel string, perm array<int>, {_GROWN}"), "all-extended")
        return self.embed(rows, pick(rows, made) if pick else made)

    def embed(self, rows: DataFrame, made: DataFrame) -> tuple[DataFrame, DataFrame]:
        """The frequent ones of the patterns that the ways in `made` make, and their embeddings."""
        ways = made.select(F.col("old").alias("code"), "a", "b", "label", "elabel", "perm", F.col("code").alias("code2"), "pedges")
        grown = rows.join(F.broadcast(ways), ["code", "a", "b", "label", "elabel"])
        full = F.when(F.col("b") < 0, F.concat("vmap", F.array("dst"))).otherwise(F.col("vmap"))
        grown = grown.select(F.col("code2").alias("code"), "gid", full.alias("full"), "perm", "pedges").select("code", "gid", "pedges", F.transform("perm", lambda i: F.col("full")[i]).alias("vmap"))
        grown = grown.select("code", "gid", "vmap", _subkey().alias("subkey")).dropDuplicates(["code", "gid", "subkey"])
        return self._frequent(made.select(*_COLUMNS), grown)


def mine_complete(graph: LabeledGraph, sigma: int, max_edges: int | None = None, support: Support = Support.TRANSACTIONS, seconds: float | None = None, prune: bool | None = None) -> MiningResult:
    """The complete frequent set, by exhaustive growth; cut by max_edges or a time budget, as the result then says."""
    metrics, began = Metrics(), time.monotonic()
    engine = Enumerator(graph, sigma, support, support.anti_monotone if prune is None else prune)
    patterns, embeddings = engine.edges()
    all_p, all_e, reasons, size = [patterns], [embeddings], [], 1
    while not patterns.isEmpty():
        if max_edges is not None and size >= max_edges:
            reasons.append("max_edges")
            break
        if seconds is not None and time.monotonic() - began > seconds:
            reasons.append("seconds")
            break
        with metrics.timed("exhaustive", size) as counts:
            patterns, embeddings = engine.grow(patterns, embeddings)
            counts["kept"] = patterns.count()
        all_p.append(patterns)
        all_e.append(embeddings)
        size += 1
    p, e = all_p[0], all_e[0]
    for x in all_p[1:]:
        p = p.unionByName(x)
    for x in all_e[1:]:
        e = e.unionByName(x)
    return MiningResult(p.where(F.col("support") >= sigma).select("code", "n_v", "n_e", "support"), e, metrics, not reasons, reasons)


def enumerate_then_filter(graph: LabeledGraph, request: MiningRequest, max_edges: int | None = None, constraint=None) -> MiningResult:
    """Exhaustive growth, then the constraint: what direct mining is measured against, and its oracle."""
    found = mine_complete(graph, request.sigma, max_edges or request.limits.max_edges, request.support, request.limits.seconds)
    lengths = [request.length] if request.length is not None else list(range(request.l_min, (request.l_max or 64) + 1))

    def run(batches):
        for batch in batches:
            keep = []
            for code in batch["code"]:
                p = parse_code(code)
                keep.append(constraint.holds(p) if constraint else any(is_long_skinny(p, n, request.delta) for n in lengths))
            yield batch[pd.Series(keep, index=batch.index, dtype=bool)]

    return replace(found, patterns=materialise(found.patterns.mapInPandas(run, found.patterns.schema), "filtered"))


def description_bits(n_v, n_e, labels: int) -> Column:
    """Bits of a graph: a label for each vertex, two ends for each edge, a row pointer for each vertex."""
    v, e = (x if isinstance(x, Column) else F.lit(x) for x in (n_v, n_e))
    log = lambda x: F.log2(F.greatest(F.lit(2), x))
    return v * math.log2(max(2, labels)) + 2 * e * log(v) + v * log(e + 1)


def mine_by_compression(graph: LabeledGraph, beam: int = 4, limit: int = 20, max_best: int = 3, max_edges: int = 8) -> DataFrame:
    """(code, n_v, n_e, copies, value): patterns whose contraction shortens the graph's description most.

    A beam of the best patterns grows edge by edge; value = bits(G) / (bits(P) + bits(G with disjoint copies contracted))."""
    s = graph.stats().head()
    whole = description_bits(s["n_vertices"], s["n_edges"], s["n_labels"])
    engine = Enumerator(graph, 2, Support.DISJOINT_GREEDY, prune=True)
    patterns, embeddings = engine.edges()
    best, expanded = None, 0
    while not patterns.isEmpty() and expanded < limit:
        left_v = F.lit(s["n_vertices"]) - F.col("support") * (F.col("n_v") - 1)
        left_e = F.greatest(F.lit(0), F.lit(s["n_edges"]) - F.col("support") * F.col("n_e"))
        bits = description_bits(F.col("n_v"), F.col("n_e"), s["n_labels"]) + description_bits(left_v, left_e, s["n_labels"] + 1)
        scored = patterns.withColumn("value", F.round(whole / bits, 6))
        top = materialise(scored.orderBy(F.desc("value"), "code").limit(beam), "beam")
        chosen = top.select("code", "n_v", "n_e", F.col("support").alias("copies"), "value")
        best = chosen if best is None else best.unionByName(chosen)
        expanded += beam
        # What the last beam would grow to is not looked at.
        if expanded >= limit or top.agg(F.max("n_e")).head()[0] >= max_edges:
            break
        patterns, embeddings = engine.grow(top.drop("value"), embeddings.join(top.select("code"), "code", "left_semi"))
    return best.dropDuplicates(["code"]).orderBy(F.desc("value"), "code").limit(max_best) if best is not None else patterns.select("code", "n_v", "n_e", F.col("support").alias("copies"), F.lit(0.0).alias("value"))


def label_summary(graph: LabeledGraph) -> DataFrame:
    """(la, lb, weight): edges between labels; the weight bounds the support of any pattern with such an edge."""
    a = graph.arcs().where("src < dst")
    return a.select(F.least("slabel", "dlabel").alias("la"), F.greatest("slabel", "dlabel").alias("lb")).groupBy("la", "lb").agg(F.count("*").alias("weight"))


def mine_by_summary(graph: LabeledGraph, sigma: int, max_vertices: int = 3) -> tuple[DataFrame, DataFrame]:
    """(candidates, patterns): trees on the summary whose edges all have weight sigma or more, and those that verification finds frequent.

    Same-label vertices are one node of the summary, so candidates are many when frequencies are low; small patterns come out."""
    spark = graph.vertices.sparkSession
    pairs = materialise(label_summary(graph).where(F.col("weight") >= sigma), "summary")
    front = {text_code(p.renamed(canonical_order(p))): p for p in (Pattern.path([str(r["la"]), str(r["lb"])]) for r in pairs.toLocalIterator())}
    near: dict[str, set[str]] = {}
    for r in pairs.toLocalIterator():
        near.setdefault(str(r["la"]), set()).add(str(r["lb"]))
        near.setdefault(str(r["lb"]), set()).add(str(r["la"]))
    every = dict(front)
    for _ in range(max_vertices - 2):
        grown = {}
        for p in front.values():
            for at in range(p.n):
                for x in near[p.vlabels[at]]:
                    q = p.with_leaf(at, x)
                    grown.setdefault(text_code(q.renamed(canonical_order(q))), q)
        every |= grown
        front = grown
    candidates = spark.createDataFrame([(c, p.n, len(p.edges)) for c, p in every.items()], "code string, n_v int, n_e int")
    exact = mine_complete(graph, sigma, max_vertices - 1, Support.EMBEDDINGS, prune=False).patterns
    return candidates, candidates.join(exact.select("code", "support"), "code")


def find_embeddings(graph: LabeledGraph, p: Pattern) -> DataFrame:
    """(gid, vmap): every sub-graph isomorphic to p, once, by a join for each edge, rarest labels first."""
    arcs = materialise(graph.arcs(), "arcs")
    counts = {(r["slabel"], r["dlabel"]): r["count"] for r in arcs.groupBy("slabel", "dlabel").count().collect()} if p.n > 1 else {}
    weight = lambda e: counts.get((p.vlabels[e[0]], p.vlabels[e[1]]), 0)
    todo = sorted(p.edges, key=weight)
    done, out = [], None
    while todo:
        e = next((x for x in todo if not done or x[0] in done or x[1] in done), None)
        todo.remove(e)
        a, b, el = e
        hop = arcs.where((F.col("slabel") == p.vlabels[a]) & (F.col("dlabel") == p.vlabels[b]))
        hop = hop.where(F.col("elabel") == el) if el else hop
        hop = hop.select("gid", F.col("src").alias(f"v{a}"), F.col("dst").alias(f"v{b}"))
        if out is None:
            out = hop
        else:
            out = out.join(hop, ["gid", *(f"v{x}" for x in (a, b) if x in done)])
            for x in (a, b):
                if x not in done:
                    for y in done:
                        out = out.where(F.col(f"v{x}") != F.col(f"v{y}"))
        done += [x for x in (a, b) if x not in done]
    vmap = F.array(*(f"v{i}" for i in range(p.n)))
    ends = F.array_sort(F.array(*(F.struct(F.least(f"v{a}", f"v{b}").alias("u"), F.greatest(f"v{a}", f"v{b}").alias("v")) for a, b, _ in p.edges)))
    return out.select("gid", vmap.alias("vmap"), ends.alias("subkey")).groupBy("gid", "subkey").agg(F.min("vmap").alias("vmap")).select("gid", "vmap")


def mine_by_balls(graph: LabeledGraph, k: int = 5, diameter_cap: int = 4, n_seeds: int = 200, sigma: int = 2, seed: int = 1, support: Support = Support.MIN_IMAGE, max_edges: int = 60) -> DataFrame:
    """(code, n_v, n_e, support): the k largest patterns that grow from random seed vertices, none with a longer diameter than the cap.

    A seed's 1-ball is its star of frequent edges. A ball is grown by the balls of its boundary, that is by all frequent
    edges at its vertices, while the diameter stays within the cap; balls that reach the same pattern are merged. Large
    compact patterns come out; long thin ones do not fit under the cap.

    No frequent ball is left out that could be, or grow into, one of the k: balls wait in the order of the best that can come of
    them, and those that wait are given up only when the k-th result is better than that."""
    engine = Enumerator(graph, sigma, support)
    patterns, embeddings = engine.edges()
    ends = graph.vertices.orderBy(F.xxhash64("gid", "vid", F.lit(seed))).limit(n_seeds).select("gid", F.col("vid").alias("seed"))
    touched = embeddings.select("code", "gid", F.explode("vmap").alias("seed")).join(F.broadcast(ends), ["gid", "seed"], "left_semi").select("code").distinct()
    labels = [str(r["slabel"]) for r in engine.arcs.select("slabel").distinct().toLocalIterator()]
    search = _Balls(engine, k, diameter_cap, max_edges, min(labels, default=""), any(c < " " for x in labels for c in x))
    search.keep(materialise(patterns.join(touched, "code", "left_semi"), "balls"), embeddings)
    while search.step():
        pass
    best = [(code, *search.found[code]) for *_, code in search.top()]
    return graph.vertices.sparkSession.createDataFrame(best, "code string, n_v int, n_e int, support long")


#: Balls that are grown at once for each result wanted, and embeddings of them beside the best ball's; twice as many whenever growth goes back to smaller balls.
BALLS_AT_ONCE, AT_ONCE = 20, 20_000


class _Balls:
    """Growth of the most promising balls first. A ball is what it is (found), a way to it that was not taken yet (untried), and what grows of it (waiting)."""

    def __init__(self, engine: Enumerator, k: int, cap: int, max_edges: int, least: str, odd: bool):
        self.engine, self.k, self.cap, self.max_edges, self.least, self.odd = engine, k, cap, max_edges, least, odd
        self.found: dict[str, tuple[int, int, int]] = {}
        # By code: the best that can come of it, embeddings (of what it grows from), its table or source, edges.
        self.waiting: dict[str, tuple[tuple, int, int, int]] = {}
        self.untried: dict[str, tuple[tuple, int, int, int]] = {}
        self.seen: set[str] = set()
        self.tables: list[tuple[DataFrame, DataFrame]] = []
        self.sources: list[tuple[DataFrame, DataFrame]] = []
        self.at_once, self.balls, self.level = AT_ONCE, BALLS_AT_ONCE * k, 0

    def best_of(self, code: str, n_v: int, n_e: int) -> tuple:
        """At least as good, in the order of the results, as all that can come of a ball.

        A code begins with the labels in their order; each edge more adds one vertex at most, with the least label at best."""
        more = self.max_edges - n_e
        if not more:
            return -n_v, -n_e, code
        names = sorted([*code.partition("|")[0].split(" "), *[self.least] * more]) if not self.odd else []
        return -n_v - more, -self.max_edges, " ".join(names)

    def top(self) -> list[tuple]:
        return heapq.nsmallest(self.k, ((-n_v, -n_e, code) for code, (n_v, n_e, _) in self.found.items()))

    def keep(self, patterns: DataFrame, embeddings: DataFrame) -> None:
        """New balls that are frequent; those that may be grown wait."""
        held = {r["code"]: r["count"] for r in embeddings.groupBy("code").count().toLocalIterator()}
        for r in patterns.select("code", "n_v", "n_e", "support").toLocalIterator():
            self.seen.add(r["code"])
            self.found[r["code"]] = (r["n_v"], r["n_e"], r["support"])
            if r["n_e"] < self.max_edges:
                self.waiting[r["code"]] = (self.best_of(r["code"], r["n_v"], r["n_e"]), held[r["code"]], len(self.tables), r["n_e"])
        self.tables.append((patterns, embeddings))

    def _some(self, items: dict) -> list[str]:
        """The best items; more while they have few embeddings, and as many as results are wanted of those that grow no more."""
        order, out, total = sorted(items, key=lambda c: (items[c][0], -items[c][3], c)), [], 0
        least = self.k if items[order[0]][3] == self.max_edges else 1
        for code in order:
            total += items[code][1]
            if len(out) >= least and (total > self.at_once or len(out) >= self.balls):
                break
            out.append(code)
        return out

    def step(self) -> bool:
        """Grow the best balls, or try the best ways; False if nothing that is left can be better than the k-th."""
        last = self.top()[-1] if len(self.found) >= self.k else None
        for items in (self.waiting, self.untried):
            for code in [c for c, x in items.items() if last is not None and x[0] > last]:
                del items[code]
        if not self.waiting and not self.untried:
            return False
        first = lambda items: min((x[0] for x in items.values()), default=(math.inf,))
        if first(self.untried) <= first(self.waiting):
            # Ways from one source are tried together.
            at = self.untried[min(self.untried, key=lambda c: (self.untried[c][0], -self.untried[c][3], c))][2]
            rows, made = self.sources[at]
            codes = self._some({c: x for c, x in self.untried.items() if x[2] == at})
            self._go(self.untried[codes[0]][3])
            self.keep(*self.engine.embed(rows, self._taken(made, codes)))
        else:
            codes = self._some(self.waiting)
            self._go(self.waiting[codes[0]][3] + 1)
            parts = [(p.where(F.col("code").isin(own)), e.where(F.col("code").isin(own))) for t, (p, e) in enumerate(self.tables) if (own := [c for c in codes if self.waiting[c][2] == t])]
            for code in codes:
                del self.waiting[code]
            some, own = reduce(lambda x, y: (x[0].unionByName(y[0]), x[1].unionByName(y[1])), parts)
            self.keep(*self.engine.grow(some, own, self._pick(own)))
        return True

    def _go(self, level: int) -> None:
        if level <= self.level:
            self.at_once, self.balls = 2 * self.at_once, 2 * self.balls
        self.level = level

    def _taken(self, made: DataFrame, codes: list[str]) -> DataFrame:
        for code in codes:
            del self.untried[code]
        return made.where(F.col("code").isin(codes))

    def _pick(self, embeddings: DataFrame):
        """Of the ways to new balls within the cap, the most promising are taken at once."""

        def pick(rows: DataFrame, made: DataFrame) -> DataFrame:
            sizes = {r["code"]: r["count"] for r in embeddings.groupBy("code").count().toLocalIterator()}
            fresh = {}
            for r in within_diameter(made, self.cap).select("code", "n_v", "n_e", "old").toLocalIterator():
                if r["code"] not in self.seen:
                    # One smaller ball leads to all embeddings.
                    own = fresh.setdefault(r["code"], (r["old"], r["n_v"], r["n_e"]))
                    if sizes[r["old"]] < sizes[own[0]]:
                        fresh[r["code"]] = (r["old"], r["n_v"], r["n_e"])
            spark = made.sparkSession
            one = materialise(made.join(F.broadcast(spark.createDataFrame([(c, x[0]) for c, x in fresh.items()], "code string, old string")), ["code", "old"], "left_semi"), "ways")
            for code, (old, n_v, n_e) in fresh.items():
                self.seen.add(code)
                self.untried[code] = (self.best_of(code, n_v, n_e), sizes[old], len(self.sources), n_e)
            self.sources.append((rows, one))
            codes = self._some({c: self.untried[c] for c in fresh}) if fresh else []
            return self._taken(one, codes)

        return pick


def within_diameter(patterns: DataFrame, cap: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            yield batch[pd.Series([parse_code(c).diameter <= cap for c in batch["code"]], index=batch.index, dtype=bool)]

    return patterns.mapInPandas(run, patterns.schema)


def similarity(p: Pattern, q: Pattern) -> float:
    """Shared labelled edges over those of the larger."""
    from collections import Counter

    kinds = lambda x: Counter(tuple(sorted((str(x.vlabels[a]), str(x.vlabels[b])))) for a, b, _ in x.edges)
    return sum((kinds(p) & kinds(q)).values()) / max(1, len(p.edges), len(q.edges))


def sample_maximal(graph: LabeledGraph, sigma: int, n_walks: int = 10, alpha: float = 0.5, seed: int = 1, support: Support = Support.TRANSACTIONS, max_edges: int = 40) -> DataFrame:
    """(walk, code, n_v, n_e, support): random maximal patterns, then those that are at most alpha similar to one another.

    All walks take their steps together: each picks one random frequent extension of its pattern by a
    seeded hash, until it has none."""
    spark = graph.vertices.sparkSession
    engine = Enumerator(graph, sigma, support)
    patterns, embeddings = engine.edges()
    codes = [r["code"] for r in patterns.select("code").orderBy("code").toLocalIterator()]
    facts = {r["code"]: (r["n_v"], r["n_e"], r["support"]) for r in patterns.select("code", "n_v", "n_e", "support").toLocalIterator()}
    r = random.Random(seed)
    at = {w: r.choice(codes) for w in range(n_walks)} if codes else {}
    live, done = dict(at), {}
    for _ in range(max_edges):
        if not live:
            break
        chosen = spark.createDataFrame([(c,) for c in set(live.values())], "code string")
        here = patterns.join(F.broadcast(chosen), "code", "left_semi")
        patterns, embeddings = engine.grow(here, embeddings.join(F.broadcast(chosen), "code", "left_semi"))
        nxt = {x["code"]: (x["n_v"], x["n_e"], x["support"]) for x in patterns.select("code", "n_v", "n_e", "support").toLocalIterator()}
        facts |= nxt
        big = sorted(nxt)
        parsed = {c: parse_code(c) for c in big}
        for w, code in list(live.items()):
            options = [c for c in big if contains(parsed[c], parse_code(code))]
            if options:
                live[w] = options[random.Random(f"{seed}|{w}|{code}").randrange(len(options))]
            else:
                done[w] = live.pop(w)
    done |= live
    kept: list[tuple] = []
    for w in sorted(done):
        p = parse_code(done[w])
        if all(similarity(p, parse_code(c)) <= alpha for _, c, *_ in kept):
            kept.append((w, done[w], *facts[done[w]]))
    return spark.createDataFrame(kept, "walk int, code string, n_v int, n_e int, support long")
