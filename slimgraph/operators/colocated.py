"""Growth of each backbone in one task: all its embeddings and their surroundings meet once, and no further exchange is needed.

Backbones part the results, so tasks share nothing. A backbone is grown here only when what belongs to it
fits in a task; see choose(). Where graphs are counted, embeddings with equal surroundings are grown once, for all graphs that hold them."""

from __future__ import annotations

import time
from collections import defaultdict
from functools import reduce
from operator import or_

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..model.pattern import GrowthState, orbits, pattern_code, text_code
from ..plans.request import MiningRequest, Support
from ..plans.runtime import Metrics, materialise

#: Embeddings of one backbone that a task may hold, or kinds of them, and graphs of all kinds.
GROUP_EMBEDDINGS, GROUP_MEMBERS = 50_000, 2_000_000


def surroundings(graph: LabeledGraph, backbones: DataFrame, width: int) -> DataFrame:
    """(lcodes, gid, vids, around): each embedding with all edges among vertices within `width` of it."""
    arcs = materialise(graph.arcs().withColumn("elabel", F.coalesce("elabel", F.lit(""))), "arcs")
    # Embeddings share surroundings; a vertex set is worked out per embedding by rounds of joins.
    own = materialise(backbones.select("lcodes", "gid", "vids").withColumn("eid", F.xxhash64("gid", "vids")), "own")
    seen = own.select("eid", "gid", F.explode("vids").alias("vid")).distinct()
    for _ in range(width):
        hop = seen.join(arcs.select("gid", F.col("src").alias("vid"), "dst"), ["gid", "vid"]).select("eid", "gid", F.col("dst").alias("vid"))
        seen = materialise(seen.unionByName(hop).distinct(), "seen")
    inner = seen.select("eid", "gid", F.col("vid").alias("src")).join(arcs, ["gid", "src"])
    inner = inner.join(seen.select("eid", "gid", F.col("vid").alias("dst")), ["eid", "gid", "dst"])
    around = inner.groupBy("eid", "gid").agg(F.collect_list(F.struct("src", "dst", F.col("dlabel").alias("label"), "elabel")).alias("around"))
    return own.join(around, ["eid", "gid"]).drop("eid")


def folds(request: MiningRequest) -> bool:
    """Whether embeddings with equal surroundings may be grown as one: only graphs are counted."""
    return request.support is Support.TRANSACTIONS and request.limits.max_embeddings is None


def folded(near: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Kinds of embeddings, and the embeddings. near: as surroundings() gives it.

    kinds (kind, lcodes, vids, around, gids): vertices are numbers in the order of their ids; embeddings of one backbone with the
    same numbers and the same edges are one kind. embeddings (lcodes, vids, around, gid, ids): ids[number - 1] is the vertex."""
    ids = F.array_sort(F.array_distinct(F.concat("vids", F.transform("around", lambda x: x["src"]), F.transform("around", lambda x: x["dst"]))))
    at = lambda v: F.array_position("ids", v)
    around = F.array_sort(F.transform("around", lambda x: F.struct(at(x["src"]).alias("src"), at(x["dst"]).alias("dst"), x["label"].alias("label"), x["elabel"].alias("elabel"))))
    # Written first: ids would be worked out anew for every end of every edge.
    near = materialise(near.withColumn("ids", ids), "near")
    members = near.select("lcodes", F.transform("vids", at).alias("vids"), around.alias("around"), "gid", "ids")
    members = materialise(members, "members")
    kinds = members.groupBy("lcodes", "vids", "around").agg(F.collect_set("gid").alias("gids"))
    return materialise(kinds.withColumn("kind", F.monotonically_increasing_id()), "kinds"), members


def unfolded(embeddings: DataFrame, kinds: DataFrame, members: DataFrame) -> DataFrame:
    """(code, gid, subkey, vmap), once for each sub-graph. embeddings: (code, b), where b has a kind as its gid and numbers as vertices."""
    own = members.join(kinds.select("kind", "lcodes", "vids", "around"), ["lcodes", "vids", "around"]).select("kind", "gid", "ids")
    at = lambda v: F.element_at("ids", v.cast("int"))
    ends = lambda e: F.struct(F.least(at(e["u"]), at(e["v"])).alias("u"), F.greatest(at(e["u"]), at(e["v"])).alias("v"))
    every = embeddings.select("code", F.col("b.gid").alias("kind"), "b.subkey", "b.vmap").join(own, "kind")
    return every.select("code", "gid", F.array_sort(F.transform("subkey", ends)).alias("subkey"), F.transform("vmap", at).alias("vmap")).dropDuplicates(["code", "gid", "subkey"])


def fits(kinds: DataFrame) -> bool:
    most = kinds.groupBy("lcodes").agg(F.count("*").alias("n"), F.sum(F.size("gids")).alias("m")).agg(F.max("n").alias("n"), F.max("m").alias("m")).head()
    return (most["n"] or 0) <= GROUP_EMBEDDINGS and (most["m"] or 0) <= GROUP_MEMBERS


def choose(backbones: DataFrame, request: MiningRequest) -> str:
    """'colocated' if every backbone's embeddings fit in a task, else 'dataflow'."""
    most = backbones.groupBy("lcodes").agg(F.count("*").alias("n")).agg(F.max("n")).head()[0] or 0
    width = request.delta if request.delta is not None else request.length
    return "colocated" if most <= GROUP_EMBEDDINGS and width <= 6 else "dataflow"


class _Group:
    """Growth of one backbone in memory."""

    def __init__(self, labels: list, rows, request: MiningRequest, members: list[int] | None = None):
        """rows: (gid, vids, around). members: the graphs of each kind as a set of bits; a kind's number stands for its gid then."""
        self.members, self.request, self.images = members, request, request.support is Support.MIN_IMAGE
        self.near = []
        self.found: dict[str, GrowthState] = {}
        self.held: dict[str, dict] = {}
        self.seen = 0
        state = GrowthState.backbone(labels)
        code = text_code(state.pattern)
        self.found[code] = state
        maps = {}
        for gid, vids, around in rows:
            near = defaultdict(list)
            for a in around:
                near[a["src"]].append((a["dst"], a["label"], a["elabel"]))
            self.near.append(near)
            self._hold(maps, state, gid, tuple(vids), len(self.near) - 1)
        # Without cycles no edge ever shortens a distance, so what is no target can never become one.
        self.final = request.mode == "complete" and all(sum(map(len, near.values())) == 2 * len(near) - 2 for near in self.near)
        self.held[code] = maps

    @staticmethod
    def _hold(maps: dict, state: GrowthState, gid: int, vmap: tuple, where: int) -> None:
        key = frozenset((min(vmap[a], vmap[b]), max(vmap[a], vmap[b])) for a, b, _ in state.pattern.edges)
        own = vmap[: state.length + 1]
        maps.setdefault((gid, key, min(own, own[::-1])), (vmap, where))

    def support(self, state: GrowthState, maps: dict) -> int:
        if self.members is not None:
            return reduce(or_, (self.members[k] for k in {k[0] for k in maps})).bit_count()
        if self.request.support is Support.TRANSACTIONS:
            return len({k[0] for k in maps})
        if self.images:
            spot, at = defaultdict(set), orbits(state.pattern)
            for (gid, *_), (vmap, _) in maps.items():
                for i, v in enumerate(vmap):
                    spot[at[i]].add((gid, v))
            return min(map(len, spot.values()))
        return len({k[:2] for k in maps})

    def _options(self, codes: list[str], level: int, closing: bool):
        """(state, extension, gid, vmap, where, dst) of every embedding with every edge that the level allows."""
        for code in codes:
            state = self.found[code]
            levels, edges = state.levels, {(a, b) for a, b, _ in state.pattern.edges}
            for (gid, *_), (vmap, where) in self.held[code].items():
                place = {v: i for i, v in enumerate(vmap)}
                for a, v in enumerate(vmap):
                    if levels[a] != (level if closing else level - 1):
                        continue
                    for dst, label, el in self.near[where][v]:
                        b = place.get(dst, -1)
                        if closing:
                            if b < 0 or not (levels[b] == level - 1 or levels[b] == level and a < b) or (min(a, b), max(a, b)) in edges:
                                continue
                            x = (code, min(a, b), max(a, b), None, el)
                        elif b >= 0:
                            continue
                        else:
                            x = (code, a, -1, label, el)
                        yield state, x, gid, vmap, where, dst

    def _rare(self, codes: list[str], level: int) -> set:
        """New vertices whose patterns are in too few graphs, by what all that make one pattern share: each vertex's label and distances to the ends."""
        graphs: dict = defaultdict(int)
        for _, x, gid, *_ in self._options(codes, level, False):
            graphs[x] |= self.members[gid]
        shared, keys = defaultdict(int), {}
        for x, bits in graphs.items():
            s, a = self.found[x[0]], x[1]
            rows = [*zip(map(str, s.pattern.vlabels), s.hd, s.td, strict=True), (str(x[3]), s.hd[a] + 1, s.td[a] + 1)]
            keys[x] = min(tuple(sorted(rows)), tuple(sorted((n, t, h) for n, h, t in rows)))
            shared[keys[x]] |= bits
        return {x for x, k in keys.items() if shared[k].bit_count() < self.request.sigma}

    def step(self, codes: list[str], level: int, closing: bool) -> list[str]:
        request, ways, grown = self.request, {}, defaultdict(dict)
        rare = self._rare(codes, level) if self.members is not None and request.prunes and not closing else set()
        for state, x, gid, vmap, where, dst in self._options(codes, level, closing):
            if x in rare:
                continue
            if x not in ways:
                ways[x] = self._made(state, x)
            if (way := ways[x]) is not None:
                code2, new, order = way
                full = (*vmap, dst) if x[2] < 0 else vmap
                self._hold(grown[code2], new, gid, tuple(full[i] for i in order), where)
                self.found.setdefault(code2, new)
        self.seen += len(ways) + len(rare)
        fresh = []
        for code, maps in grown.items():
            if code not in self.held and (not request.prunes or self.support(self.found[code], maps) >= request.sigma):
                self.held[code] = maps
                fresh.append(code)
        return fresh

    def _made(self, old: GrowthState, x):
        _, a, b, label, el = x
        forward = b < 0
        new = old.forward(a, label, el) if forward else old.closing(a, b, el)
        if new.hd[new.length] != new.length:
            return None
        if self.request.mode in ("published", "tree") and not new.passes_published((old.pattern.n, a) if forward else (a, b), forward):
            return None
        if self.final and not new.is_target():
            return None
        new, order = new.canonical()
        return text_code(new.pattern) + str(new.levels), new, order

    def run(self) -> bool:
        """All levels; False if a limit was met."""
        limits, began, rounds = self.request.limits, time.monotonic(), 0
        every, most = list(self.held), self.request.delta if self.request.delta is not None else self.request.length
        for level in range(1, most + 1):
            level_new: list[str] = []
            for closing in (False, True) if self.request.mode != "tree" and not self.final else (False,):
                todo = every + level_new if closing else list(every)
                while todo:
                    if limits.max_edges is not None:
                        todo = [c for c in todo if len(self.found[c].pattern.edges) < limits.max_edges]
                    todo = self.step(todo, level, closing)
                    level_new += todo
                    rounds += 1
                    if limits.seconds is not None and time.monotonic() - began > limits.seconds or limits.max_rounds is not None and rounds >= limits.max_rounds:
                        return False
                    if limits.max_embeddings is not None and any(len(self.held[c]) > limits.max_embeddings for c in todo):
                        return False
            every += level_new
            if not level_new:
                break
        return limits.max_edges is None


def _bits(gids) -> list[int]:
    """Sets of graphs as bits over all of them."""
    every = np.unique(np.concatenate([np.asarray(g, np.int64) for g in gids]))
    out = []
    for g in gids:
        row = np.zeros(len(every), np.uint8)
        row[np.searchsorted(every, g)] = 1
        out.append(int.from_bytes(np.packbits(row).tobytes(), "big"))
    return out


def _grow_groups(request: MiningRequest, fold: bool = False):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        labels = [x if isinstance(x, str) else int(x) for x in frame["lcodes"].iloc[0]]
        gids, members = (range(len(frame)), _bits(frame["gids"])) if fold else (frame["gid"], None)
        group = _Group(labels, zip(gids, frame["vids"], frame["around"], strict=True), request, members)
        done, names = group.run(), frame["kind"].tolist() if fold else None
        by_plain: dict[str, list[str]] = defaultdict(list)
        for code in group.held:
            state = group.found[code]
            if request.mode == "published" or state.is_target():
                by_plain[pattern_code(state.pattern)].append(code)
        rows = []
        for plain, codes in by_plain.items():
            first = min(codes)
            state, maps = group.found[first], group.held[first]
            if request.support is Support.EMBEDDINGS:
                maps = {k[:2]: v for c in codes for k, v in group.held[c].items()}
                n = len(maps)
            else:
                n = group.support(state, maps)
            if n >= request.sigma:
                once = {k[:2]: v for k, v in maps.items()}
                body = [{"gid": names[g] if fold else g, "subkey": [{"u": u, "v": v} for u, v in sorted(key)], "vmap": list(vmap)} for (g, key), (vmap, _) in once.items()]
                p = state.pattern
                rows.append((plain, request.length, p.n, len(p.edges), n, " ".join(map(str, p.vlabels[: request.length + 1])), text_code(p), body, group.seen, done))
        return pd.DataFrame(rows, columns=["code", "l", "n_v", "n_e", "support", "backbone", "pattern", "body", "seen", "done"])

    return run


def grow_colocated(graph: LabeledGraph, backbones: DataFrame, request: MiningRequest, metrics: Metrics | None = None, auto: bool = False):
    """The same result as grow(), by one exchange. auto: None if a backbone's kinds do not fit in a task."""
    from .grow import MiningResult, closed, maximal

    metrics = metrics or Metrics()
    width = request.delta if request.delta is not None else request.length
    with metrics.timed("growth", 0) as counts:
        near, fold, members = surroundings(graph, backbones, width), folds(request), None
        if fold:
            near, members = folded(near)
            if auto and not fits(near):
                return None
        body = "array<struct<gid: long, subkey: array<struct<u: long, v: long>>, vmap: array<long>>>"
        shape = f"code string, l int, n_v int, n_e int, support long, backbone string, pattern string, body {body}, seen long, done boolean"
        found = materialise(near.groupBy("lcodes").applyInPandas(_grow_groups(request, fold), shape), "colocated")
        row = found.agg(F.count("*").alias("n"), F.min("done").alias("done")).head()
        counts["kept"] = row["n"]
        counts["candidates"] = found.groupBy("backbone").agg(F.max("seen").alias("s")).agg(F.coalesce(F.sum("s"), F.lit(0))).head()[0]
    patterns = found.select("code", "l", "n_v", "n_e", "support", "backbone", "pattern")
    patterns = closed(patterns) if request.emit == "closed" else maximal(patterns) if request.emit == "maximal" else patterns
    embeddings = found.join(patterns.select("code"), "code", "left_semi").select("code", F.explode("body").alias("b"))
    embeddings = unfolded(embeddings, near, members) if fold else embeddings.select("code", "b.gid", "b.subkey", "b.vmap")
    done = row["done"] is None or bool(row["done"])
    return MiningResult(patterns, embeddings, metrics, done, [] if done else ["limits"])
