"""Nearest neighbours by inner product: low-dimensional stable projections in a kd-tree, with a chi-square stop."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import written

NEAREST = 20
QUERY_EVERY = 20
#: Projected dimensions; even, so that the chi-square distribution has a closed form.
PROJECTED = 16
#: Probability that a nearer point would have been met already, at which a search stops.
CONFIDENCE = 0.9
LEAF = 64
#: Distinct vectors in one block of the index; more in one only beyond so many blocks, as all tasks know the blocks' boxes.
BLOCK_ROWS, MOST_BLOCKS = 8192, 100_000
#: Distinct vectors that the upper cuts of the tree are fitted on, and of them for each cell. Every vector is indexed.
SAMPLE_ROWS, SAMPLE_CELL = 20_000, 64
#: Queries that meet a block in one task.
SLICE_QUERIES = 2048
#: Blocks that all queries have met at most after each round: the first alone, then eight times as many each time.
WIDER = 8
#: Leaves that a search verifies before it tests again; then the rest in reach.
STEPS = (1, 4, 16)
SEED = 7


def chi_square_cdf(x: np.ndarray, degrees: int = PROJECTED) -> np.ndarray:
    """For even degrees of freedom."""
    half = np.maximum(x, 0) / 2
    term, total = np.ones_like(half), np.ones_like(half)
    for i in range(1, degrees // 2):
        term = term * half / i
        total = total + term
    return 1 - np.exp(-half) * total


def projection(dim: int, to: int = PROJECTED, seed: int = SEED) -> np.ndarray:
    """Gaussian, which is 2-stable: projected squared distances are the true ones times a chi-square value."""
    return np.random.default_rng(seed).standard_normal((dim + 1, to))


def kd_leaves(points: np.ndarray, leaf: int = LEAF) -> list[np.ndarray]:
    """Index runs of the leaves of a kd-tree: median cuts across the widest side."""
    done, todo = [], [np.arange(len(points))]
    while todo:
        part = todo.pop()
        if len(part) <= leaf:
            done.append(part)
            continue
        side = int(np.argmax(np.ptp(points[part], axis=0)))
        order = part[np.argpartition(points[part, side], len(part) // 2)]
        todo += [order[: len(part) // 2], order[len(part) // 2 :]]
    return done


def chi_square_quantile(confidence: float, degrees: int = PROJECTED) -> float:
    low, high = 0.0, 1000.0
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (mid, high) if chi_square_cdf(np.array([mid]), degrees)[0] < confidence else (low, mid)
    return high


def cut_tree(points: np.ndarray, cells: int) -> tuple | None:
    """Nested (side, cut, left, right) with `cells` leaves, cut by shares of the points across the widest side; None is a leaf."""
    if cells <= 1 or len(points) < 2:
        return None
    side, less = int(np.argmax(np.ptp(points, axis=0))), cells // 2
    order = np.argsort(points[:, side], kind="stable")
    at = min(max(1, round(len(points) * less / cells)), len(points) - 1)
    return side, float(points[order[at], side]), cut_tree(points[order[:at]], less), cut_tree(points[order[at:]], cells - less)


def cells_of(points: np.ndarray, tree: tuple | None) -> np.ndarray:
    """The tree's leaf of each point, numbered from the left."""
    out, done, todo = np.zeros(len(points), np.int64), 0, [(tree, np.arange(len(points)))]
    while todo:
        node, rows = todo.pop()
        if node is None:
            out[rows] = done
            done += 1
            continue
        left = points[rows, node[0]] < node[1]
        todo += [(node[3], rows[~left]), (node[2], rows[left])]
    return out


def lift(vectors: np.ndarray, reach2: float) -> np.ndarray:
    """One more coordinate makes all norms equal: the largest inner product is the smallest distance."""
    return np.hstack([vectors, np.sqrt(np.maximum(reach2 - (vectors**2).sum(axis=1), 0))[:, None]])


def box_distance(low: np.ndarray, floor: np.ndarray, roof: np.ndarray) -> np.ndarray:
    """Squared distance of every point to every box."""
    total = np.zeros((len(low), len(floor)))
    for d in range(low.shape[1]):
        gap = np.maximum(floor[None, :, d] - low[:, None, d], 0) + np.maximum(low[:, None, d] - roof[None, :, d], 0)
        total += gap * gap
    return total


class Block:
    """Part of the index: vectors in leaf order, their ids, and the leaves' boxes in projected space."""

    def __init__(self, vectors: np.ndarray, ids: list[list[int]], reach2: float, leaf: int = LEAF):
        low = lift(vectors, reach2) @ projection(vectors.shape[1])
        leaves = kd_leaves(low, leaf)
        order = np.concatenate(leaves)
        self.reach2, self.vectors, self.low = reach2, vectors[order], low[order]
        self.many = np.array([len(ids[i]) for i in order])
        self.first = np.concatenate([[0], np.cumsum(self.many)])
        self.ids = np.array([v for i in order for v in ids[i]], np.int64)
        self.starts = np.concatenate([[0], np.cumsum([len(x) for x in leaves])])
        self.floor = np.array([low[x].min(axis=0) for x in leaves])
        self.roof = np.array([low[x].max(axis=0) for x in leaves])

    def search(self, queries: np.ndarray, dist2: np.ndarray, k: int, quantile: float) -> tuple[np.ndarray, np.ndarray]:
        """(scores, verified): inner products of the points verified, -inf elsewhere, and how many were verified for each query.

        dist2 is the squared distance of each query's k-th best so far. A point nearer than that has a projected distance beyond quantile
        times as much with probability below 1 - confidence; so leaves come in the order of their boxes' projected distance, points
        within that radius are verified, the radius shrinks with the k-th best, and a search ends when its next leaf lies beyond. Products are
        taken for a leaf's points and its queries at once."""
        low = np.hstack([queries, np.zeros((len(queries), 1))]) @ projection(queries.shape[1])
        own2, radius2 = (queries**2).sum(axis=1), quantile * dist2
        away = box_distance(low, self.floor, self.roof)
        order = np.argsort(away, axis=1, kind="stable")
        scores = np.full((len(queries), len(self.vectors)), -np.inf)
        live, leaves, at = np.arange(len(queries)), order.shape[1], 0
        for step in (*STEPS, leaves):
            live = live[away[live, order[live, at]] < radius2[live]]
            if not len(live):
                break
            wanted = np.zeros((len(live), leaves), bool)
            np.put_along_axis(wanted, order[live, at : at + step], True, axis=1)
            wanted &= away[live] < radius2[live, None]
            for leaf in np.flatnonzero(wanted.any(axis=0)):
                rows = live[wanted[:, leaf]]
                a, b = self.starts[leaf], self.starts[leaf + 1]
                near = ((low[rows] ** 2).sum(axis=1)[:, None] + (self.low[a:b] ** 2).sum(axis=1)[None] - 2 * low[rows] @ self.low[a:b].T) < radius2[rows, None]
                scores[rows, a:b] = np.where(near, queries[rows] @ self.vectors[a:b].T, -np.inf)
            at += step
            if at >= leaves:
                break
            if scores.shape[1] >= k:
                best = -np.partition(-scores[live], k - 1, axis=1)[:, k - 1]
                bound = np.where(np.isfinite(best), np.maximum(self.reach2 + own2[live] - 2 * best, 1e-300), np.inf)
                radius2[live] = np.minimum(radius2[live], quantile * bound)
        return scores, np.isfinite(scores).sum(axis=1)

    def best(self, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(query's row, id, score) of the k best of every row, smaller ids first among ties."""
        edge = -np.partition(-scores, k - 1, axis=1)[:, k - 1] if scores.shape[1] > k else np.full(len(scores), -np.inf)
        row, point = np.nonzero((scores >= edge[:, None]) & np.isfinite(scores))
        many = self.many[point]
        row, score = np.repeat(row, many), np.repeat(scores[row, point], many)
        place = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many) + np.repeat(self.first[point], many)
        ids = self.ids[place]
        order = np.lexsort((ids, -score, row))
        row, ids, score = row[order], ids[order], score[order]
        rank = np.arange(len(row)) - np.searchsorted(row, row)
        return row[rank < k], ids[rank < k], score[rank < k]


def _packed(vectors: np.ndarray) -> list[bytes]:
    """Bytes of each vector: single precision if that is all it has."""
    short = vectors.astype("<f4")
    kept = short if np.array_equal(short, vectors) else vectors.astype("<f8")
    return [x.tobytes() for x in kept]


def _unpacked(bodies, dim: int) -> np.ndarray:
    return np.stack([np.frombuffer(x, "<f4" if len(x) == 4 * dim else "<f8") for x in bodies]).astype(np.float64) if len(bodies) else np.zeros((0, dim))


def _cells(tree, reach2: float, dim: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cuts = tree.value
        for batch in batches:
            if len(batch):
                x = np.stack(batch["vector"].to_numpy()).astype(np.float64)
                yield pd.DataFrame({"rep": batch["rep"], "cell": cells_of(lift(x, reach2) @ projection(dim), cuts), "body": _packed(x), "ids": batch["ids"]})

    return run


def _boxes(reach2: float, dim: int):
    """Box of each block in projected space."""

    def run(key, frame: pd.DataFrame) -> pd.DataFrame:
        low = lift(_unpacked(frame["body"].to_numpy(), dim), reach2) @ projection(dim)
        return pd.DataFrame({"block": [key[0]], "floor": [low.min(axis=0).tobytes()], "roof": [low.max(axis=0).tobytes()]})

    return run


def _route(boxes, dim: int, quantile: float, done: int, upto: int):
    """A row for each query and block it has to meet: those from place done to upto in the order of their boxes' distance, as far as the radius goes."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        blocks, floor, roof = boxes.value
        for batch in batches:
            for at in range(0, len(batch), 256):
                part = batch.iloc[at : at + 256]
                x = _unpacked(part["body"].to_numpy(), dim)
                away = box_distance(np.hstack([x, np.zeros((len(x), 1))]) @ projection(dim), floor, roof)
                order = np.argsort(away, axis=1, kind="stable")[:, done:upto]
                row, place = np.nonzero(np.take_along_axis(away, order, axis=1) < quantile * part["dist2"].to_numpy()[:, None])
                some = part.iloc[row]
                yield pd.DataFrame({"rep": some["rep"], "body": some["body"], "dist2": some["dist2"], "block": blocks[order[row, place]]})

    return run


def _search(reach2: float, dim: int, k: int, quantile: float):
    def run(key, index: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(index) and len(asked):
            block = Block(_unpacked(index["body"].to_numpy(), dim), list(index["ids"]), reach2)
            asked = asked.sort_values("rep")
            vectors, reps, dist2 = _unpacked(asked["body"].to_numpy(), dim), asked["rep"].to_numpy(), asked["dist2"].to_numpy()
            for at in range(0, len(reps), 256):
                scores, verified = block.search(vectors[at : at + 256], dist2[at : at + 256], k, quantile)
                row, ids, score = block.best(scores, k)
                out.append(pd.DataFrame({"block": key[0], "rep": reps[at + row], "vec_id": ids, "score": score, "verified": verified[row]}))
        return pd.concat(out) if out else pd.DataFrame({"block": [], "rep": [], "vec_id": [], "score": [], "verified": []})

    return run


def usable(vector: Column) -> Column:
    """Not null, no null or non-finite component, not all zero."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    return vector.isNotNull() & F.coalesce(F.forall(vector, finite) & F.exists(vector, lambda x: x != 0), F.lit(False))


def nearest(rows: DataFrame, k: int = NEAREST, every: int = QUERY_EVERY, confidence: float = CONFIDENCE, vec_id: str = "vec_id", vector: str = "embedding", block_rows: int = BLOCK_ROWS, stats: dict | None = None) -> DataFrame:
    """The k nearest of every row whose id is divisible by `every`: query_id, rank, vec_id, score, nearest first, ties to smaller ids.

    Every usable row is indexed. Equal vectors are one index entry with their k + 1 smallest ids,
    which is all that any result can hold of them. The index is one kd-tree over projections: upper cuts, fitted on a bounded
    sample, make cells; a cell is dealt into blocks of about block_rows, and each block goes on to leaves. A query
    meets the block nearest to it first; with the k-th best from there it goes on only to blocks whose boxes lie within
    the radius of the chi-square test, nearer ones first, and takes the best so far along.

    Approximate: a true neighbour is missed with probability at most 1 - confidence. Vectors that are
    null, zero, or hold null or non-finite components take no part; nor do vectors of another
    length than most have. Repeated rows are candidates each for itself. Other columns are not looked at. An empty table gives no rows.
    stats, if given, gets the entries, the query vectors, and the share of their pairs that was verified."""
    spark = rows.sparkSession
    good = rows.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("vector")).where(usable(F.col("vector")) & F.col("vec_id").isNotNull())
    sizes = good.groupBy(F.size("vector").alias("dim")).count().orderBy(F.desc("count"), "dim").limit(1).collect()
    dim, quantile = (sizes[0]["dim"] if sizes else 0), chi_square_quantile(confidence)
    good = good.where(F.size("vector") == dim)
    first = F.row_number().over(W.partitionBy("vector").orderBy("vec_id"))
    few = good.withColumn("n", first).where(F.col("n") <= k + 1)
    entries = written(few.groupBy("vector").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).withColumn("rep", F.col("ids")[0]), "vectors")
    norm2 = F.aggregate("vector", F.lit(0.0), lambda t, x: t + x * x)
    found = entries.agg(F.count("*").alias("n"), F.max(norm2).alias("reach2")).head()
    many, reach2 = found["n"], found["reach2"] or 0.0
    block_rows = max(block_rows, -(-many // MOST_BLOCKS))

    some = entries.select("vector").sample(fraction=1.0, seed=SEED) if many <= SAMPLE_ROWS else entries.select("vector").sample(fraction=SAMPLE_ROWS / many, seed=SEED)
    points = np.array([r[0] for r in some.limit(2 * SAMPLE_ROWS).toLocalIterator()], np.float64)
    points = points.reshape(len(points), dim)
    cells = max(1, min(-(-many // block_rows), len(points) // SAMPLE_CELL))
    tree = spark.sparkContext.broadcast(cut_tree(lift(points, reach2) @ projection(dim), cells))
    placed = written(entries.mapInPandas(_cells(tree, reach2, dim), "rep long, cell long, body binary, ids array<long>"), "cells")
    parts = placed.groupBy("cell").agg(F.ceil(F.count("*") / F.lit(1.25 * block_rows)).alias("parts"))
    index = placed.join(F.broadcast(parts), "cell").select((F.col("cell") * (1 << 30) + F.pmod(F.xxhash64("rep"), F.col("parts"))).alias("block"), "rep", "body", "ids")
    index = written(index, "ann-index")
    boxes = index.groupBy("block").applyInPandas(_boxes(reach2, dim), "block long, floor binary, roof binary").orderBy("block").toPandas()
    sides = [np.array([np.frombuffer(x) for x in boxes[c]]).reshape(-1, PROJECTED) for c in ("floor", "roof")]
    sent = spark.sparkContext.broadcast((boxes["block"].to_numpy(np.int64), *sides))

    asked = good.where(F.col("vec_id") % every == 0).join(entries.select("vector", "rep"), "vector")
    asked = written(asked.select(F.col("vec_id").alias("query_id"), "rep"), "asked")
    heads = written(asked.select("rep").distinct().join(index.select("rep", "body"), "rep").withColumn("dist2", F.lit(float("inf"))), "query-vectors")
    order = [F.desc("score"), F.asc("vec_id")]
    best, verified, done, upto = None, 0, 0, 1
    while done < len(boxes) or best is None:
        shape = "rep long, body binary, dist2 double, block long"
        routed = written(heads.mapInPandas(_route(sent, dim, quantile, done, upto), shape), "routes")
        slices = routed.groupBy("block").agg(F.ceil(F.count("*") / SLICE_QUERIES).alias("slices"))
        slices = written(slices, "slices")
        met = index.join(F.broadcast(slices), "block").withColumn("slice", F.explode(F.sequence(F.lit(0).cast("long"), F.col("slices") - 1))).drop("slices")
        wanted = routed.join(F.broadcast(slices.toDF("block", "dealt")), "block").select("rep", "body", "dist2", "block", F.pmod(F.xxhash64("rep"), F.col("dealt")).alias("slice"))
        shape = "block long, rep long, vec_id long, score double, verified long"
        hits = written(met.groupBy("block", "slice").cogroup(wanted.groupBy("block", "slice")).applyInPandas(_search(reach2, dim, k + 1, quantile), shape), "hits")
        if stats is not None:
            verified += hits.groupBy("rep", "block").agg(F.first("verified").alias("verified")).agg(F.sum("verified")).head()[0] or 0
        both = hits.select("rep", "vec_id", "score") if best is None else best.unionByName(hits.select("rep", "vec_id", "score"))
        best = written(both.withColumn("n", F.row_number().over(W.partitionBy("rep").orderBy(*order))).where(F.col("n") <= k + 1).drop("n"), "best")
        done, upto = upto, upto * WIDER
        if done < len(boxes):
            edge = best.groupBy("rep").agg(F.min("score").alias("edge"), F.count("*").alias("held"))
            held = heads.drop("dist2").join(edge, "rep", "left")
            bound = F.greatest(F.lit(reach2) + F.col("own2") - 2 * F.col("edge"), F.lit(1e-300))
            own = entries.select("rep", norm2.alias("own2"))
            heads = written(held.join(own, "rep").select("rep", "body", F.when(F.col("held") > k, bound).otherwise(F.lit(float("inf"))).alias("dist2")), "query-vectors")
    if stats is not None:
        stats |= {"entries": many, "queries": heads.count(), "share": verified / max(1, many * heads.count())}
    # A query is not its own candidate: of rows that repeat its id, one is the query.
    ranks = best.withColumn("n", F.row_number().over(W.partitionBy("rep").orderBy(*order)))
    pairs = asked.withColumn("query_row", F.monotonically_increasing_id()).join(ranks, "rep")
    self_first = F.min(F.when(F.col("vec_id") == F.col("query_id"), F.col("n"))).over(W.partitionBy("query_row"))
    others = pairs.withColumn("self", self_first).where(F.col("self").isNull() | (F.col("n") != F.col("self")))
    ranked = others.withColumn("rank", F.row_number().over(W.partitionBy("query_row").orderBy(*order, "n"))).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
