"""The k nearest vectors of each by cosine, exact: blocks of vectors meet in pairs, single precision rules out, double precision decides."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..plans.runtime import materialise

#: Vectors in a block, rows of one that are multiplied at once, and columns.
BLOCK, ROWS, COLUMNS = 8192, 512, 4096
#: Products of unit vectors in single precision are nearer to the true ones than this, up to some thousand dimensions.
SLACK = 1e-4
#: Cosines count to so many decimals; one this near to a rounding step is not rounded here.
DECIMALS, STEP = 6, 1e-4


def _block(frame: pd.DataFrame) -> pd.DataFrame:
    frame = frame.sort_values("vec_id")
    x = np.array(frame["x"].tolist(), np.float64)
    ids, first = frame["vec_id"].to_numpy(np.int64), frame["first"].to_numpy(bool)
    return pd.DataFrame({"block": [frame["block"].iloc[0]], "ids": [ids.tobytes()], "firsts": [first.tobytes()], "norms": [frame["norm"].to_numpy(np.float64).tobytes()], "x": [x.tobytes()], "dim": [x.shape[1]]})


def _best(a: np.ndarray, b: np.ndarray, cos: np.ndarray, k: int) -> np.ndarray:
    """Places of the pairs that may be among the k best of their a: by rounded cosine, then by b; those near a rounding step stay."""
    scaled = cos * 10**DECIMALS + 0.5
    low, high = np.floor(scaled - STEP), np.floor(scaled + STEP)
    sure = np.flatnonzero(low == high)
    sure = sure[np.lexsort((b[sure], -low[sure], a[sure]))]
    own = a[sure]
    starts = np.flatnonzero(np.r_[True, own[1:] != own[:-1]]) if len(own) else np.zeros(0, np.int64)
    rank = np.arange(len(own)) - np.repeat(starts, np.diff(np.r_[starts, len(own)]))
    return np.concatenate([sure[rank < k], np.flatnonzero(low != high)])


def _meet(ids_a, norms_a, xa, ids_b, norms_b, xb, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(id, id, cosine) of every vector of a with those of b that may be its k best there, itself included. Columns come in chunks, so one pass keeps few."""
    unit = lambda x, n: (x / n[:, None]).astype(np.float32)
    ua, ub = unit(xa, norms_a), unit(xb, norms_b)
    found = []
    for r in range(0, len(ua), ROWS):
        part, least, rows = ua[r : r + ROWS], None, []
        for c in range(0, len(ub), COLUMNS):
            near = part @ ub[c : c + COLUMNS].T
            if near.shape[1] >= k:
                kth = np.partition(near, near.shape[1] - k, axis=1)[:, near.shape[1] - k] if least is None else None
                least = kth if least is None else least
            i, j = np.nonzero(near >= (least[:, None] - SLACK)) if least is not None else np.nonzero(np.ones(near.shape, bool))
            dot = np.zeros(len(i))
            for d in range(xa.shape[1]):
                dot += xa[r + i, d] * xb[c + j, d]
            rows.append((i, c + j, dot / (norms_a[r + i] * norms_b[c + j])))
            i, j, cos = map(np.concatenate, zip(*rows, strict=True))
            keep = _best(i, ids_b[j], cos, k)
            rows = [(i[keep], j[keep], cos[keep])]
            count = np.bincount(i[keep], minlength=len(part))
            if (count >= k).all():
                # The k-th best so far, by a cosine that is no higher than its rounded form by more than a step.
                order = np.lexsort((-cos[keep], i[keep]))
                starts = np.r_[0, np.cumsum(count)[:-1]]
                kth = cos[keep][order][starts + k - 1] - 10.0**-DECIMALS
                least = kth.astype(np.float32) if least is None else np.maximum(least, kth.astype(np.float32))
        i, j, cos = rows[0]
        found.append((ids_a[r + i], ids_b[j], cos))
    return tuple(map(np.concatenate, zip(*found, strict=True)))


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """(a, b): the k nearest b of each a, by cosine rounded to six decimals, then by smaller id. vectors: (vec_id long, x array of double).

    Equal vectors have equal cosines, so one of them asks and only the smallest k + 1 of them answer; each then leaves itself out.
    Vectors that have no cosine (null, with nulls, zero, not finite, of a length of their own) come last, as nulls do."""
    spark = vectors.sparkSession
    norm = F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, x: s + x * x))
    all_ = materialise(vectors.where("vec_id is not null").select(F.col("vec_id").cast("long"), "x", norm.alias("norm")), "vectors")
    finite = F.col("norm").isNotNull() & (F.col("norm") > 0) & (F.col("norm") < float("inf"))
    sizes = all_.where(finite).groupBy(F.size("x").alias("dim")).count().orderBy(F.desc("count"), "dim").head()
    usable = F.coalesce(finite & (F.size("x") == F.lit(sizes["dim"] if sizes else 0)), F.lit(False))
    same = W.partitionBy("x").orderBy("vec_id")
    good = all_.where(usable).withColumn("n", F.row_number().over(same)).withColumn("rep", F.min("vec_id").over(W.partitionBy("x")))
    good = materialise(good.select("vec_id", "rep", "n", "norm", F.when(F.col("n") <= k + 1, F.col("x")).alias("x")), "copies")
    few = good.where(F.col("n") <= k + 1)
    blocks = max(-(-few.count() // BLOCK), 1)
    dealt = few.select(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block"), "vec_id", (F.col("n") == 1).alias("first"), "norm", "x")
    stored = materialise(dealt.groupBy("block").applyInPandas(_block, "block long, ids binary, firsts binary, norms binary, x binary, dim int"), "blocks").repartition(blocks)
    names = ("ids", "firsts", "norms", "x")
    pairs = stored.select(F.col("dim"), *(F.col(n).alias(f"{n}_a") for n in names)).crossJoin(stored.select(*(F.col(n).alias(f"{n}_b") for n in names)))

    def meet(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for t in batch.itertuples():
                ids, norms = [np.frombuffer(z, np.int64) for z in (t.ids_a, t.ids_b)], [np.frombuffer(z, np.float64) for z in (t.norms_a, t.norms_b)]
                xa, xb, ask = np.frombuffer(t.x_a).reshape(-1, t.dim), np.frombuffer(t.x_b).reshape(-1, t.dim), np.frombuffer(t.firsts_a, bool)
                if ask.any():
                    yield pd.DataFrame(dict(zip(("a", "b", "cos"), _meet(ids[0][ask], norms[0][ask], xa[ask], ids[1], norms[1], xb, k + 1), strict=True)))

    order = (F.col("cos").desc_nulls_last(), F.col("b"))
    met = pairs.mapInPandas(meet, "a long, b long, cos double").select(F.col("a").alias("rep"), "b", F.round("cos", DECIMALS).alias("cos"))
    met = met.withColumn("n", F.row_number().over(W.partitionBy("rep").orderBy(*order))).where(F.col("n") <= k + 1)
    asked = good.select(F.col("vec_id").alias("a"), "rep").join(met.select("rep", "b", "cos"), "rep").select("a", "b", "cos")
    ids, none = all_.select("vec_id", usable.alias("ok")), F.lit(None).cast("double").alias("cos")
    first = lambda rows: F.broadcast(rows.orderBy("vec_id").limit(k + 1).select(F.col("vec_id").alias("b")))
    rest = ids.where("ok").select(F.col("vec_id").alias("a")).crossJoin(first(ids.where("not ok"))).unionByName(ids.where("not ok").select(F.col("vec_id").alias("a")).crossJoin(first(ids)))
    both = asked.unionByName(rest.select("a", "b", none)).where("a <> b")
    found = both.withColumn("n", F.row_number().over(W.partitionBy("a").orderBy(*order))).where(F.col("n") <= k)
    return materialise(found.select("a", "b"), "nearest")
