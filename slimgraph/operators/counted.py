"""(code, embeddings, transactions, min_image) of the label sequences of one graph, where the last join is made inside the tasks that count.

Tasks see all paths of their label sequences, so the paths are counted and not written. Where some sequences have very many,
several tasks share them by vertices, and give their numbers and different images."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model.graph import LabeledGraph
from ..plans.request import Support, path_plan
from ..plans.runtime import materialise
from .paths import PathTables, edge_paths, summary

#: Pairs of joined paths that a task holds at once.
PAIRS = 1_000_000
#: Paths of one direction that are sent to every task; with more, rows are joined and counted by Spark.
SENT = 2_000_000
#: Rows that a group of label sequences should have, the most groups, and rows from which one is dealt to several tasks.
GROUP_ROWS, GROUPS, HEAVY_ROWS = 20_000, 4096, 50_000
#: Images are marked in a table of up to so many, else sorted.
FLAGS = 30_000_000
_COUNTS = "code long, embeddings long, min_image long, pos int, vid long"
#: What stands in pos of a row of final counts, and of one of a part of the embeddings; others are one image each.
WHOLE, PART = -2, -1


def _images(rank: np.ndarray, ids: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Different pairs of a rank below n and an id."""
    low, names = ids.min(), None
    span = int(ids.max()) - int(low) + 1
    if span > (1 << 62) // max(n, 1):
        names, ids = np.unique(ids, return_inverse=True)
        low, span = 0, len(names)
    key = rank * span + (ids - low)
    if n * span <= FLAGS:
        seen = np.zeros(n * span, bool)
        seen[key] = True
        key = np.flatnonzero(seen)
    else:
        key = np.sort(key)
        key = key[np.r_[True, key[1:] != key[:-1]]]
    at = key % span
    return key // span, at + low if names is None else names[at]


def _tally(code: np.ndarray, turned: np.ndarray, vids: list[np.ndarray]) -> pd.DataFrame:
    """Counts of all paths of some codes; turned: the codes backwards. A palindrome's mirrored places share their images."""
    order = np.argsort(code, kind="stable")
    own = code[order]
    first = np.r_[True, own[1:] != own[:-1]] if len(own) else np.zeros(0, bool)
    rank, starts = np.cumsum(first) - 1, np.flatnonzero(first)
    n = np.diff(np.r_[starts, len(own)])
    least = np.ones(len(starts), np.int64)
    # One path is one image a place, but for a palindrome, whose mirrored places share two.
    many = (n > 1) | (own[starts] == turned[order][starts])
    if many.any():
        rows = order[many[rank]]
        rank = (np.cumsum(many) - 1)[rank[many[rank]]]
        same, some, last = code[rows] == turned[rows], int(many.sum()), len(vids) - 1
        images = np.full(some, np.iinfo(np.int64).max)
        for at in range(last + 1):
            x = vids[at][rows]
            if same.any() and at != last - at:
                found = _images(np.r_[rank, rank[same]], np.r_[x, vids[last - at][rows[same]]], some)
            else:
                found = _images(rank, x, some)
            images = np.minimum(images, np.bincount(found[0], minlength=some))
        least[many] = images
    return _frame(own[starts], n, least)


@dataclass
class _Right:
    """Directed paths in the order of a key: that of their first vertices, which are left out of `vids`, `code` and `turned` (the rest of labels, and backwards)."""

    key: np.ndarray
    vids: list[np.ndarray]
    code: np.ndarray
    turned: np.ndarray

    @staticmethod
    def of(key: np.ndarray, vids: list[np.ndarray], code: np.ndarray, turned: np.ndarray) -> _Right:
        o = np.argsort(key, kind="stable")
        return _Right(key[o], [v[o] for v in vids], code[o], turned[o])


@dataclass
class _Left:
    vids: list[np.ndarray]
    code: np.ndarray
    turned: np.ndarray

    def take(self, rows) -> _Left:
        return _Left([v[rows] for v in self.vids], self.code[rows], self.turned[rows])


def _pairs(left: _Left, lo: np.ndarray, n: np.ndarray, right: _Right, shared: int, labels: int, last: bool) -> _Left:
    """left with the rest of right's paths, without those that meet themselves; at the last join only in the direction that is kept."""
    i = np.repeat(np.arange(len(n)), n)
    j = np.arange(len(i)) + np.repeat(lo - (np.cumsum(n) - n), n)
    rest, whole = len(right.vids), len(left.vids)
    code = left.code[i] * labels**rest + right.code[j]
    turned = right.turned[j] * labels**whole + left.turned[i]
    if last:
        good = np.flatnonzero((code < turned) | ((code == turned) & (left.vids[0][i] < right.vids[-1][j])))
        i, j, code, turned = i[good], j[good], code[good], turned[good]
    good = np.ones(len(i), bool)
    ends = [v[j] for v in right.vids]
    for v in left.vids[: whole - shared]:
        a = v[i]
        for b in ends:
            good &= a != b
    good = np.flatnonzero(good)
    i = i[good]
    return _Left([v[i] for v in left.vids] + [b[good] for b in ends], code[good], turned[good])


def _frame(code, embeddings=0, min_image=0, pos=WHOLE, vid=0) -> pd.DataFrame:
    return pd.DataFrame({"code": code, "embeddings": embeddings, "min_image": min_image, "pos": np.full(len(code), pos, np.int32), "vid": vid})


def _parts(code: np.ndarray, turned: np.ndarray, vids: list[np.ndarray]) -> list[pd.DataFrame]:
    """Embeddings of codes, and their different images: of some of the paths of these codes."""
    codes, rank, n = np.unique(code, return_inverse=True, return_counts=True)
    out, last = [_frame(codes, n, pos=PART)], len(vids) - 1
    same = code == turned
    for at in range(last + 1):
        # A palindrome's mirrored places are one place.
        for pos, some in ((at, ~same), (min(at, last - at), same)):
            if some.any():
                of, ids = _images(rank[some], vids[at][some], len(codes))
                out.append(_frame(codes[of], pos=pos, vid=ids))
    return out


def _together(found: list[pd.DataFrame], whole: bool) -> pd.DataFrame:
    """The counts of a group; parts of one that is whole are made final."""
    if not found:
        return _frame(np.zeros(0, np.int64))
    final, parts = [x for x in found if x["pos"].iloc[0] == WHOLE], [x for x in found if x["pos"].iloc[0] != WHOLE]
    if not parts:
        return pd.concat(final)
    part = pd.concat(parts)
    n = part[part["pos"] == PART].groupby("code")["embeddings"].sum()
    images = part.loc[part["pos"] != PART, ["code", "pos", "vid"]].drop_duplicates()
    if whole:
        least = images.groupby(["code", "pos"]).size().groupby("code").min().reindex(n.index)
        return pd.concat([*final, _frame(n.index.to_numpy(), n.to_numpy(), least.to_numpy())])
    return pd.concat([*final, _frame(n.index.to_numpy(), n.to_numpy(), pos=PART), images.assign(embeddings=0, min_image=0)])


def _spans(left: _Left, key: np.ndarray, right: _Right) -> tuple[np.ndarray, np.ndarray]:
    lo = np.searchsorted(right.key, key, "left")
    return lo, np.searchsorted(right.key, key, "right") - lo


def _slices(total: np.ndarray, begin: int, end: int) -> Iterator[tuple[int, int]]:
    """Runs of rows with about PAIRS pairs each; total: of all rows up to each."""
    while begin < end:
        done = total[begin - 1] if begin else 0
        stop = min(max(int(np.searchsorted(total, done + PAIRS, "right")), begin + 1), end)
        yield begin, stop
        begin = stop


def _joined(left: _Left, key: np.ndarray, rights: list[_Right], shared: int, labels: int, whole: bool) -> Iterator[pd.DataFrame]:
    """Counts of left joined with each of rights in turn, some label sequences of left at a time. Later joins are at the last vertex. whole: left has all paths of its label sequences."""
    right, last = rights[0], len(rights) == 1
    lo, n = _spans(left, key, right)
    order = np.argsort(left.code, kind="stable")
    order = order[n[order] > 0]
    own, total = left.code[order], np.cumsum(n[order])
    ends = np.flatnonzero(np.r_[own[1:] != own[:-1], True]) + 1 if len(own) else own
    begin = 0
    while begin < len(order):
        end = len(order)
        if whole:
            done = total[begin - 1] if begin else 0
            k = int(np.searchsorted(total[ends - 1], done + PAIRS, "right"))
            end = int(ends[max(k - 1, int(np.searchsorted(ends, begin, "right")))])
        cuts = list(_slices(total, begin, end))
        for a, b in cuts:
            rows = order[a:b]
            made = _pairs(left.take(rows), lo[rows], n[rows], right, shared, labels, last)
            all_ = whole and len(cuts) == 1
            if not len(made.code):
                continue
            if not last:
                yield from _joined(made, made.vids[-1], rights[1:], 1, labels, all_)
            elif all_:
                yield _tally(made.code, made.turned, made.vids)
            else:
                yield from _parts(made.code, made.turned, made.vids)
        begin = end


def _columns(size: int) -> list[str]:
    return [f"v{i}" for i in range(size + 1)]


def _directed(paths: DataFrame, size: int) -> DataFrame:
    v = _columns(size)
    turned = paths.select(*(F.col(x).alias(y) for x, y in zip(v[::-1], v, strict=True)), F.col("turned").alias("code"), F.col("code").alias("turned"))
    return paths.select(*v, "code", "turned").unionByName(turned)


def _arrays(frame: pd.DataFrame, names: list[str]) -> list[np.ndarray]:
    return [frame[x].to_numpy(np.int64) for x in names]


def _keys(a: list[np.ndarray], b: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of the rows of a and b, equal where all their columns are."""
    key = np.zeros(len(a[0]) + len(b[0]), np.int64)
    for x, y in zip(a, b, strict=True):
        ids, own = np.unique(np.r_[x, y], return_inverse=True)
        key = np.unique(key * len(ids) + own, return_inverse=True)[1]
    return key[: len(a[0])], key[len(a[0]) :]


def _shares(rows: DataFrame) -> tuple[list[int], object]:
    """Groups that are dealt to several tasks, and the column that deals by a hash."""
    heavy = {r["g"]: -(-r["count"] // HEAVY_ROWS) for r in rows.groupBy("g").count().where(F.col("count") > HEAVY_ROWS).collect()}

    def share(hashed: Column) -> Column:
        out = F.lit(0).cast("long")
        for g, n in heavy.items():
            out = F.when(F.col("g") == g, F.pmod(hashed, F.lit(n))).otherwise(out)
        return out

    return list(heavy), share


def _final(run, heavy: list[int]) -> DataFrame:
    """(code, embeddings, min_image). run: counts of groups that a condition picks, whole or in parts."""
    of = ("code", "embeddings", "min_image")
    whole = run(~F.col("g").isin(heavy) if heavy else F.lit(True), True).select(*of)
    if not heavy:
        return whole
    part = materialise(run(F.col("g").isin(heavy), False), "parts")
    n = part.where(F.col("pos") == PART).groupBy("code").agg(F.sum("embeddings").alias("embeddings"))
    images = part.where("pos >= 0").groupBy("code", "pos").agg(F.count_distinct("vid").alias("images")).groupBy("code").agg(F.min("images").alias("min_image"))
    return whole.unionByName(n.join(images, "code").select(*of))


def merged(paths: DataFrame, size: int, length: int, labels: int) -> DataFrame:
    """Counts of the overlap merge of paths of `size`: rows meet in groups of the labels that they share."""
    own, rest = 2 * size - length + 1, length - size
    v, w = _columns(size), [f"w{i}" for i in range(size + 1)]
    groups = max(min(2 * paths.count() // GROUP_ROWS, GROUPS), 1)
    group = lambda shared: F.pmod(F.xxhash64(F.expr(shared)), F.lit(groups)).alias("g")
    rows = _directed(paths, size)
    left = rows.select(group(f"code % {labels**own}"), *v, "code", "turned")
    right = rows.select(group(f"code div {labels**rest}"), *v, F.expr(f"code % {labels**rest}").alias("wcode"), F.expr(f"turned div {labels**own}").alias("wturned"))
    heavy, share = _shares(left)
    left = left.withColumn("s", share(F.xxhash64(*v[-own:])))
    # Names of their own: columns of one table on both sides are taken for each other.
    right = right.withColumn("s", share(F.xxhash64(*v[:own]))).select("g", F.col("g").alias("h"), F.col("s").alias("t"), *(F.col(x).alias(y) for x, y in zip(v, w, strict=True)), "wcode", "wturned")

    def run(picked: Column, whole: bool) -> DataFrame:
        def count(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
            if not len(a) or not len(b):
                return _together([], whole)
            va, vb = _arrays(a, v), _arrays(b, w)
            ka, kb = _keys(va[-own:], vb[:own])
            r = _Right.of(kb, vb[own:], *_arrays(b, ["wcode", "wturned"]))
            return _together(list(_joined(_Left(va, *_arrays(a, ["code", "turned"])), ka, [r], own, labels, whole)), whole)

        return left.where(picked).groupBy("g", "s").cogroup(right.where(picked).drop("g").groupBy("h", "t")).applyInPandas(count, _COUNTS)

    return _final(run, heavy)


class _Sent:
    """Tables of paths that every task holds, both ways, by their first vertex."""

    def __init__(self, tables: list[tuple[DataFrame, int]], labels: int):
        self.labels, self.kept, self.sent = labels, {}, []
        for df, n in tables:
            flat = df.select(*_columns(n), "code", "turned").toPandas()
            self.sent.append((n, df.sparkSession.sparkContext.broadcast(flat.to_numpy(np.int64))))

    def __getstate__(self):
        return {"labels": self.labels, "kept": {}, "sent": self.sent}

    def rights(self) -> list[_Right]:
        for k, (n, value) in enumerate(self.sent):
            if k not in self.kept:
                x = value.value
                x = np.concatenate([x, np.concatenate([x[:, n::-1], x[:, [n + 2, n + 1]]], axis=1)])
                self.kept[k] = _Right.of(x[:, 0], [x[:, i] for i in range(1, n + 1)], x[:, n + 1] % self.labels**n, x[:, n + 2] // self.labels)
        return [self.kept[k] for k in range(len(self.sent))]


def chained(paths: DataFrame, size: int, others: list[tuple[DataFrame, int]], labels: int) -> DataFrame:
    """Counts of paths of `size` continued by each of the other tables in turn, which are sent to every task."""
    sent, v = _Sent(others, labels), _columns(size)
    groups = max(min(2 * paths.count() // GROUP_ROWS, GROUPS), 64)
    left = _directed(paths, size).withColumn("g", F.pmod(F.xxhash64("code"), F.lit(groups)))
    heavy, share = _shares(left)
    left = left.withColumn("s", share(F.xxhash64(*v)))

    def run(picked: Column, whole: bool) -> DataFrame:
        def count(a: pd.DataFrame) -> pd.DataFrame:
            x = _Left(_arrays(a, v), *_arrays(a, ["code", "turned"]))
            return _together(list(_joined(x, x.vids[-1], sent.rights(), 1, labels, whole)), whole)

        return left.where(picked).groupBy("g", "s").applyInPandas(count, _COUNTS)

    return _final(run, heavy)


def doubled(paths: DataFrame, size: int, labels: int) -> DataFrame:
    """Rows of twice the length, each once, in the direction that is kept. The table itself is sent to every task."""
    sent, v, out = _Sent([(paths, size)], labels), _columns(size), _columns(2 * size)

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            x, right = _Left(_arrays(batch, v), *_arrays(batch, ["code", "turned"])), sent.rights()[0]
            lo, n = _spans(x, x.vids[-1], right)
            for a, b in _slices(np.cumsum(n), 0, len(n)):
                at = np.arange(a, b)
                made = _pairs(x.take(at), lo[at], n[at], right, 1, labels, True)
                yield pd.DataFrame(dict(zip((*out, "code", "turned"), (*made.vids, made.code, made.turned), strict=True)))

    spread = _directed(paths, size).repartition(int(paths.sparkSession.conf.get("spark.sql.shuffle.partitions")), *v)
    return spread.mapInPandas(rows, ", ".join(f"{x} long" for x in (*out, "code", "turned")))


class PathCounts:
    """Counts of all paths of a length (embedding support, nothing pruned), by the plans of PathTables: 'merge', 'binary' or 'incremental'.

    Graphs that the codes do not fit (several graphs, vertices with two labels or none, too many labels for a length) and
    tables too large to be sent are counted from PathTables' rows."""

    def __init__(self, graph: LabeledGraph):
        facts = graph.vertices.agg(F.count_distinct("gid").alias("graphs"), F.count("*").alias("n"), F.count_distinct("gid", "vid").alias("ids"), F.count("label").alias("labelled")).head()
        plain = facts["graphs"] == 1 and facts["n"] == facts["ids"] == facts["labelled"]
        coded, names = graph.encoded()
        names = [str(r["label"]) for r in names.orderBy("code").limit((1 << 16) + 1).collect()] if plain else []
        self.names = names if len(names) <= 1 << 16 else []
        self.graph, self.coded, self.powers = graph, coded, {}

    def _power(self, size: int) -> DataFrame | None:
        """Rows (v0 .., code, turned) of a length that is a power of two, each path once; none if a table is too large to be sent."""
        if size not in self.powers:
            if size == 1:
                one, k = edge_paths(self.coded), len(self.names)
                a, b = F.col("lcodes")[0].cast("long") - 1, F.col("lcodes")[1].cast("long") - 1
                made = one.select(F.col("head").alias("v0"), F.col("tail").alias("v1"), (a * F.lit(k) + b).alias("code"), (b * F.lit(k) + a).alias("turned"))
            else:
                half = self._power(size // 2)
                made = doubled(half, size // 2, len(self.names)) if half is not None and half.count() <= SENT else None
            self.powers[size] = made if made is None else materialise(made, f"coded{size}")
        return self.powers[size]

    def _parts(self, length: int, plan: str) -> list[int]:
        """Sizes of paths that are chained; none where the last step is a merge."""
        if plan == "incremental":
            return [1] * length
        if plan == "binary":
            return [1 << i for i in range(length.bit_length() - 1, -1, -1) if length >> i & 1]
        return [length // 2] * 2 if path_plan(length)[-1][0] == "double" else []

    def of(self, length: int, plan: str = "merge") -> DataFrame:
        k, parts = len(self.names), self._parts(length, plan)
        if not k or k ** (length + 1) >= 1 << 62 or length == 1 or len(parts) == 1:
            return self._rows(length, plan)
        sizes = parts or [max(n for step, n in path_plan(length) if step != "merge")]
        tables = [(self._power(n), n) for n in sizes]
        if any(df is None for df, _ in tables) or any(df.count() > SENT for df, _ in tables[1:]):
            return self._rows(length, plan)
        found = chained(*tables[0], tables[1:], k) if parts else merged(*tables[0], length, k)
        names = F.array(*map(F.lit, self.names))
        digit = lambda i: F.expr(f"cast((code div {k ** (length - i)}) % {k} + 1 as int)")
        code = F.concat_ws(" ", *(F.element_at(names, digit(i)) for i in range(length + 1)))
        return found.select(code.alias("code"), "embeddings", F.lit(1).cast("long").alias("transactions"), "min_image")

    def _rows(self, length: int, plan: str) -> DataFrame:
        tables = PathTables(self.graph, 1, Support.EMBEDDINGS, False)
        return summary({"merge": tables.of, "binary": tables.concat_binary, "incremental": tables.incremental}[plan](length))
