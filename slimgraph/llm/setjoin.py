"""Exact Jaccard join of word-shingle sets: fixed-size subsets for light sets, inverted lists for heavy ones."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import cache
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, Ids, WordHash, chunks, forget, id_back, packed, splitmix, text_columns, unpacked, written
from .components import ONE_TASK, connected_components

#: Links need 100 * intersection >= PERCENT * union.
PERCENT, SHINGLE = 85, 4
#: Sets above this size are never light; the boundary is chosen by cost at or below it.
MOST_LIGHT = 16
#: Shingles found in more prefixes than this go to the end of the order, the most frequent so many of them. The
#: order sets the work, never the result.
CROWDED, COMMON_SHINGLES = 24, 1_000_000
#: Buckets of a set's signature, which bounds an overlap from above.
SIGNATURE = 64
#: Buckets of the wide signature that stands for a set in a second test; the narrow one is blunt for long texts.
WIDE = 1024
#: A bucket with the largest count of its type may hold more.
FULL, WIDE_FULL = 65535, 255
#: Longer lists do not pair their members but go on to what these have beyond the list's smallest set.
LONG_LIST = 32
#: Sets in a block of a long list, and elements of them: two blocks meet in a task.
CELL_BLOCK, CELL_ELEMENTS = 1024, 1_000_000
#: Readings of inverted lists at most; and the least share by which the members of long lists fall from one to the next, else they are dealt into cells.
READINGS, SHRINK = 4, 0.5
#: Values in so many sets of a cell are counted by matrix products, over so many columns at once.
OFTEN, COLUMNS = 16, 4096
#: More ids than this are matched to texts by a shuffled join, not a broadcast.
BROADCAST_IDS = 2_000_000


def overlap_needed(a: int, b: int, percent: int = PERCENT) -> int:
    """Smallest intersection with which sets of sizes a and b link."""
    return -(-percent * (a + b) // (100 + percent))


def partners(n: int, percent: int = PERCENT) -> range:
    """Sizes that a set of size n can link with."""
    return range(-(-percent * n // 100), 100 * n // percent + 1)


def light_partners(n: int, boundary: int, percent: int = PERCENT) -> list[tuple[int, int]]:
    """(partner size, common subset size) for a light set; equal sets are classes already and need none."""
    sizes = [(t, overlap_needed(n, t, percent)) for t in partners(n, percent) if 0 < t <= boundary]
    return [(t, o) for t, o in sizes if not t == n == o]


def prefix_length(n: int, percent: int = PERCENT) -> int:
    """Of two linked sets in one order of elements, the first so many of each have an element in common."""
    return n - -(-percent * n // 100) + 1


def shingle_sets(texts: list[str], hashes: WordHash, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Distinct 64-bit hashes of the k-word shingles of all texts, sorted within each, and where each text's begin.

    A text of fewer words is one shingle, one without words has none."""
    words = [t.encode().lower().split() for t in texts]
    n = np.fromiter(map(len, words), np.int64, len(words))
    flat = hashes.of([w for ws in words for w in ws])
    first = np.concatenate([[0], np.cumsum(n)])
    h = np.full(max(0, len(flat) - k + 1), k, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(k):
            h = h * _MULTIPLIER + flat[i : i + len(h)]
        h = splitmix(h)
        parts, size = [], np.zeros(len(n) + 1, np.int64)
        for d in range(len(n)):
            if n[d] >= k:
                own = h[first[d] : first[d] + n[d] - k + 1]
                own.sort()
                own = own[np.concatenate([_TRUE, own[1:] != own[:-1]])]
            elif n[d]:
                one = np.full(1, n[d], np.uint64)
                for w in flat[first[d] : first[d + 1]]:
                    one = one * _MULTIPLIER + w
                own = splitmix(one)
            else:
                continue
            parts.append(own)
            size[d + 1] = len(own)
    return np.concatenate(parts) if parts else np.zeros(0, np.uint64), np.cumsum(size)


_MULTIPLIER, _TRUE = np.uint64(0x9E3779B97F4A7C15), np.ones(1, bool)


def _sums(values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Sum of each text's values, modulo 2**64."""
    with np.errstate(over="ignore"):
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values, dtype=np.uint64)])
        return (total[starts[1:]] - total[starts[:-1]]).astype(np.int64)


def signatures(values: np.ndarray, starts: np.ndarray) -> list[bytes]:
    """How many elements of each set fall into each of 64 buckets, two bytes each."""
    docs = len(starts) - 1
    row = np.repeat(np.arange(docs), np.diff(starts))
    held = np.bincount(row * SIGNATURE + (values >> np.uint64(58)).astype(np.int64), minlength=docs * SIGNATURE)
    body = np.minimum(held, FULL).astype("<u2").tobytes()
    return [body[i : i + 2 * SIGNATURE] for i in range(0, len(body), 2 * SIGNATURE)]


def wide_signature(s: np.ndarray) -> bytes:
    """How many elements of a set fall into each of 1,024 buckets, a byte each."""
    return np.minimum(np.bincount((s >> np.uint64(54)).astype(np.int64), minlength=WIDE), WIDE_FULL).astype("u1").tobytes()


def _profile(k: int, percent: int):
    """Per document: set size, a 128-bit fingerprint of the set and its signature; and, with n alone, a row for each element of its prefix by hash."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHash()
        for batch in chunks(batches):
            values, starts = shingle_sets(batch["text"].tolist(), hashes, k)
            ids, size = batch["doc_id"].to_numpy(), np.diff(starts)
            f1, f2, sign = _sums(values, starts), _sums(splitmix(values), starts), signatures(values, starts)
            yield pd.DataFrame({"doc_id": ids, "n": size, "f1": f1, "f2": f2, "signature": sign, "key": None})
            place = np.arange(len(values)) - np.repeat(starts[:-1], size)
            first = place < np.repeat(size + 1 + (-percent * size // 100), size)
            yield pd.DataFrame({"doc_id": np.repeat(ids, size)[first], "n": np.repeat(size, size)[first], "f1": None, "f2": None, "signature": None, "key": values[first].astype(np.int64)})

    return run


def _light_keys(k: int, percent: int, boundary: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHash()
        for batch in chunks(batches):
            keys, about = [np.zeros(0, np.int64)], []
            values, starts = shingle_sets(batch["text"].tolist(), hashes, k)
            for doc, a, b in zip(batch["doc_id"], starts[:-1], starts[1:], strict=True):
                n = int(b - a)
                if n <= boundary:
                    for other, size in light_partners(n, boundary, percent):
                        keys.append(subset_keys(values[a:b], min(n, other), max(n, other), size))
                        about.append((doc, n, int(n != other), len(keys[-1])))
            doc, n, side, times = np.array(about, np.int64).reshape(-1, 4).T
            yield pd.DataFrame({"key": np.concatenate(keys), "doc_id": np.repeat(doc, times), "n": np.repeat(n, times), "side": np.repeat(side, times)})

    return run


def _prefixes(k: int, percent: int, common):
    """(key, doc_id, n) for the prefix of each set in the order (common or not, hash)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        often, hashes = common.value, WordHash()
        for batch in chunks(batches):
            values, starts = shingle_sets(batch["text"].tolist(), hashes, k)
            size = np.diff(starts)
            parts = [prefix(values[a:b], often, prefix_length(int(b - a), percent)) for a, b in zip(starts[:-1], starts[1:], strict=True)]
            times = [len(x) for x in parts]
            key = np.concatenate(parts).astype(np.int64) if parts else np.zeros(0, np.int64)
            yield pd.DataFrame({"key": key, "doc_id": np.repeat(batch["doc_id"].to_numpy(), times), "n": np.repeat(size, times)})

    return run


def prefix(s: np.ndarray, often: np.ndarray, size: int) -> np.ndarray:
    """The first elements in the order (common or not, hash); s and often are sorted."""

    def common(part: np.ndarray) -> np.ndarray:
        return often[np.minimum(np.searchsorted(often, part), len(often) - 1)] == part

    if not len(often):
        return s[:size]
    head = s[: 2 * size]
    rare = head[~common(head)]
    if len(rare) < size:
        shared = common(s)
        rare = np.concatenate([s[~shared], s[shared]])
    return rare[:size]


@cache
def _left_out(n: int, size: int) -> np.ndarray:
    """Places of a set of n that its subsets of `size` leave out, a row for each subset. n is at most MOST_LIGHT, so the table is small."""
    return np.array(list(combinations(range(n), n - size)), np.int64).reshape(math.comb(n, size), n - size)


def subset_keys(s: np.ndarray, small: int, large: int, size: int) -> np.ndarray:
    """A key for each subset of `size` elements, good between sets of sizes small and large only."""
    salt = np.uint64(small * 1000 + large)
    with np.errstate(over="ignore"):
        mixed = splitmix(s ^ splitmix(np.array([salt]))[0])
        gone = mixed[_left_out(len(s), size)].sum(axis=1, dtype=np.uint64)
        return splitmix(mixed.sum(dtype=np.uint64) - gone).view(np.int64)


def choose_boundary(sizes: dict[int, int], list_length: float, percent: int = PERCENT, most: int = MOST_LIGHT) -> int:
    """The light-heavy boundary of least cost: rows of subset keys against rows of inverted lists and their expected partners."""

    def light(n: int, x: int) -> int:
        return sum(math.comb(n, size) for _, size in light_partners(n, x, percent))

    def cost(x: int) -> float:
        subsets = sum(c * light(n, x) for n, c in sizes.items() if n <= x)
        return subsets + sum(c * prefix_length(n, percent) * list_length for n, c in sizes.items() if 100 * n >= percent * (x + 1))

    return min(range(most + 1), key=cost)


def _sets(k: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHash()
        for batch in chunks(batches):
            values, starts = shingle_sets(batch["text"].tolist(), hashes, k)
            sets = [values[a:b] for a, b in zip(starts[:-1], starts[1:], strict=True)]
            yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "n": np.diff(starts), "elements": [s.tobytes() for s in sets], "wide": [wide_signature(s) for s in sets]})

    return run


def _possible(percent: int, kind: str = "<u2"):
    """Pairs whose signatures allow a link: an overlap is at most the sum of the buckets' minima."""
    full = np.iinfo(kind).max

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            if len(batch):
                a = np.frombuffer(b"".join(batch["x"]), kind).reshape(len(batch), -1)
                b = np.frombuffer(b"".join(batch["y"]), kind).reshape(len(batch), -1)
                total = a.sum(axis=1, dtype=np.int64) + b.sum(axis=1, dtype=np.int64)
                fits = (100 + percent) * np.minimum(a, b).sum(axis=1, dtype=np.int64) >= percent * total
                yield batch.loc[fits | (a == full).any(axis=1) | (b == full).any(axis=1), ["a", "b"]]

    return run


def _linked(percent: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            keep = []
            for x, y in zip(batch["x"], batch["y"], strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                same = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * same >= percent * (len(x) + len(y) - same))
            yield batch.loc[np.array(keep, bool), ["a", "b"]]

    return run


def _beyond(percent: int, common):
    """(list's smallest set a, member b) -> the prefix of b's elements that a does not have.

    With a partner no smaller than a, b needs `need` common elements outside a; so the first of them, in
    the common order, can be met without the last need - 1."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        often = common.value
        for batch in batches:
            keys, ids, sizes = [], [], []
            for b, x, y in zip(batch["b"], batch["x"], batch["y"], strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                rest = np.setdiff1d(y, x, assume_unique=True)
                need = max(1, overlap_needed(len(x), len(y), percent) - (len(y) - len(rest)), -(-percent * len(y) // 100) - (len(y) - len(rest)))
                if len(rest) >= need:
                    some = prefix(rest, often, len(rest) - need + 1)
                    keys.append(some.astype(np.int64))
                    ids += [b] * len(some)
                    sizes += [len(y)] * len(some)
            yield pd.DataFrame({"key": np.concatenate(keys) if keys else np.zeros(0, np.int64), "doc_id": ids, "n": sizes})

    return run


def overlaps(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of sets i < j, at [i, j]: values in many sets by matrix products over runs of columns, others by their pairs of sets."""
    m = len(sets)
    _, code, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    row = np.repeat(np.arange(m), [len(x) for x in sets])
    order = np.argsort(code, kind="stable")
    code, row = code[order], row[order]
    often = seen >= OFTEN
    same = np.zeros((m, m), np.float32)
    column, use = np.cumsum(often) - 1, often[code]
    c, r = column[code[use]], row[use]
    for start in range(0, int(often.sum()), COLUMNS):
        i, j = np.searchsorted(c, [start, start + COLUMNS])
        held = np.zeros((m, min(COLUMNS, int(c[j - 1]) + 1 - start)), np.float32)
        held[r[i:j], c[i:j] - start] = 1
        same += held @ held.T
    use = ~often[code] & (seen[code] > 1)
    c, r = code[use], row[use]
    for step in range(1, min(OFTEN - 1, len(c))):
        hit = c[step:] == c[:-step]
        same += np.bincount(r[:-step][hit] * m + r[step:][hit], minlength=m * m).reshape(m, m)
    return same


def _cell_partners(percent: int):
    """Of one cell the members that may link with one of another component: by sizes, signatures and bands."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("n", kind="stable")
        held = np.frombuffer(b"".join(frame["signature"]), "<u2").reshape(len(frame), -1)
        size, component, own = frame["n"].to_numpy(), frame["component"].to_numpy(), frame["own"].to_numpy()
        full, total = (held == FULL).any(axis=1), held.sum(axis=1, dtype=np.int64)
        may = np.zeros(len(frame), bool)
        for i in range(len(frame)):
            end = np.searchsorted(size, 100 * size[i] // percent, "right")
            # Both are visitors from the band below: they meet there.
            other = i + 1 + np.flatnonzero((component[i + 1 : end] != component[i]) & (own[i + 1 : end] | own[i]))
            fits = (100 + percent) * np.minimum(held[other], held[i]).sum(axis=1, dtype=np.int64) >= percent * (total[other] + total[i])
            other = other[fits | full[other] | full[i]]
            may[other] = True
            may[i] |= len(other) > 0
        return frame.loc[may, ["key", "band", "i", "j", "doc_id", "component"]]

    return run


def _cell_links(percent: int):
    """Links between components among the sets of one cell, enough to join what is linked."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        sets = [np.frombuffer(x, np.uint64) for x in frame["elements"]]
        size, component = np.array([len(x) for x in sets]), frame["component"].to_numpy()
        same = overlaps(sets)
        up = {c: c for c in component.tolist()}

        def top(c):
            while up[c] != c:
                up[c] = up[up[c]]
                c = up[c]
            return c

        ids, out = frame["doc_id"].tolist(), []
        for i in range(len(sets)):
            near = 100 * same[i, i + 1 :] >= percent * (size[i] + size[i + 1 :] - same[i, i + 1 :])
            for j in i + 1 + np.flatnonzero(near & (component[i + 1 :] != component[i])):
                x, y = top(component[i]), top(component[j])
                if x != y:
                    up[x] = y
                    out.append((min(ids[i], ids[j]), max(ids[i], ids[j])))
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return run


def _both(pairs: DataFrame, side: DataFrame, column: str) -> DataFrame:
    left = side.select(F.col("doc_id").alias("a"), F.col(column).alias("x"))
    right = side.select(F.col("doc_id").alias("b"), F.col(column).alias("y"))
    return pairs.join(left, "a").join(right, "b")


class Verifier:
    """Tests candidate pairs exactly: by signatures, then by sets, which are made from the texts of the documents in question only."""

    def __init__(self, rows: DataFrame, signatures: DataFrame, k: int, percent: int):
        self.rows, self.signatures, self.k, self.percent = rows, signatures, k, percent

    def with_sets(self, pairs: DataFrame) -> DataFrame:
        """pairs (a, b, ...), written, with both sets as x and y."""
        return _both(pairs, self.sets_of(pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))).distinct()), "elements")

    def sets_of(self, ids: DataFrame) -> DataFrame:
        """doc_id, n, elements, wide of the documents in ids (doc_id, distinct)."""
        wanted = Ids(written(ids, "set-ids"), BROADCAST_IDS).of(self.rows)
        return written(wanted.mapInPandas(_sets(self.k), "doc_id long, n long, elements binary, wide binary"), "sets")

    def cells(self, members: DataFrame) -> DataFrame:
        """Links inside lists too long to pair their members: (key, doc_id, n, component), distinct.

        Sets that can link are in one band of sizes or in neighbouring ones. A cell has the members of a band, and the
        band below as visitors; one of too many members or elements is cut into blocks, two of which make a cell.
        Cells see signatures first, and the sets of those members only that these leave a partner in another component."""
        width = math.log(100 / self.percent) * (1 + 1e-9)  # a little more, so that rounding sets no two that can link two bands apart
        own = members.withColumn("band", F.floor(F.log(F.col("n").cast("double")) / width)).withColumn("own", F.lit(True))
        both = own.unionByName(own.withColumn("band", F.col("band") + 1).withColumn("own", F.lit(False)))
        wide = both.groupBy("key", "band").agg(F.greatest(F.ceil(F.count("*") / CELL_BLOCK), F.ceil(F.sum("n") / CELL_ELEMENTS)).cast("long").alias("blocks"), F.max("own").alias("used"), F.min("component").alias("c0"), F.max("component").alias("c1"))
        dealt = both.join(wide.where("used and c0 <> c1").drop("used", "c0", "c1"), ["key", "band"]).withColumn("at", F.pmod(F.xxhash64("doc_id"), F.col("blocks")))
        dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
        dealt = dealt.select("key", "band", F.least("at", "other").alias("i"), F.greatest("at", "other").alias("j"), "doc_id", "n", "component", "own")
        shape = "key long, band long, i long, j long, doc_id long, component long"
        may = written(dealt.join(self.signatures, "doc_id").groupBy("key", "band", "i", "j").applyInPandas(_cell_partners(self.percent), shape), "cell-partners")
        sets = self.sets_of(may.select("doc_id").distinct()).select("doc_id", "elements")
        return written(may.join(sets, "doc_id").groupBy("key", "band", "i", "j").applyInPandas(_cell_links(self.percent), "a long, b long").distinct(), "cell-links")

    def links(self, pairs: DataFrame) -> DataFrame:
        """pairs: (a, b), distinct and written."""
        near = written(_both(pairs, self.signatures, "signature").mapInPandas(_possible(self.percent), "a long, b long"), "possible")
        sets = self.sets_of(near.select(F.col("a").alias("doc_id")).union(near.select(F.col("b").alias("doc_id"))).distinct())
        # Sets travel with their pairs, so a second test by wide signatures comes before.
        near = written(_both(near, sets, "wide").mapInPandas(_possible(self.percent, "u1"), "a long, b long"), "likely")
        found = written(_both(near, sets, "elements").mapInPandas(_linked(self.percent), "a long, b long"), "links")
        forget(sets)
        return found


def _fits(a: Column, b: Column, percent: int) -> Column:
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def _several(heavy: DataFrame) -> DataFrame:
    """The inverted lists (key, doc_id, n) of more than one member, written. Both sides of the join read one exchange."""
    dealt = heavy.select("key", "doc_id", "n").repartition("key")
    return written(dealt.join(dealt.groupBy("key").agg(F.count("*").alias("c")).where("c > 1").select("key"), "key"), "several")


def _read_lists(some: DataFrame, links: DataFrame, verifier: Verifier, percent: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Links and components after a reading of inverted lists (key, doc_id, n) of several members, and the members of long lists in which components still meet: (key, doc_id, n, component), the key being the smallest set."""
    # Of lists with the same members (the shingles of one passage, or of one pair of copies) one is read.
    mark = F.xxhash64("doc_id")
    each = some.groupBy("key").agg(F.min(F.struct("n", "doc_id")).alias("top"), F.count("*").alias("c"), F.bit_xor(mark).alias("f1"), F.sum(mark.cast("decimal(38,0)")).alias("f2"))
    once = each.groupBy("c", "f1", "f2").agg(F.min("key").alias("key"), F.min("top").alias("top"))
    shared = written(some.join(once.select("key", "top", "c"), "key"), "shared-lists")
    star = shared.where(F.col("doc_id") != F.col("top.doc_id")).where(_fits(F.col("n"), F.col("top.n"), percent))
    star = written(star.select(F.least("top.doc_id", "doc_id").alias("a"), F.greatest("top.doc_id", "doc_id").alias("b")).distinct(), "star-pairs")
    links = links.union(verifier.links(star))
    labels = connected_components(links, tag="star", one_task=ONE_TASK)

    member = shared.join(labels.withColumnsRenamed({"node": "doc_id"}), "doc_id", "left")
    member = written(member.select("key", "doc_id", "n", "c", "top", F.coalesce("component", "doc_id").alias("component")), "members")
    held = member.groupBy("key", "component").agg(F.count("*").alias("k"))
    most = held.groupBy("key").agg(F.max_by("component", F.struct("k", "component")).alias("main"), F.count("*").alias("parts")).where("parts > 1").select("key", "main")
    mixed = written(member.join(most, "key"), "mixed-lists")
    short, long = mixed.where(F.col("c") <= LONG_LIST), mixed.where(F.col("c") > LONG_LIST)
    minor = short.where("component <> main").select("key", F.col("doc_id").alias("x"), F.col("n").alias("nx"), F.col("component").alias("cx"))
    other = short.select("key", F.col("doc_id").alias("y"), F.col("n").alias("ny"), F.col("component").alias("cy"), (F.col("component") == F.col("main")).alias("in_main"))
    cross = minor.join(other, "key").where("cx <> cy and (in_main or x < y)").where(_fits(F.col("nx"), F.col("ny"), percent))
    cross = cross.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    cross = written(cross.join(star, ["a", "b"], "left_anti"), "cross-pairs")
    found = verifier.links(cross)
    # Long lists with one smallest set are one from here on: a document is in few of them, but in a list for each of its prefix's elements.
    long = written(long.select(F.col("top.doc_id").alias("key"), "doc_id", "n", "component").distinct(), "long-lists")
    if not found.isEmpty():
        links = links.union(found)
        labels = connected_components(links, tag="cross", one_task=ONE_TASK)
        long = written(long.drop("component").join(labels.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("key", "doc_id", "n", F.coalesce("component", "doc_id").alias("component")), "long-lists")
    return links, labels, long


def _read_all(some: DataFrame, links: DataFrame, verifier: Verifier, percent: int, common) -> DataFrame:
    """Components after all readings: what is long is read on while it shrinks, then dealt into cells."""
    before = math.inf
    for reading in range(READINGS):
        links, labels, long = _read_lists(some, links, verifier, percent)
        members = long.count()
        if not members:
            return labels
        if reading == READINGS - 1 or members > SHRINK * before:
            break
        before = members
        pairs = written(long.where("key <> doc_id").select(F.col("key").alias("a"), F.col("doc_id").alias("b")), "long-members")
        some = _several(written(verifier.with_sets(pairs).mapInPandas(_beyond(percent, common), "key long, doc_id long, n long").distinct(), "beyond"))
    found = verifier.cells(long)
    return labels if found.isEmpty() else connected_components(links.union(found), tag="cells", one_task=ONE_TASK)


def jaccard_components(docs: DataFrame, percent: int = PERCENT, shingle: int = SHINGLE, text: str = "text", doc_id: str = "doc_id", boundary: int | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id for every row: the smallest doc_id reachable by links.

    Two documents link when 100 * intersection >= percent * union of their sets of word shingles.

    Equal sets are one class first, by size and 128-bit fingerprint. Sets up to the boundary are light: each
    emits its subsets of the size that a link with a partner size needs, and sets with a subset in
    common are linked without further test. The others are heavy: the prefixes of their elements, in one order, go into
    inverted lists, and every link has a list in common.

    A list is read in rounds, so that none emits all its pairs and no link that could join two components is skipped.
    First every member is tested against the list's smallest set r, which joins most of a large group with as
    many tests as members. Then, in short lists, only members outside the list's largest
    component meet the members of other components. In long lists: if x does not link with r, and v is no smaller than r, an overlap of
    x and v inside r alone would be too small for a link; so x and v share an element that r has not, and they meet in the
    lists of such elements, which are read in the same way, as long as what is long falls by half. The rest is dealt into
    cells of near sizes and bounded blocks, which give no pairs but a spanning set of links.

    Rows without words have an empty set and are their own component, as are null texts. Repeated rows have equal
    sets; rows that repeat an id with different texts join their components. Extra columns are ignored, and an empty
    table gives no rows. Rows with a null id are left alone: their component is null."""
    spark = docs.sparkSession
    everything = text_columns(docs, text, doc_id)
    rows = everything.where(F.col("doc_id") != NULL_ID)
    shape = "doc_id long, n long, f1 long, f2 long, signature binary, key long"
    profile = written(everything.mapInPandas(_profile(shingle, percent), shape), "profile")
    sizes = written(profile.where("key is null").select("doc_id", "n", "f1", "f2", "signature"), "sizes")
    sets = written(sizes.where((F.col("n") > 0) & (F.col("doc_id") != NULL_ID)).groupBy("n", "f1", "f2").agg(F.min("doc_id").alias("rep")), "classes")
    ids = Ids(written(sets.select(F.col("rep").alias("doc_id")).distinct(), "reps"), BROADCAST_IDS)
    if boundary is None:
        counted = {r["n"]: r["count"] for r in sets.where(F.col("n") <= 2 * MOST_LIGHT).groupBy("n").count().collect()}
        lists = ids.of(profile.where(F.col("key").isNotNull() & (F.col("n") <= 2 * MOST_LIGHT))).groupBy("key").count()
        met = lists.agg((F.sum(F.col("count") * F.col("count")) / F.sum("count")).alias("met")).first()["met"]
        boundary = choose_boundary(counted, met or 1.0, percent)

    # Light: all of a key are linked through each other, if both sides are there or the sizes are equal.
    short = Ids(written(sets.where(F.col("n") <= boundary).select(F.col("rep").alias("doc_id")).distinct(), "light-ids"), BROADCAST_IDS)
    light = written(short.of(rows).mapInPandas(_light_keys(shingle, percent, boundary), "key long, doc_id long, n long, side int"), "light")
    sides = light.groupBy("key").agg(F.min("doc_id").alias("low"), F.count("*").alias("c"), F.min("n").alias("n0"), F.max("n").alias("n1"), F.max("side").alias("side"))
    good = sides.where("c > 1 and (n0 < n1 or side = 0)")
    edges = light.join(good.select("key", "low"), "key").where("doc_id <> low").select(F.col("low").alias("a"), F.col("doc_id").alias("b"))

    # Heavy: prefixes by hash first; elements that crowd a list go to the end of the order, and the prefixes that had them are made anew.
    # Other prefixes are the same in either order.
    heavy = ids.of(profile.where("key is not null")).where(100 * F.col("n") >= percent * (boundary + 1)).select("key", "doc_id", "n")
    crowded = written(heavy.groupBy("key").agg(F.count("*").alias("c")).where(F.col("c") > CROWDED), "crowded")
    often = unpacked(packed(crowded.orderBy(F.desc("c"), "key").limit(COMMON_SHINGLES).select("key"))).view(np.uint64)
    common = spark.sparkContext.broadcast(np.sort(often))
    if len(often):
        again = Ids(written(heavy.join(crowded.orderBy(F.desc("c"), "key").limit(COMMON_SHINGLES), "key", "left_semi").select("doc_id").distinct(), "crowded-docs"), BROADCAST_IDS)
        anew = written(again.of(rows).mapInPandas(_prefixes(shingle, percent, common), "key long, doc_id long, n long"), "prefixes-anew")
        heavy = again.none_of(heavy).unionByName(anew)

    same_id = sizes.where(F.col("doc_id") != NULL_ID).join(sets, ["n", "f1", "f2"]).where("doc_id <> rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))
    verifier = Verifier(rows, ids.of(sizes).select("doc_id", "signature"), shingle, percent)
    links = written(edges.union(same_id).distinct(), "links")
    several = _several(heavy)
    forget(profile, light, *([anew] if len(often) else []))
    labels = _read_all(several, links, verifier, percent, common)
    out = sizes.join(labels.withColumnRenamed("node", "doc_id"), "doc_id", "left")
    return out.select(id_back("doc_id"), F.col("n").alias("n_shingles"), id_back(F.coalesce("component", "doc_id")).alias("component_id"))
