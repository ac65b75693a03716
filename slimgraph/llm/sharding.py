"""Shards of near-equal bytes by histogram sort."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window as W

from .common import written

SHARDS = 8
#: Of a shard's bytes: how far a boundary may lie from its place.
TOLERANCE = 0.01
#: Hex digits that a round adds to a probe: 4,096 candidate boundaries in each open interval.
DIGITS = 3
KEY_DIGITS = 48
#: Sorts after every hex digit: probe + ABOVE is the end of a probe's interval.
ABOVE = "g"
#: Rows that a task sorts; a run of the key order is cut by so many digits that more have one prefix only if their texts are equal.
BUCKET_ROWS = 200_000
#: More crowded prefixes, or more buckets, than this are joined by shuffle, not broadcast.
BROADCAST_BUCKETS = 100_000


def sort_key(text: Column, doc_id: Column) -> Column:
    """48 hex digits: md5 of the text, then a hash of the id, so that equal texts are neighbours and any group can be split."""
    return F.concat(F.md5(F.coalesce(text, F.lit("")).cast("binary")), F.lpad(F.lower(F.hex(F.xxhash64(doc_id))), 16, "0"))


def find_splitters(keys: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE, digits: int = DIGITS) -> list[str]:
    """Boundary prefixes, shards - 1 of them: a row belongs to the shard that counts the boundaries at or below its key.

    keys: (key, size). Every round counts the exact bytes below each candidate boundary inside the
    open intervals, one partial aggregate with at most 16**digits rows an interval. A boundary is
    settled when the nearest candidate is within tolerance, or when the key has no digits left."""
    total = keys.agg(F.sum("size")).head()[0] or 0
    slack = tolerance * total / shards
    open_ = {k: ("", 0) for k in range(1, shards)} if total else {}  # boundary -> (interval's prefix, bytes below it)
    settled, depth = {}, 0
    while open_:
        length = min(KEY_DIGITS, depth + digits)
        prefixes = sorted({p for p, _ in open_.values()})
        inside = keys if depth == 0 else keys.where(F.substring("key", 1, depth).isin(prefixes))
        counts: dict[str, list[tuple[str, int]]] = {p: [] for p in prefixes}
        for probe, size in inside.groupBy(F.substring("key", 1, length).alias("probe")).agg(F.sum("size").alias("size")).collect():
            counts[probe[:depth]].append((probe, size))
        further = {}
        for k, (prefix, below) in open_.items():
            want = k * total / shards
            for probe, size in sorted(counts[prefix]):
                if below + size > want:
                    break
                below += size
            # The boundary's place is inside this probe; its two ends are the nearest candidates.
            away, cut = min((want - below, probe), (below + size - want, probe + ABOVE))
            if away <= slack or length == KEY_DIGITS:
                settled[k] = cut
            else:
                further[k] = (probe, below)
        open_, depth = further, length
    return [settled[k] for k in sorted(settled)]


def bucket_digits(rows: int) -> int:
    """Digits with which uniform keys give buckets of a quarter of BUCKET_ROWS at most, on average."""
    return min(KEY_DIGITS - 32, max(DIGITS, math.ceil(math.log(max(1, 4 * rows / BUCKET_ROWS), 16))))


def shard_documents(docs: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Deal rows into `shards` runs of near-equal bytes in the order of sort_key.

    Returns doc_id, size (UTF-8 bytes of the text plus 1), text_crc32, shard, slot (the row's
    place in its shard, gapless from 0). Boundaries come from find_splitters, so a shard misses
    its share by at most twice the tolerance. Groups of equal texts stay together unless a boundary
    can only be met inside one. The rows are exchanged once, by (shard, probe interval); slots
    are an interval's offset, known from exact counts, plus the place in the interval.

    A null text has no bytes; a null id is hashed like any value. Repeated rows count each for
    itself. An empty table gives no rows."""
    base = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    keys = base.select(
        "doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"), sort_key(F.col("text"), F.col("doc_id")).alias("key"),
    )
    keys = written(keys, "keys")
    splitters = find_splitters(keys.select("key", "size"), shards, tolerance)
    shard = sum((F.when(F.col("key") >= F.lit(s), 1).otherwise(0) for s in splitters), F.lit(0)).cast("int")
    digits = bucket_digits(keys.count())
    prefix = F.substring("key", 1, digits)
    # Prefixes with too many rows are those of texts with many copies: these are cut by the digits of their ids' hashes, too.
    crowded = written(keys.groupBy(prefix.alias("prefix")).agg(F.count("*").alias("rows")).where(F.col("rows") > BUCKET_ROWS), "crowded")
    most = crowded.agg(F.max("rows").alias("most"), F.count("*").alias("n")).head()
    dealt = keys.withColumn("shard", shard).withColumn("prefix", prefix).withColumn("bucket", prefix)
    if most["n"]:
        longer = crowded.select("prefix", F.lit(32 + bucket_digits(most["most"])).alias("longer"))
        dealt = dealt.join(F.broadcast(longer) if most["n"] <= BROADCAST_BUCKETS else longer, "prefix", "left")
        dealt = dealt.withColumn("bucket", F.coalesce(F.expr("substring(key, 1, longer)"), F.col("prefix"))).drop("longer")
    # An interval's rows are counted by bucket, and the buckets' by their first digits, so that no task sums up all buckets of a shard.
    counts = written(dealt.groupBy("shard", "bucket").agg(F.count("*").alias("n")).withColumn("head", F.substring("bucket", 1, DIGITS)), "buckets")
    ahead = lambda *by: F.coalesce(F.sum("n").over(W.partitionBy(*by).orderBy("at").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    heads = counts.groupBy("shard", "head").agg(F.sum("n").alias("n")).withColumn("at", F.col("head")).select("shard", "head", ahead("shard").alias("above"))
    inner = counts.withColumn("at", F.col("bucket")).select("shard", "head", "bucket", ahead("shard", "head").alias("within"))
    starts = written(inner.join(heads, ["shard", "head"]).select(F.col("shard").alias("s"), F.col("bucket").alias("b"), (F.col("above") + F.col("within")).alias("first")), "starts")
    place = F.row_number().over(W.partitionBy("shard", "bucket").orderBy("key", "doc_id"))
    ranked = dealt.withColumn("place", place)
    small = starts.count() <= BROADCAST_BUCKETS
    joined = ranked.join(F.broadcast(starts) if small else starts, (F.col("shard") == F.col("s")) & (F.col("bucket") == F.col("b")))
    return joined.select("doc_id", "size", "text_crc32", "shard", (F.col("first") + F.col("place") - 1).cast("long").alias("slot"))


def digest(sharded: DataFrame) -> DataFrame:
    """The contract's columns; boundaries are found anew for another count of shards, so grown_shard is null."""
    return sharded.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast(T.IntegerType()).alias("grown_shard"))
