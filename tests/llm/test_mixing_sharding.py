import hashlib
import math
import random
import re
import zlib
from collections import defaultdict
from fractions import Fraction

import pytest

from slimgraph.llm import mixing, queries, sharding


def water(budget, children):
    """children: name -> (capacity, weight); shares by weight, the excess of the short ones goes to siblings."""
    grant, live = {}, dict(children)
    while live:
        rate = Fraction(max(0, budget - sum(grant.values())), sum(w for _, w in live.values()))
        short = {k: c for k, (c, w) in live.items() if c <= rate * w}
        if not short:
            return grant | {k: math.floor(rate * w) for k, (_, w) in live.items()}
        grant |= short
        live = {k: v for k, v in live.items() if k not in short}
    return grant


def brute_mix(rows, budget, weights, epochs, seed=mixing.SEED):
    leaves = defaultdict(int)
    for _, *leaf, n in rows:
        leaves[tuple(leaf)] += n

    def down(prefix, amount):
        depth = len(prefix)
        if depth == 3:
            return {prefix: amount}
        names = {k[depth] for k in leaves if k[:depth] == prefix}
        children = {x: (sum(v for k, v in leaves.items() if k[: depth + 1] == (*prefix, x)) * epochs, weights.get(mixing.LEVELS[depth], {}).get(x, 1)) for x in names}
        out = {}
        for x, g in water(amount, children).items():
            out |= down((*prefix, x), g)
        return out

    quotas, out = down((), budget), []
    for leaf, quota in quotas.items():
        own = [(i, n) for i, *k, n in rows if tuple(k) == leaf]
        full, rest = divmod(quota, leaves[leaf])
        own.sort(key=lambda r: (hashlib.md5(f"{seed}|{full}|{'' if r[0] is None else r[0]}".encode()).hexdigest(), r[0] is not None, r[0] or 0, r[1]))
        for i, n in own:
            part = min(n, rest)
            rest -= part
            out.append((i, *leaf, n, quota, full, full * n + part))
    return sorted(out, key=str)


@pytest.mark.parametrize("fraction,epochs", [(0.6, 2), (0.05, 1), (1.7, 3), (0.0, 1), (5.0, 2)])
def test_mix_equals_brute_force(spark, small, fraction, epochs):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    got = mixing.mix_sources(docs, fraction=fraction, weights=queries.MIX_WEIGHTS, max_epochs=epochs, domain=queries.source_domain()).collect()
    rows = [(r["doc_id"], f"d{int(r['source'][3:]) % 3}", r["lang"], r["source"], len(re.findall(mixing.WORDS, r["text"] or "")) + 1) for r in docs.collect()]
    assert sorted(map(tuple, got), key=str) == brute_mix(rows, int(sum(r[-1] for r in rows) * fraction), queries.MIX_WEIGHTS, epochs)


def test_shortage_goes_to_siblings_first(spark):
    rows = [(i, "a " * 9, "en", "small", 1) for i in range(2)] + [(10 + i, "a " * 9, "en", "big", 1) for i in range(50)] + [(100 + i, "a " * 9, "fr", "far", 1) for i in range(50)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = {r["source"]: r["quota"] for r in mixing.mix_sources(docs, budget=400, max_epochs=1).select("source", "quota").distinct().collect()}
    assert got == {"small": 20, "big": 180, "far": 200}


def test_mix_odd_rows(odd_docs, no_docs):
    got = mixing.mix_sources(odd_docs, fraction=0.5, domain=queries.source_domain()).collect()
    assert len(got) == 11 and {r["language"] for r in got} == {"none", "en", "de", "fr", "xx"} and all(0 <= r["taken_tokens"] <= r["n_tokens"] for r in got)
    assert mixing.mix_sources(no_docs, fraction=0.5).count() == 0


def check_shards(docs, got, shards=8, tolerance=sharding.TOLERANCE):
    texts = sorted((r["doc_id"] if r["doc_id"] is not None else -1, len((r["text"] or "").encode()) + 1, zlib.crc32((r["text"] or "").encode())) for r in docs)
    assert sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["size"], r["text_crc32"]) for r in got) == texts
    slots, size = defaultdict(list), defaultdict(int)
    for r in got:
        slots[r["shard"]].append(r["slot"])
        size[r["shard"]] += r["size"]
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    largest = max((r["size"] for r in got), default=0)
    for s in size.values():
        assert abs(s - sum(size.values()) / shards) <= max(2 * largest, 2 * tolerance * sum(size.values()) / shards)
    return slots


def test_shards(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert len(check_shards(docs.collect(), sharding.shard_documents(docs).collect())) == 8


def test_a_third_of_equal_texts(spark, monkeypatch):
    monkeypatch.setattr(sharding, "BUCKET_ROWS", 50)
    rows = [(i, "same text " * 20) for i in range(2000)] + [(10_000 + i, f"text {i} " * 20) for i in range(4000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sharding.shard_documents(docs).collect()
    check_shards(docs.collect(), got)
    order = sorted(got, key=lambda r: (r["shard"], r["slot"]))
    keys = [hashlib.md5(dict(rows)[r["doc_id"]].encode()).hexdigest() for r in order]
    assert keys == sorted(keys)  # one sorted run over all shards


def test_shard_odd_rows(odd_docs, no_docs):
    check_shards(odd_docs.collect(), sharding.shard_documents(odd_docs, shards=3).collect(), 3)
    assert sharding.digest(sharding.shard_documents(no_docs)).count() == 0


def test_buckets_stay_small(spark, monkeypatch):
    """Buckets of ten rows: one text has a third of all rows, and slots go on through the buckets that its copies are dealt into."""
    monkeypatch.setattr(sharding, "BUCKET_ROWS", 10)
    r = random.Random(3)
    docs = spark.createDataFrame([(i, "copy" if i % 3 == 0 else f"text {r.random()} " * r.randrange(1, 9)) for i in range(900)], "doc_id long, text string")
    seen, written = {}, sharding.written
    monkeypatch.setattr(sharding, "written", lambda df, tag: seen.setdefault(tag, written(df, tag)))
    check_shards(docs.collect(), sharding.shard_documents(docs, shards=3).collect(), 3)
    assert seen["crowded"].count() == 1 and seen["buckets"].agg({"n": "max"}).head()[0] <= 10


def test_bucket_digits():
    assert [sharding.bucket_digits(n) for n in (0, 10**6, 10**9, 10**12, 10**30)] == [3, 3, 4, 7, 16]
