"""Quality rules: text counts and the perplexity of a modified Kneser-Ney model counted from the corpus.

The model's symbols are characters inside white-space words, so that one table serves every
language's open vocabulary: a word is four begin marks, its characters, and an end mark. A
symbol has 12 bits: code points under 2,048 stand for themselves, the rest share 2,048 folded
symbols. Five symbols make an exact 60-bit key, whose context is key >> 12 and whose suffix drops the
top 12 bits, so that all lower orders derive from the counts of the highest."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WordHash, chunks, id_back, id_in, splitmix, written

ORDER = 5
BITS = 12
ALPHABET = 1 << BITS
END = 1
#: Entries (12 bytes each) up to which the model is broadcast; a larger one is joined.
MODEL_ENTRIES = 8_000_000
#: Distinct words that a counting task holds before it emits their n-grams.
HELD_WORDS = 250_000
#: Band: quartiles of a language's documents, widened by this many interquartile ranges on either side.
UPPER_WIDTH, LOWER_WIDTH = 4.0, 4.0
#: Documents a language needs for bands of its own; others get the bands of all.
BAND_DOCUMENTS = 50
MIN_WORDS, MAX_REPEAT_PERCENT, WINDOW = 10, 20, 5
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"


def fold(code: np.ndarray) -> np.ndarray:
    code = code.astype(np.uint64)
    other = np.uint64(2048) + (splitmix(code) & np.uint64(2047))
    return np.where((code > 32) & (code < 2048), code, other)


def word_grams(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the order-5 n-grams of all words one after another, and the index of each one's word."""
    joined = "\x00" * (ORDER - 1) + ("\x01" + "\x00" * (ORDER - 1)).join(words) + "\x01"
    raw = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
    size = np.fromiter(map(len, words), np.int64, len(words))
    start = np.concatenate([[0], np.cumsum(size + ORDER)[:-1]])  # of each word's begin marks
    code, slot = fold(raw), np.zeros(len(raw), bool)
    for k in range(ORDER - 1):
        slot[start + k] = True
        code[start + k] = 0
    code[start + ORDER - 1 + size] = END
    at = np.flatnonzero(~slot)
    key = np.zeros(len(at), np.uint64)
    for k in range(ORDER - 1, -1, -1):
        key = (key << np.uint64(BITS)) | code[at - k]
    return key.astype(np.int64), np.repeat(np.arange(len(words)), size + 1)


def _count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    held: dict[str, Counter] = {}

    def emit() -> Iterator[pd.DataFrame]:
        for lang, words in held.items():
            names = [w.decode() for w in words]
            for at in range(0, len(names), 100_000):
                key, word = word_grams(names[at : at + 100_000])
                n = np.fromiter(words.values(), np.int64, len(words))[at : at + 100_000][word]
                order = np.argsort(key, kind="stable")
                key, n = key[order], n[order]
                first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
                yield pd.DataFrame({"lang": lang, "key": key[first], "n": np.add.reduceat(n, first)})
        held.clear()

    for batch in chunks(batches):
        for lang, text in zip(batch["lang"], batch["text"], strict=True):
            if words := text.encode().split():
                held.setdefault(lang, Counter()).update(words)
        if sum(map(len, held.values())) > HELD_WORDS:
            yield from emit()
    yield from emit()


def count_grams(docs: DataFrame) -> DataFrame:
    """(lang, key, n): order-5 counts over all rows of docs, which has lang and text without nulls."""
    emitted = docs.select("lang", "text").mapInPandas(_count, "lang string, key long, n long")
    return written(emitted.groupBy("lang", "key").agg(F.sum("n").alias("n")), "grams")


def _discounts(counts: DataFrame) -> DataFrame:
    """(lang, d1, d2, d3) by the closed form from counts of counts; where a count is missing, the discount is that of plain Kneser-Ney."""
    c = counts.groupBy("lang").agg(*(F.sum((F.col("n") == i).cast("long")).cast("double").alias(f"c{i}") for i in (1, 2, 3, 4)))
    y = F.when(F.col("c1") > 0, F.col("c1") / (F.col("c1") + 2 * F.col("c2"))).otherwise(0.5)

    def d(i: int) -> Column:
        # Held inside (0, i) as tiny corpora give ratios outside.
        raw = F.when(F.col(f"c{i}") > 0, i - (i + 1) * y * F.col(f"c{i + 1}") / F.col(f"c{i}")).otherwise(y)
        return F.least(F.lit(i - 0.01), F.greatest(F.lit(0.01), raw))

    return c.select("lang", d(1).alias("d1"), d(2).alias("d2"), d(3).alias("d3"))


def estimate(grams: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Interpolated modified Kneser-Ney probabilities of all orders.

    Returns probabilities (lang, order, key, logp) and back-off weights (lang, order, key, logw), where the order of a
    weight is that of the n-gram whose context the key is. Orders below the highest count distinct
    left neighbours, except for n-grams that start a word, which keep their counts."""
    levels = {ORDER: grams}
    for k in range(ORDER - 1, 0, -1):
        suffix = F.col("key").bitwiseAND(F.lit((1 << (BITS * k)) - 1))
        starts = F.shiftright(suffix, BITS * (k - 1)) == 0
        pick = levels[k + 1].select("lang", suffix.alias("key"), F.when(starts, F.col("n")).otherwise(1).alias("n"))
        levels[k] = written(pick.groupBy("lang", "key").agg(F.sum("n").alias("n")), f"level{k}")
    lower, tables, weights = None, [], []
    for k in range(1, ORDER + 1):
        rows = levels[k].join(F.broadcast(_discounts(levels[k])), "lang").withColumn("context", F.shiftright("key", BITS))
        off = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
        rows = rows.withColumn("off", off)
        context = rows.groupBy("lang", "context").agg(F.sum("n").alias("total"), F.sum("off").alias("kept"))
        context = written(context.select("lang", "context", "total", (F.col("kept") / F.col("total")).alias("gamma")), f"context{k}")
        rows = rows.join(context, ["lang", "context"])
        own = (F.col("n") - F.col("off")) / F.col("total")
        if lower is None:
            rows = rows.withColumn("p", own + F.col("gamma") / ALPHABET)
        else:
            rows = rows.withColumn("suffix", F.col("key").bitwiseAND(F.lit((1 << (BITS * (k - 1))) - 1)))
            rows = rows.join(lower, ["lang", "suffix"]).withColumn("p", own + F.col("gamma") * F.col("lower"))
        table = written(rows.select("lang", F.lit(k).alias("order"), "key", F.log("p").alias("logp")), f"p{k}")
        lower = table.select("lang", F.col("key").alias("suffix"), F.exp("logp").alias("lower"))
        tables.append(table)
        weights.append(context.select("lang", F.lit(k).alias("order"), F.col("context").alias("key"), F.log("gamma").alias("logw")))
    union = lambda parts: _union(parts)
    return union(tables), union(weights)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def entry_hash(lang: str, order: int, key: np.ndarray) -> np.ndarray:
    import xxhash

    salt = np.uint64(xxhash.xxh3_64_intdigest(f"{order}|{lang}".encode()))
    return splitmix(splitmix(key.astype(np.uint64)) ^ salt)


def _hashed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for frame in batches:
        for (lang, order), g in frame.groupby(["lang", "order"]):
            yield pd.DataFrame({"hash": entry_hash(lang, int(order), g["key"].to_numpy()).astype(np.int64), "value": g["value"].to_numpy(np.float32)})


def _as_arrays(key, frame: pd.DataFrame) -> pd.DataFrame:
    h = frame["hash"].to_numpy().astype(np.uint64)
    order = np.argsort(h)
    return pd.DataFrame({"part": [key[0]], "hashes": [h[order].tobytes()], "vals": [frame["value"].to_numpy(np.float32)[order].tobytes()]})


def _sorted_arrays(entries: DataFrame, value: str) -> tuple[np.ndarray, np.ndarray]:
    """Ranges of the hash are sorted in a task each, and come to the driver as bytes."""
    rows = entries.select("lang", "order", "key", F.col(value).cast("float").alias("value")).mapInPandas(_hashed, "hash long, value float")
    # The top hex digit of the unsigned hash: 16 ranges in order.
    parts = rows.withColumn("part", F.shiftrightunsigned("hash", 60)).groupBy("part").applyInPandas(_as_arrays, "part long, hashes binary, vals binary")
    got = sorted(parts.collect(), key=lambda r: r["part"])
    return np.frombuffer(b"".join(r["hashes"] for r in got), np.uint64), np.frombuffer(b"".join(r["vals"] for r in got), np.float32)


@dataclass
class HashArrays:
    """Sorted 64-bit hashes of (language, order, n-gram) and their values; the whole model in four arrays."""

    hashes: np.ndarray
    logp: np.ndarray
    weight_hashes: np.ndarray
    logw: np.ndarray

    @staticmethod
    def of(probabilities: DataFrame, weights: DataFrame) -> HashArrays:
        """Sorted on the executors; the driver gets 12 bytes an entry."""
        return HashArrays(*_sorted_arrays(probabilities, "logp"), *_sorted_arrays(weights, "logw"))

    @staticmethod
    def _find(hashes: np.ndarray, values: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(hashes):
            return np.zeros(len(wanted), bool), np.zeros(len(wanted), np.float32)
        at = np.minimum(np.searchsorted(hashes, wanted), len(hashes) - 1)
        hit = hashes[at] == wanted
        return hit, np.where(hit, values[at], np.float32(0))

    def score(self, lang: str, words: list[str]) -> np.ndarray:
        """Log-probability of each word, end mark included; unseen n-grams back off order by order."""
        if not words:
            return np.zeros(0)
        key, word = word_grams(words)
        uniq, back = np.unique(key, return_inverse=True)
        total, todo = np.zeros(len(uniq)), np.arange(len(uniq))
        for k in range(ORDER, 0, -1):
            gram = uniq[todo] & ((1 << (BITS * k)) - 1)
            hit, value = self._find(self.hashes, self.logp, entry_hash(lang, k, gram))
            total[todo[hit]] += value[hit]
            todo, gram = todo[~hit], gram[~hit]
            if not len(todo):
                break
            total[todo] += self._find(self.weight_hashes, self.logw, entry_hash(lang, k, gram >> BITS))[1]
        total[todo] += -math.log(ALPHABET)
        return np.bincount(word, weights=total[back], minlength=len(words))


def repeat_words(codes: np.ndarray, doc: np.ndarray, docs: int, window: int = WINDOW) -> np.ndarray:
    """For each document, its words inside windows of `window` words that occur twice or more in it."""
    n = len(codes) - window + 1
    if n <= 0:
        return np.zeros(docs, np.int64)
    with np.errstate(over="ignore"):
        h = np.zeros(n, np.uint64)
        for k in range(window):
            h = h * np.uint64(0x9E3779B97F4A7C15) + codes[k : k + n]
        whole = doc[:n] == doc[window - 1 :]
        h = splitmix(h) ^ splitmix(doc[:n].astype(np.uint64) + np.uint64(0xD1B54A32D192ED03))
    at = np.flatnonzero(whole)
    order = at[np.argsort(h[at], kind="stable")]
    same = h[order][1:] == h[order][:-1]
    found = np.zeros(len(codes) + 1, np.int64)
    hits = order[np.concatenate([[False], same]) | np.concatenate([same, [False]])] if len(order) else order
    np.add.at(found, hits, 1)
    np.add.at(found, hits + window, -1)
    covered = np.cumsum(found)[:-1] > 0
    return np.bincount(doc[covered], minlength=docs)


def dup_lines(text: bytes) -> int:
    lines = [x for x in text.split(b"\n") if x.strip()]
    return len(lines) - len(set(lines))


def _measure(model):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import xxhash

        arrays: HashArrays | None = model.value if model is not None else None
        hashes, scores = WordHash(), {}
        for batch in chunks(batches):
            texts = batch["text"].tolist()
            raw = [t.encode() for t in texts]
            words = [t.split() for t in raw]
            size = np.fromiter(map(len, words), np.int64, len(words))
            codes = np.concatenate([hashes.of(w) for w in words]) if len(words) else np.zeros(0, np.uint64)
            doc = np.repeat(np.arange(len(words)), size)
            same = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, raw)), np.int64).reshape(-1, 2)
            out = {
                "doc_id": batch["doc_id"].to_numpy(), "lang": batch["lang"].to_numpy(), "n_words": size,
                "word_chars": [len(t) - sum(t.count(c) for c in SPACES) for t in texts],
                "n_symbols": [sum(t.count(c) for c in SYMBOLS) for t in texts],
                "n_dup_lines": [dup_lines(t) for t in raw], "n_repeat_words": repeat_words(codes, doc, len(words)),
                "same1": same[:, 0], "same2": same[:, 1],
            }
            if arrays is not None:
                if sum(map(len, scores.values())) > 300_000:
                    scores = {}
                logp = []
                for lang, group in batch.groupby("lang", sort=False).indices.items():
                    own = scores.setdefault(lang, {})
                    fresh = list({w for i in group for w in words[i] if w not in own})
                    for at in range(0, len(fresh), 100_000):
                        part = fresh[at : at + 100_000]
                        own.update(zip(part, arrays.score(lang, [w.decode() for w in part]).tolist(), strict=True))
                    logp += [(i, math.fsum(map(own.__getitem__, words[i]))) for i in group]
                out["logp"] = [v for _, v in sorted(logp)]
            yield pd.DataFrame(out)

    return run


_BASE = "doc_id long, lang string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, same1 long, same2 long"


def _grams_by_doc(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in chunks(batches, most=500_000):
        for row, lang, text in zip(batch["row"], batch["lang"], batch["text"], strict=True):
            if words := Counter(text.encode().split()):
                key, word = word_grams([w.decode() for w in words])
                n = np.fromiter(words.values(), np.int64, len(words))[word]
                yield pd.DataFrame({"row": row, "lang": lang, "key": key, "n": n}).groupby(["row", "lang", "key"], as_index=False).sum()


def score_by_join(docs: DataFrame, probabilities: DataFrame, weights: DataFrame) -> DataFrame:
    """(row, logp) where the model is too large to broadcast: n-grams meet it order by order in joins. docs: row, lang, text."""
    left = written(docs.select("row", "lang", "text").mapInPandas(_grams_by_doc, "row long, lang string, key long, n long").withColumn("w", F.lit(0.0)), "doc-grams")
    parts = []
    for k in range(ORDER, 0, -1):
        gram = F.col("key").bitwiseAND(F.lit((1 << (BITS * k)) - 1))
        p = probabilities.where(F.col("order") == k).select("lang", F.col("key").alias("gram"), "logp")
        seen = left.withColumn("gram", gram).join(p, ["lang", "gram"], "left")
        parts.append(seen.where("logp is not null").select("row", (F.col("n") * (F.col("logp") + F.col("w"))).alias("v")))
        w = weights.where(F.col("order") == k).select("lang", F.col("key").alias("context"), "logw")
        rest = seen.where("logp is null").withColumn("context", F.shiftright("gram", BITS)).join(w, ["lang", "context"], "left")
        left = rest.select("row", "lang", "key", "n", (F.col("w") + F.coalesce("logw", F.lit(0.0))).alias("w"))
    parts.append(left.select("row", (F.col("n") * (F.col("w") - math.log(ALPHABET))).alias("v")))
    return _union(parts).groupBy("row").agg(F.sum("v").alias("logp"))


def judge_quality(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", lang: str = "lang", model_entries: int = MODEL_ENTRIES, upper: float = UPPER_WIDTH, lower: float = LOWER_WIDTH, count_once: bool = False) -> DataFrame:
    """Counts, perplexity and verdict of every row.

    Returns doc_id, lang, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
    nll (mean negative log-probability of a symbol; perplexity is exp(nll)), low, high, kept. A row is kept if it
    passes the base rules and low <= nll <= high, its language's band: the quartiles over the distinct
    texts that pass the base rules, widened by `lower` and `upper` interquartile ranges. A language with few such
    texts takes the band of all.

    Null texts have no words, null languages are 'und'. Repeated rows are judged each for itself. The model
    counts n-grams over all rows, or with `count_once` over a language's distinct texts, so that copies move neither it
    nor the bands. An empty table gives no rows. Extra columns are ignored."""
    spark = docs.sparkSession
    rows = docs.select(id_in(doc_id).alias("doc_id"), F.coalesce(F.col(lang), F.lit("und")).alias("lang"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    probabilities, weights = estimate(count_grams(rows.select("lang", "text").distinct() if count_once else rows))
    if probabilities.count() + weights.count() <= model_entries:
        model = spark.sparkContext.broadcast(HashArrays.of(probabilities, weights))
        measured = rows.mapInPandas(_measure(model), _BASE + ", logp double")
    else:
        numbered = written(rows.withColumn("row", F.monotonically_increasing_id()), "numbered")
        base = numbered.select(F.col("row").alias("doc_id"), "lang", "text").mapInPandas(_measure(None), _BASE).withColumnRenamed("doc_id", "row")
        base = base.join(score_by_join(numbered, probabilities, weights), "row", "left")
        measured = base.join(numbered.select("row", "doc_id"), "row").withColumn("logp", F.coalesce("logp", F.lit(0.0)))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    measured = measured.withColumn("base_failed", failed).withColumn("nll", F.when(F.col("n_words") > 0, -F.col("logp") / (F.col("word_chars") + F.col("n_words"))))
    measured = written(measured.drop("logp").withColumn("doc_id", id_back("doc_id")), "measured")
    # Copies of a text have one score, and count once.
    good = measured.where(~F.col("base_failed")).groupBy("lang", "same1", "same2").agg(F.min("nll").alias("nll"))
    # Grouping sets: a band for each language, and one (lang null) for all.
    quart = F.percentile_approx("nll", [0.25, 0.75], 10_000)
    bands = good.rollup("lang").agg(quart.alias("q"), F.count("*").alias("n")).withColumn("wide", F.col("q")[1] - F.col("q")[0])
    bands = bands.select("lang", "n", (F.col("q")[0] - lower * F.col("wide")).alias("low"), (F.col("q")[1] + upper * F.col("wide")).alias("high"))
    every = bands.where("lang is null").select(F.col("low").alias("low_all"), F.col("high").alias("high_all"))
    own = bands.where(F.col("lang").isNotNull() & (F.col("n") >= BAND_DOCUMENTS)).drop("n")
    limits = written(measured.select("lang").distinct().join(own, "lang", "left").join(F.broadcast(every), F.lit(True), "left"), "bands")
    limits = limits.select("lang", F.coalesce("low", "low_all").alias("low"), F.coalesce("high", "high_all").alias("high"))
    out = measured.drop("same1", "same2").join(limits, "lang", "left")
    return out.withColumn("kept", ~F.col("base_failed") & F.coalesce(F.col("nll").between(F.col("low"), F.col("high")), F.lit(False)))


def digest(judged: DataFrame) -> DataFrame:
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "lang", "nll", "low", "high")
