"""Personal data and the terms that give it away: patterns, corpus co-occurrence, sanitised texts."""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator, Mapping

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Ids, chunks, id_back, numbered, text_columns, written

#: Words on either side of a mention that count as its context; None is the whole document.
CONTEXT_WORDS = None
#: Different texts that a term must share with an entity.
MIN_TEXTS = 1
#: Log-likelihood ratio that chance exceeds in one of a thousand pairs.
SIGNIFICANT = 10.83
#: Different terms that a counting task holds before it emits them.
HELD_TERMS = 200_000
#: Share of an entity's information that a term may give away.
THRESHOLD = 0.95
#: More terms than this are joined to texts, not held by the driver and every worker; groups of copies likewise.
BLOCK_TERMS = 100_000
#: 64-bit words of the filter of terms that comes before that join, and parts in which the driver takes them.
FILTER_WORDS, FILTER_PARTS = 1 << 19, 8
#: Copies of texts, as rows, that are taken out by broadcast.
BROADCAST_COPIES = 2_000_000
#: Shortest stem that stands for a term.
STEM = 3

#: Ends a stem that stands for a term.
FAMILY = "\u2026"

KINDS = ("email", "ip", "card", "phone", "term")
MASKS = {"email": "[EMAIL]", "ip": "[IP]", "card": "[CARD]", "phone": "[PHONE]", "term": "[TERM]"}

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A run of digits that fails from its start fails from inside, too, hence the look-behind.
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGITS = re.compile(r"[^0-9]")
_HAS_DIGIT = re.compile(r"[0-9]")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_EDGE = ".,;:!?\"'()[]{}<>«»„“”‘’¿¡…"

Span = tuple[int, int, str]


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from each @ backwards so that long runs are read once."""
    pos, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > pos and text[start - 1] in _LOCAL:
            start -= 1
        match = _EMAIL.match(text, start) if start < at else None
        if match:
            yield match.span()
            pos = match.end()
            at = text.find("@", pos)
        else:
            pos = at + 1
            at = text.find("@", pos)


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def ips(text: str) -> Iterator[tuple[int, int]]:
    pos = 0
    while match := _IP.search(text, pos):
        pos = match.end()
        if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in match.group().split(".")):
            yield match.span()


def base_spans(text: str) -> list[Span]:
    """(start, end, kind) of all kinds but terms, in the order of start and kind; code points, end exclusive."""
    found: list[Span] = []
    if "@" in text:
        found += [(a, b, "email") for a, b in emails(text)]
    if _HAS_DIGIT.search(text):
        if "." in text:
            found += [(a, b, "ip") for a, b in ips(text)]
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 12 and 12 <= len(d := _DIGITS.sub("", m.group())) <= 19 and luhn(d):
                found.append((m.start(), m.end(), "card"))
        if "+" in text:
            for m in _PHONE.finditer(text):
                if 9 <= len(_DIGITS.sub("", m.group())) <= 15:
                    found.append((m.start(), m.end(), "phone"))
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def entity_of(text: str, span: Span) -> str:
    """One name for all spellings of a value."""
    value = text[span[0] : span[1]]
    return f"{span[2]}:{value.lower() if span[2] in ('email', 'ip') else _DIGITS.sub('', value)}"


def term_of(word: str) -> str:
    return word.strip(_EDGE).lower()


def is_term(term: str) -> bool:
    """Whatever is left of a word without the marks around it."""
    return term != ""


def _beside(width: int | None):
    """Of distinct texts: (entity, term, texts) for the terms beside each entity, and with '' for the entity alone."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in chunks(batches):
            rows = []
            for text in batch["text"]:
                spans = base_spans(text)
                if not spans:
                    continue
                words = [(m.start(), m.end()) for m in _WORD.finditer(text)]
                starts = [w[0] for w in words]
                places = [_outside(starts, words, span) for span in spans]
                # Words that touch a value are part of it, not evidence for it or another.
                taken = {i for first, last in places for i in range(first, last)}
                terms = [term_of(text[a:b]) if i not in taken else "" for i, (a, b) in enumerate(words)]
                near: dict[str, set[str]] = {}
                for span, (first, last) in zip(spans, places, strict=True):
                    beside = terms if width is None else terms[max(0, first - width) : first] + terms[last : last + width]
                    near.setdefault(entity_of(text, span), set()).update(filter(is_term, beside))
                rows += [(e, t, 1) for e, found in near.items() for t in found | {""}]
            yield pd.DataFrame(rows, columns=["entity", "term", "texts"])

    return run


class Terms(dict):
    """word -> its term, kept for words seen lately."""

    def __missing__(self, word: str) -> str:
        if len(self) >= HELD_TERMS:
            self.clear()
        value = self[word] = term_of(word)
        return value


def _term_texts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """(term, texts): distinct texts that have each term, summed up as long as HELD_TERMS allows."""
    terms, held = Terms(), Counter()
    frame = lambda: pd.DataFrame(list(held.items()), columns=["term", "texts"])
    for batch in chunks(batches):
        for text in batch["text"]:
            held.update({terms[w] for w in set(_WORD.findall(text))} - {""})
        if len(held) > HELD_TERMS:
            yield frame()
            held.clear()
    yield frame()


def distinct_texts(rows: DataFrame) -> tuple[DataFrame, int]:
    """(row, text) of the first row of each text, and how many there are; texts are told apart by digests, and are not shuffled."""
    base = numbered(rows, ["text"])
    marks = base.select("row", F.md5("text").alias("mark"))
    groups = marks.groupBy("mark").agg(F.min("row").alias("first"), F.count("*").alias("c"))
    copied = written(groups.where("c > 1"), "copied")
    found = copied.agg(F.count("*").alias("groups"), F.coalesce(F.sum("c"), F.lit(0)).alias("rows")).head()
    side = copied.select("mark", "first")
    again = written(marks.join(F.broadcast(side) if found["groups"] <= BLOCK_TERMS else side, "mark").where("row <> first").select("row"), "copies")
    once = Ids(again, BROADCAST_COPIES).none_of(base)
    return once, base.count() - found["rows"] + found["groups"]


def _outside(starts: list[int], words: list[tuple[int, int]], span: Span) -> tuple[int, int]:
    """Indices of the first word that touches the span and of the first one behind it."""
    from bisect import bisect_left

    first = bisect_left(starts, span[0])
    if first and words[first - 1][1] > span[0]:
        first -= 1
    return first, bisect_left(starts, span[1])


def _likelihood(both: Column, one: Column, other: Column, n: Column) -> Column:
    """Log-likelihood ratio of a two-by-two table against independence."""
    part = lambda k, a, b: F.when(k > 0, k * F.log(k * n / (a * b))).otherwise(0.0)
    return 2 * (part(both, one, other) + part(one - both, one, n - other) + part(other - both, n - one, other) + part(n - one - other + both, n - one, n - other))


def disclosing_terms(rows: DataFrame, context: int | None = CONTEXT_WORDS, min_texts: int = MIN_TEXTS, threshold: float = THRESHOLD) -> DataFrame:
    """(term, entity, share): terms that give away more than `threshold` of an entity's information.

    rows: (doc_id, text). An entity is one personal value; n(e) and n(t, e) are the distinct texts that mention it, and
    that also have t, within `context` words of a mention or anywhere; n(t) are all distinct texts that have t. The
    pointwise mutual information log(n(t,e) n / (n(t) n(e))) is what t tells about e, and
    log(n / n(e)) is all there is to tell; share is their ratio. An entity may have a single text. In place of
    a number of texts, a pair must be more than chance by its likelihood ratio, which a single shared text
    is from some hundred texts on; `min_texts` asks for more."""
    return _judged(rows, context, min_texts, threshold)[0].select("term", "entity", "share")


def general_names(found: DataFrame, counted: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(term, general): for each disclosing term the longest stem that tells no more than allowed, or null.

    counted: (term, texts) of all terms. A stem stands for all terms that begin with it, so as many texts have it as have
    any one of them. From n(stem) >= n(t) of its most frequent term t, the share that it tells of entity e is at most log(n / n(t)) / log(n / n(e));
    a stem is good if that is at most the threshold for every entity the term discloses."""
    own = found.groupBy("term").agg(F.max("entity_texts").alias("entity_texts"), F.max("n").alias("n"))
    stems = lambda df: df.withColumn("stem", F.explode(F.expr(f"transform(sequence({STEM}, char_length(term) - 1), k -> substring(term, 1, k))")))
    mine = stems(own.where(F.char_length("term") > STEM))
    # One text is too few for any stem, as n / n(t) is to be below n / n(e).
    every = counted.where((F.col("texts") > 1) & (F.char_length("term") >= STEM)).select("term", "texts")
    every = every.withColumn("stem", F.explode(F.expr(f"transform(sequence({STEM}, char_length(term)), k -> substring(term, 1, k))")))
    held = every.groupBy("stem").agg(F.max("texts").alias("texts"))
    good = mine.join(held, "stem").where(F.log(F.col("n") / F.col("texts")) <= threshold * F.log(F.col("n") / F.col("entity_texts")))
    best = good.groupBy("term").agg(F.max_by("stem", F.char_length("stem")).alias("stem"))
    return own.join(best, "term", "left").select("term", F.concat("stem", F.lit(FAMILY)).alias("general"))


def _judged(rows: DataFrame, context: int | None, min_texts: int, threshold: float) -> tuple[DataFrame, DataFrame]:
    """Disclosing terms with their counts, and the counts of all terms."""
    texts, n = distinct_texts(rows)
    beside = texts.mapInPandas(_beside(context), "entity string, term string, texts long")
    counted = written(beside.groupBy("entity", "term").agg(F.sum("texts").alias("texts")), "pair-counts")
    every = written(texts.mapInPandas(_term_texts, "term string, texts long").groupBy("term").agg(F.sum("texts").alias("texts")), "term-counts")
    entity = counted.where("term = ''").select("entity", F.col("texts").alias("entity_texts"))
    term = every.select("term", F.col("texts").alias("term_texts"))
    pairs = counted.where(f"term <> '' and texts >= {int(min_texts)}").select("entity", "term", F.col("texts").alias("both"))
    judged = pairs.join(entity, "entity").join(term, "term").where(F.col("entity_texts") < n)
    told = F.log(F.col("both") * n / (F.col("term_texts") * F.col("entity_texts")))
    judged = judged.withColumn("share", told / F.log(F.lit(float(n)) / F.col("entity_texts")))
    sure = _likelihood(F.col("both"), F.col("entity_texts"), F.col("term_texts"), F.lit(float(n))) >= SIGNIFICANT
    known = judged.where((F.col("share") >= threshold) & sure).select("term", "entity", "share", "term_texts", "entity_texts", F.lit(float(n)).alias("n"))
    return written(known, "disclosing"), every


def sanitise(text: str, spans: list[Span], general: Mapping[str, str | None]) -> str:
    """Personal values give way to their kind; terms to their general name, or to a mark where there is none. Of overlapping spans the outer union is replaced once."""
    out, pos, i = [], 0, 0
    while i < len(spans):
        start, end, kind = spans[i]
        value = text[start:end]
        i += 1
        while i < len(spans) and spans[i][0] < end:
            end = max(end, spans[i][1])
            i += 1
        out += [text[pos:start], general.get(value.lower()) or MASKS[kind] if kind == "term" else MASKS[kind]]
        pos = end
    return "".join([*out, text[pos:]])


def joined(spans: Iterable[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def term_spans(text: str, terms) -> list[Span]:
    if not terms or terms.keys().isdisjoint({term_of(w) for w in set(_WORD.findall(text))}):
        return []
    out = []
    for m in _WORD.finditer(text):
        word = m.group()
        if term_of(word) in terms:
            inner = word.strip(_EDGE)
            start = m.start() + word.index(inner)
            out.append((start, start + len(inner), "term"))
    return out


_COLUMNS = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_spans", "spans", "clean_text"]


def _clean(terms, keep: tuple[str, ...]):
    """terms: a broadcast of term -> general name or None; or None where each row brings its own, as term=name lines."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in chunks(batches):
            rows = []
            for row in batch.itertuples(index=False):
                text = row.text
                known = terms.value if terms is not None else {t: g or None for t, _, g in (x.partition("\0") for x in row.terms)} if row.terms is not None else {}
                base = base_spans(text)
                every = sorted(base + term_spans(text, known), key=lambda s: (s[0], KINDS.index(s[2]), s[1]))
                kinds = [s[2] for s in base]
                clean = sanitise(text, every, known) if every else text
                rows.append((row.doc_id, *(kinds.count(k) for k in KINDS[:4]), joined(base), joined(every), clean))
            yield pd.DataFrame(rows, columns=_COLUMNS).assign(**{k: batch[k].to_numpy() for k in keep})

    return run


def _bit(term: str, words: int) -> tuple[int, int]:
    """Word and bit of a term in the filter."""
    import xxhash

    h = xxhash.xxh3_64_intdigest(term.encode())
    return (h >> 6) % words, h & 63


def term_filter(names: DataFrame) -> np.ndarray:
    """Bits of all terms in names, the same few megabytes for any number of them: a term whose bit is not set is none of them."""

    words = FILTER_WORDS

    def bits(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            places = [_bit(t, words) for t in batch["term"]]
            yield pd.DataFrame({"word": [w for w, _ in places], "bits": np.array([1 << b for _, b in places], np.uint64).view(np.int64)})

    found = names.select("term").mapInPandas(bits, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits"))
    found, out = written(found, "term-bits"), np.zeros(words, np.uint64)
    for k in range(FILTER_PARTS):
        part = found.where(F.col("word") % FILTER_PARTS == k).toPandas()
        out[part["word"].to_numpy(np.int64)] = part["bits"].to_numpy(np.int64).view(np.uint64)
    return out


class Passing(Terms):
    """word -> its term if the filter lets it pass, else ''."""

    def __init__(self, bits: np.ndarray):
        super().__init__()
        self.bits = bits

    def __missing__(self, word: str) -> str:
        value = super().__missing__(word)
        w, b = _bit(value, len(self.bits))
        if not int(self.bits[w]) >> b & 1:
            value = self[word] = ""
        return value


def _row_terms(bits):
    """(row, term) for the distinct terms of each text that pass the filter `bits`."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        passing = Passing(bits.value)
        for batch in chunks(batches):
            found = [{passing[w] for w in set(_WORD.findall(t))} - {""} for t in batch["text"]]
            yield pd.DataFrame([(r, t) for r, ts in zip(batch["row"], found, strict=True) for t in ts], columns=["row", "term"])

    return run


_CLEANED = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_spans string, spans string, clean_text string"


def remove_personal_data(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", context: int | None = CONTEXT_WORDS, min_texts: int = MIN_TEXTS, threshold: float = THRESHOLD, general: Mapping[str, str] | None = None, keep: tuple[str, ...] = (), block: int = BLOCK_TERMS) -> DataFrame:
    """doc_id, counts of each kind, base_spans, spans (with terms), clean_text for every row; `keep` names
    columns of strings that are carried along.

    Emails, addresses, cards and phone numbers are found by pattern in the whole text. Then terms that the
    corpus shows to disclose one of these values are found (disclosing_terms) wherever they occur,
    as whole words without regard to case. In clean_text all spans are replaced: values by their kind; terms by the
    general name that `general` has for them, else by the stem that the corpus has for them (general_names), else by a mark.

    Spans are kind:start:end in code points, joined by commas. Null texts are empty and have no spans. Repeated rows
    are scanned each for itself and counted as one text. An empty table gives no rows. Up to `block` terms are broadcast;
    more are joined to the texts that have them, with the same result."""
    spark = docs.sparkSession
    rows = text_columns(docs, text, doc_id, keep)
    shape = ", ".join([_CLEANED, *(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in keep)])
    found, counted = _judged(rows, context, min_texts, threshold)
    names = written(general_names(found, counted, threshold), "general")
    if names.count() <= block:
        terms = {r["term"]: r["general"] for r in names.toLocalIterator()}
        terms |= {t: g for t, g in (general or {}).items() if t in terms}
        return rows.mapInPandas(_clean(spark.sparkContext.broadcast(terms), keep), shape).withColumn("doc_id", id_back("doc_id"))
    # Terms that disclose are rare: the filter keeps nearly all others from the join, which decides.
    bits = spark.sparkContext.broadcast(term_filter(names))
    numbered = written(rows.withColumn("row", F.monotonically_increasing_id()), "numbered")
    if general:
        own = spark.createDataFrame(list(general.items()), "term string, own string")
        names = names.join(own, "term", "left").select("term", F.coalesce("own", "general").alias("general"))
    pairs = numbered.select("row", "text").mapInPandas(_row_terms(bits), "row long, term string").join(names, "term")
    # A text's own terms, not a whole group's: as many as its words at most.
    gathered = pairs.groupBy("row").agg(F.collect_list(F.concat("term", F.lit("\0"), F.coalesce("general", F.lit("")))).alias("terms"))
    return numbered.join(gathered, "row", "left").drop("row").mapInPandas(_clean(None, keep), shape).withColumn("doc_id", id_back("doc_id"))


def digest(cleaned: DataFrame) -> DataFrame:
    return cleaned.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base_spans", 256).alias("base_sha256"), "spans")
