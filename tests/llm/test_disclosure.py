import math
import re

import pytest

from slimgraph.llm import disclosure as D

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(s):
    d = [int(c) for c in s][::-1]
    return (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0


def brute(text):
    digits = lambda m: re.sub("[^0-9]", "", m.group())
    out = [(m.start(), m.end(), "email") for m in EMAIL.finditer(text)]
    out += [(m.start(), m.end(), "ip") for m in IP.finditer(text) if all(int(x) <= 255 for x in m.group().split("."))]
    out += [(m.start(), m.end(), "card") for m in CARD.finditer(text) if 12 <= len(digits(m)) <= 19 and luhn(digits(m))]
    out += [(m.start(), m.end(), "phone") for m in PHONE.finditer(text) if 9 <= len(digits(m)) <= 15]
    return sorted(out, key=lambda s: (s[0], D.KINDS.index(s[2])))


@pytest.mark.parametrize("text", [
    "a@b.c_d@e.f", "x@y z@w.q. ..@a-b.c.d@e.f", "@@a@b.c", "1.2.3.4.5.6.7.8", "1.2.3.456 12.0001.2.3", "4111 1111-1111 1111 and 4111111111111112", "+1 (386) 555-3733 +12345 +1--2 3456789.0 +",
    "é a@b.é a@é.b 1٢.3.4.5", "5" * 16 + ".1.1.1 " + "0" * 12, "", "no data", "a@b.c" * 5, "1 2 3 4 5 6 7 8 9 0 1 2 3 4 5 6 7 8 9 0",
])
def test_base_spans(text):
    assert D.base_spans(text) == brute(text)


def test_base_spans_of_documents(spark, sf):
    for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect():
        assert D.base_spans(r["text"]) == brute(r["text"])


def test_long_runs_are_linear():
    assert D.base_spans("a" * 300_000 + " " + "1" * 300_000 + " @" * 50_000) == []


@pytest.fixture(scope="module")
def corpus(spark):
    """One address in many texts, always beside one odd word; common words are everywhere."""
    rows = [(i, f"the quick brown fox {i} wrote to zorblax at joe@corp.example.com about item {'x' * (i % 7)}") for i in range(12)]
    rows += [(100 + i, f"the quick brown fox jumps {i}") for i in range(300)] + [(500, "Zorblax, again."), (501, None), (502, "")]
    return spark.createDataFrame([(*r, "clash") for r in rows], "doc_id long, text string, clean_text string")


def test_disclosing_terms(corpus):
    rows = D.text_columns(corpus)
    got = {(r["term"], r["entity"]) for r in D.disclosing_terms(rows).collect()}
    assert ("zorblax", "email:joe@corp.example.com") in got and not {"the", "quick", "brown", "fox"} & {t for t, _ in got}
    none = D.disclosing_terms(rows, min_texts=13).collect()
    assert none == []


@pytest.mark.parametrize("block", [1_000, 1])
def test_clean_text(corpus, block):
    got = {r["doc_id"]: r for r in D.remove_personal_data(corpus, general={"zorblax": "someone"}, block=block).collect()}
    assert "joe@" not in got[3]["clean_text"] and "[EMAIL]" in got[3]["clean_text"] and "someone" in got[3]["clean_text"]
    assert got[500]["clean_text"] == "someone, again." and got[500]["spans"] == "term:0:7" and got[500]["n_email"] == 0
    assert got[100]["clean_text"] == "the quick brown fox jumps 0" and got[501]["clean_text"] == "" == got[502]["clean_text"]


def brute_shares(texts, threshold=D.THRESHOLD):
    """(term, entity) -> share, by counting sets of distinct texts."""
    texts = sorted({t or "" for t in texts})
    has_term, has_entity = {}, {}
    for i, t in enumerate(texts):
        words = [(m.start(), m.end()) for m in re.finditer(r"[^ \t-\r]+", t)]
        for a, b in words:
            has_term.setdefault(D.term_of(t[a:b]), set()).add(i)
        spans = brute(t)
        inside = lambda w: any(w[0] < s[1] and s[0] < w[1] for s in spans)
        beside = {D.term_of(t[a:b]) for a, b in words if not inside((a, b))} - {""}
        for s in spans:
            has_entity.setdefault(D.entity_of(t, s), {})[i] = beside
    n, out = len(texts), {}
    for e, where in has_entity.items():
        for term in set().union(*where.values()):
            k, a, b = sum(term in x for x in where.values()), len(has_term[term]), len(where)
            part = lambda k, a, b: k * math.log(k * n / (a * b)) if k else 0.0
            ratio = 2 * (part(k, b, a) + part(b - k, b, n - a) + part(a - k, n - b, a) + part(n - b - a + k, n - b, n - a))
            share = math.log(k * n / (a * b)) / math.log(n / b) if b < n else 0
            if share >= threshold and ratio >= D.SIGNIFICANT:
                out[term, e] = share
    return out, {t: len(x) for t, x in has_term.items()}, n


def test_shares_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want, texts, n = brute_shares([r[0] for r in docs.select("text").collect()])
    got = {(r["term"], r["entity"]): r["share"] for r in D.disclosing_terms(D.text_columns(docs)).collect()}
    assert len(want) > 50 and got.keys() == want.keys()
    assert all(abs(got[k] - want[k]) < 1e-9 for k in want)
    found, counted = D._judged(D.text_columns(docs), None, 1, D.THRESHOLD)
    names = {r["term"]: r["general"] for r in D.general_names(found, counted).collect()}
    assert names.keys() == {t for t, _ in want}
    held = max(r["entity_texts"] for r in found.collect())
    assert held == 1  # so one bound holds for all terms
    for term, name in names.items():
        good = [term[:k] for k in range(D.STEM, len(term)) if math.log(n / max(c for t, c in texts.items() if t.startswith(term[:k]))) <= D.THRESHOLD * math.log(n)]
        assert name == (good[-1] + D.FAMILY if good else None)
    assert any(names.values())


def test_terms_are_generalised_or_removed(spark):
    """A stem that frequent words share stands for a term; one that no other word has cannot, and the term goes."""
    far = " ".join(f"common{i % 5}" for i in range(40))
    rows = [(i, f"filler{i // 2} {far} hyper") for i in range(200)] + [(300, f"hypertarn zqx {far} joe@corp.example.com")]
    got = {r["doc_id"]: r["clean_text"] for block in (1000, 1) for r in D.remove_personal_data(spark.createDataFrame(rows, "doc_id long, text string"), block=block).collect() if r["doc_id"] in (0, 300)}
    assert got == {0: rows[0][1], 300: f"hyper{D.FAMILY} [TERM] {far} [EMAIL]"}
    own = D.remove_personal_data(spark.createDataFrame(rows, "doc_id long, text string"), general={"zqx": "a thing", "hyper": "none"}).where("doc_id = 300").head()
    assert own["clean_text"] == f"hyper{D.FAMILY} a thing {far} [EMAIL]"


def test_overlaps_are_replaced_once():
    assert D.sanitise("ab 1.2.3.4x", [(0, 2, "term"), (3, 10, "ip"), (5, 11, "card")], {}) == "[TERM] [IP]"


def test_odd_rows(odd_docs, no_docs):
    got = D.digest(D.remove_personal_data(odd_docs)).collect()
    assert len(got) == 11 and all(r["spans"] == "" for r in got)
    assert D.remove_personal_data(no_docs).count() == 0


def test_a_value_in_one_text(spark):
    """A single text gives the terms away that only it has, of any kind and at any distance, and copies of it change nothing."""
    far = " ".join(f"common{i % 5}" for i in range(40))
    odd = f"o'brien x-9 नमस्ते 42b q\u00a0z {far} joe@corp.example.com"
    rows = [(i, f"common{i % 5} {far} filler{i // 2}") for i in range(200)] + [(300 + i, odd) for i in range(40)]
    got = {(r["term"], r["entity"]) for r in D.disclosing_terms(D.text_columns(spark.createDataFrame(rows, "doc_id long, text string"))).collect()}
    assert got == {(t, "email:joe@corp.example.com") for t in ("o'brien", "x-9", "नमस्ते", "42b", "q\u00a0z")}
    few = spark.createDataFrame(rows[:5] + rows[-1:], "doc_id long, text string")
    assert D.disclosing_terms(D.text_columns(few)).count() == 0


def test_many_terms_stay_off_the_driver(spark, monkeypatch):
    """Where terms are many, the driver takes a filter of a fixed size, whatever their number, and results are those of the broadcast; before, it took up to 500,000 terms, and 100,000 other ones."""
    import numpy as np

    texts = [f"secret{i} likes tea and mails user{i}@site.org at home" for i in range(300)] + [f"plain words about tea number {i}" for i in range(300)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sizes, plain = [], D.term_filter
    monkeypatch.setattr(D, "term_filter", lambda names: sizes.append(plain(names)) or sizes[-1])
    few = {tuple(r) for r in D.remove_personal_data(docs, block=1000).collect()}
    assert not sizes
    monkeypatch.setattr(D, "FILTER_WORDS", 4)
    assert {tuple(r) for r in D.remove_personal_data(docs, block=1).collect()} == few
    monkeypatch.setattr(D, "FILTER_WORDS", 1 << 12)
    assert {tuple(r) for r in D.remove_personal_data(docs, block=1).collect()} == few
    assert [len(x) for x in sizes] == [4, 1 << 12] and np.bitwise_count(sizes[1]).sum() >= 290
    assert D.BLOCK_TERMS <= 100_000
