import math
import re
from collections import Counter

import numpy as np
import pytest

from slimgraph.llm import perplexity as P
from slimgraph.llm import queries


def brute_base(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    seen = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    hit = {i + k for i in range(len(words) - 4) if seen[tuple(words[i : i + 5])] > 1 for k in range(5)}
    failed = len(words) < 10 or 100 * len(hit) > 20 * len(words)
    return len(words), sum(map(len, words)), sum((text or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(hit), failed


def brute_model(texts):
    """Interpolated modified Kneser-Ney over padded words, by dictionaries."""
    top = Counter()
    for w, n in Counter(w for t in texts for w in re.findall(r"[^\x20\x09-\x0D]+", t)).items():
        s = "\0" * 4 + w + "\1"
        for i in range(4, len(s)):
            top[s[i - 4 : i + 1]] += n
    levels = {5: top}
    for k in range(4, 0, -1):
        low = Counter()
        for g, n in levels[k + 1].items():
            low[g[1:]] += n if g[1] == "\0" else 1
        levels[k] = low
    probs = {0: None}
    for k in range(1, 6):
        c = Counter(levels[k].values())
        y = c[1] / (c[1] + 2 * c[2]) if c[1] else 0.5
        d = [min(i - 0.01, max(0.01, i - (i + 1) * y * c[i + 1] / c[i] if c[i] else y)) for i in (1, 2, 3)]
        total, kept = Counter(), Counter()
        for g, n in levels[k].items():
            total[g[:-1]] += n
            kept[g[:-1]] += d[min(n, 3) - 1]
        probs[k] = {g: (n - d[min(n, 3) - 1]) / total[g[:-1]] + kept[g[:-1]] / total[g[:-1]] * (probs[k - 1][g[1:]] if k > 1 else 1 / 4096) for g, n in levels[k].items()}
        probs[k, "gamma"] = {h: kept[h] / total[h] for h in total}
    return probs


def brute_score(probs, word):
    s, out = "\0" * 4 + word + "\1", 0.0
    for i in range(4, len(s)):
        weight = 1.0
        for k in range(5, 0, -1):
            g = s[i - k + 1 : i + 1]
            if g in probs[k]:
                out += math.log(weight * probs[k][g])
                break
            weight *= probs[k, "gamma"].get(g[:-1], 1.0)
        else:
            out += math.log(weight / 4096)
    return out


@pytest.fixture(scope="module")
def judged(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    return docs.toPandas(), P.judge_quality(docs).toPandas().set_index("doc_id")


def test_base_counts(judged):
    docs, got = judged
    for i, t in zip(docs["doc_id"], docs["text"], strict=True):
        r = got.loc[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == brute_base(t)


def test_perplexity(judged):
    docs, got = judged
    for lang, part in docs.groupby("lang"):
        probs = brute_model(part["text"])
        for i, t in list(zip(part["doc_id"], part["text"], strict=True))[:15]:
            words = re.findall(r"[^\x20\x09-\x0D]+", t)
            want = -sum(brute_score(probs, w) for w in words) / (sum(map(len, words)) + len(words)) if words else None
            assert want is None or got.loc[i, "nll"] == pytest.approx(want, rel=1e-5), (lang, i)


def test_bands_keep_prose_and_reject_marks(judged):
    docs, got = judged
    good = got[~got["base_failed"]]
    assert good["kept"].mean() > 0.7
    assert (good["kept"] == good["nll"].between(good["low"], good["high"])).all()


def test_unseen_words_back_off(spark):
    docs = spark.createDataFrame([(1, "abc abd abd bcd " * 5, "en"), (2, "abc bbc cab", "en")], "doc_id long, text string, lang string")
    arrays = P.HashArrays.of(*P.estimate(P.count_grams(docs)))
    probs = brute_model([r["text"] for r in docs.collect()])
    words = ["abc", "zzz", "bcab", "abdd", "\U0001f600"]
    want = [brute_score(probs, w) for w in words[:4]]
    assert np.allclose(arrays.score("en", words)[:4], want, rtol=1e-5)
    assert np.isfinite(arrays.score("en", words)).all() and np.isfinite(arrays.score("other", words)).all()


def test_join_gives_the_same_scores(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(40)
    a = P.judge_quality(docs).select("doc_id", "nll").toPandas().set_index("doc_id").sort_index()
    b = P.judge_quality(docs, model_entries=0).select("doc_id", "nll").toPandas().set_index("doc_id").sort_index()
    assert np.allclose(a["nll"], b["nll"], rtol=1e-5, equal_nan=True)


def test_odd_rows(odd_docs, no_docs):
    got = P.digest(P.judge_quality(odd_docs)).toPandas()
    assert len(got) == 11 and got["doc_id"].isna().sum() == 1
    assert not got[got["n_words"] < 10]["kept"].any() and got["kept"].notna().all()
    assert P.judge_quality(no_docs).count() == 0


def test_copies_move_neither_model_nor_band(spark, sf, tmp_path):
    """One French text makes up more than half of its language's rows; the verdicts on all texts stay as they are without it."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("lang = 'fr'").select("doc_id", "text", "lang")
    passed = P.judge_quality(docs).where("not base_failed").select("doc_id")
    one = docs.join(passed, "doc_id").orderBy("doc_id").limit(1).crossJoin(spark.range(10_000_000, 10_000_200)).select("id", "text", "lang")
    verdicts = {}
    for name, part in (("alone", docs), ("copied", docs.union(one))):
        part.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        got = queries.op2_perplexity(spark, f"{tmp_path}/{name}").where("doc_id < 10000000").collect()
        verdicts[name] = {r["doc_id"]: (r["nll"], r["low"], r["high"], r["kept"]) for r in got}
    assert verdicts["alone"] == verdicts["copied"] and sum(v[3] for v in verdicts["alone"].values()) > 100
