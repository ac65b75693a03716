import numpy as np
from slimgraph import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline as pipeline
from slimgraph.llm import disclosure, mixing, perplexity, queries, setjoin
from slimgraph.llm.common import numbered, written


def shingles(text, k=4):
    w = (text or "").encode().lower().split()
    k = min(k, len(w))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if w else frozenset()


def test_every_stage_on_what_the_one_before_kept(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    before = {r["doc_id"]: r for r in docs.collect()}
    kept = written(pipeline.quality(spark, docs, small), "t1")
    verdict = {r["doc_id"]: r["kept"] for r in perplexity.judge_quality(docs).collect()}
    assert {r["doc_id"] for r in kept.collect()} == {i for i, k in verdict.items() if k} and kept.columns == pipeline.COLUMNS

    one = written(pipeline.near_duplicates(spark, kept, small), "t2")
    sets = {r["doc_id"]: shingles(r["text"]) for r in kept.collect()}
    stay = {r["doc_id"] for r in one.collect()}
    linked = lambda a, b: sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= setjoin.PERCENT * len(sets[a] | sets[b])
    assert not any(linked(a, b) for a in stay for b in stay if a < b)
    assert all(any(linked(a, b) for b in sets if b < a) for a in sets if a not in stay) and one.columns == pipeline.COLUMNS

    clean = written(pipeline.personal_data(spark, one, small), "t3")
    assert clean.columns == pipeline.COLUMNS and {r["doc_id"] for r in clean.collect()} == stay
    for r in clean.collect():
        assert not disclosure.base_spans(r["text"]) and r["n_chars"] == len(r["text"]) and r["lang"] == before[r["doc_id"]]["lang"]

    mixed = written(pipeline.mix(spark, clean, small), "t4")
    plan = mixing.mix_sources(clean, fraction=pipeline.MIX_FRACTION, weights=queries.MIX_WEIGHTS, max_epochs=1, domain=queries.source_domain()).collect()
    assert {r["doc_id"] for r in mixed.collect()} == {r["doc_id"] for r in plan if r["taken_tokens"]} and mixed.columns == pipeline.COLUMNS

    tokenizer, got = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")), {}
    for r in pipeline.pack(spark, mixed, small).collect():
        got.setdefault(r["doc_id"], []).append((r["start"], np.frombuffer(bytes(r["tokens"]), "<u4").tolist()))
    for r in mixed.collect():
        assert [t for _, ids in sorted(got[r["doc_id"]]) for t in ids] == tokenizer.encode(r["text"], add_special_tokens=False).ids + [1]


def test_stages_and_empty_documents(spark, no_docs, tmp_path):
    assert [f.__name__ for _, f in pipeline.STAGES] == ["quality", "near_duplicates", "personal_data", "mix", "pack"]
    no_docs.write.parquet(f"{tmp_path}/documents.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


def test_rows_keep_their_numbers(spark, small):
    """Row numbers are those of files and places, however the table is split and whatever else is read."""
    docs = spark.read.parquet(f"{small}/documents.parquet")
    many = written(docs.repartition(7), "seven")
    first = {r["row"]: r["text"] for r in numbered(many, ["text"]).collect()}
    spark.conf.set("spark.sql.files.maxPartitionBytes", "20000")
    try:
        again = {r["row"]: r["text"] for r in numbered(many, ["doc_id", "text"]).where("doc_id >= 0").collect()}
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
    assert len(first) == docs.count() and first == again
    assert numbered(spark.range(5), ["id"]).select("row").distinct().count() == 5


def test_near_copies_at_five_words(spark):
    """One word of 50 changed: 41 of 51 shingles of five words are shared (80.4 %), of four 43 of 51 (84.3 %). Two of 70: 56 of 76 are too few."""
    def pair(i, n, *changed):
        words = [f"w{i}x{k}" for k in range(n)]
        return " ".join(words), " ".join("new" if k in changed else w for k, w in enumerate(words))

    texts = [*pair(1, 50, 25), *pair(2, 70, 20, 40)]
    docs = spark.createDataFrame([(i, t, "en", "src0", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r["doc_id"] for r in pipeline.near_duplicates(spark, docs, "").collect()) == [0, 2, 3]


def test_stages_decide_on_rows(spark):
    """Documents without an id pass each stage, and rows that share an id are judged apart."""
    good = lambda i: " ".join(f"word{(7 * i + k) % 23}and{i}" for k in range(20))
    texts = [(None, good(0)), (None, good(1)), (None, good(1)), (3, good(3)), (3, good(4)), (3, "too short"), (5, good(1))]
    docs = spark.createDataFrame([(i, t, "en", "src0", len(t)) for i, t in texts], "doc_id long, text string, lang string, source string, n_chars long")
    found = lambda df: sorted(((r["doc_id"] or 0, r["text"]) for r in df.collect()))
    kept = written(pipeline.quality(spark, docs, ""), "q")
    assert found(kept) == sorted((i or 0, t) for i, t in texts if t != "too short")
    assert found(pipeline.near_duplicates(spark, kept, "")) == sorted([(0, good(0)), (3, good(3)), (3, good(4)), (5, good(1))])
    assert {i for i, _ in found(pipeline.mix(spark, docs.where("doc_id is null"), ""))} == {0}
