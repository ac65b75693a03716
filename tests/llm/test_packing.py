import zlib

import numpy as np
from slimgraph import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from slimgraph.llm import packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def check(docs, pieces, window):
    tokenizer = Tokenizer.from_file(PATH)
    texts = sorted(tokenizer.encode(r["text"] or "", add_special_tokens=False).ids + [packing.END_ID] for r in docs.collect())
    rows = pieces.collect()
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault((r["doc_id"], r["doc_tokens"]), []).append((r["start"], np.frombuffer(bytes(r["tokens"]), "<u4").tolist()))
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
        assert len(bytes(r["tokens"])) == 4 * r["length"] <= 4 * window
    for spans in by_seq.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= window
    whole = []
    for (_, n), parts in by_doc.items():
        flat = [t for _, ids in sorted(parts) for t in ids]
        whole += [flat[i : i + n] for i in range(0, len(flat), n)] if len(parts) == 1 or sum(len(p) for _, p in parts) == n else []
    assert sum(map(len, texts)) == sum(r["length"] for r in rows)
    return texts, sorted(whole)


def test_round_trip(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    pieces = packing.pack_documents(docs, PATH).cache()
    texts, whole = check(docs, pieces, packing.WINDOW)
    assert texts == whole
    got = packing.padding(pieces).head()
    assert got["padded"] < 0.03 * got["tokens"]
    row = packing.digest(pieces).head()
    assert row["ids_crc32"] == zlib.crc32(bytes(pieces.where(f"doc_id = {row['doc_id']} and start = {row['start']}").head()["tokens"]))


def test_leftovers_merge_in_few_rounds(spark, sf, monkeypatch):
    """Many tasks, each with windows left open: a round keeps a quarter of them at most, and no task sees more than its share."""
    monkeypatch.setattr(packing, "MERGE_FAN", 40)
    monkeypatch.setattr(packing, "MERGE_WINDOWS", 10)
    seen, written = {}, packing.written
    monkeypatch.setattr(packing, "written", lambda df, tag: seen.setdefault(tag, []).append(written(df, tag)) or seen[tag][-1])
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(300).repartition(30)
    docs = written(docs, "dealt")
    pieces = packing.pack_documents(docs, PATH, window=256, open_windows=20)
    check(docs, pieces, 256)
    left = [seen["leftover"][0].count(), *(r.where(f"fill <> {packing.NO_FILL}").count() for r in seen["merge"])]
    assert left[0] > 60 and len(seen["merge"]) <= 4
    assert all(b <= 10 * max(1, -(-a // 40)) for a, b in zip(left, left[1:], strict=False))
    # What a task emits is final: a window is moved only if it was open at a task's end.
    open_ = {r["window"] for r in seen["leftover"][0].collect()}
    assert {r["window"] for r in seen["moved"][-1].collect()} == open_


def test_odd_rows(odd_docs, no_docs):
    pieces = packing.pack_documents(odd_docs, PATH)
    check(odd_docs, pieces, packing.WINDOW)
    assert pieces.where("doc_id in (1, 2, 3)").select("doc_tokens").distinct().collect() == [(1,)]
    assert packing.pack_documents(no_docs, PATH).count() == 0
    assert packing.padding(packing.pack_documents(no_docs, PATH)).head()["sequences"] == 0


@pytest.mark.parametrize("text", ["a b\x1cc  d\x85e", "don't <|endoftext|> x<|startoftext|>y", "οδοσΣ", "9a.. it's!! a.b, İstanbul K ǅ ẞß. Ⅻ à.", "e ́x", "\x00a"])
def test_word_tokens(text):
    assert packing.word_tokens(PATH).ids([text])[0].tolist() == Tokenizer.from_file(PATH).encode(text, add_special_tokens=False).ids


def test_open_windows():
    w = packing.OpenWindows(10, 2)
    assert [w.put(6), w.put(7), w.put(3), w.put(4)] == [(0, 0), (1, 0), (1, 7), (0, 6)]
    assert w.put(5) == (2, 0) and w.put(6) == (3, 0)
    # Neither has room for 7: the fuller one, window 3, is closed.
    assert w.put(7) == (4, 0) and w.put(5) == (2, 5)


def test_crc():
    assert packing.crc_of([1, 2]) == zlib.crc32(b"\1\0\0\0\2\0\0\0")
    assert F.crc32
