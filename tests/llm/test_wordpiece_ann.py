import random

import numpy as np
from slimgraph import _tokenizer_assets
import pytest

from slimgraph.llm import ann
from slimgraph.llm.wordpiece import END, LongestMatch, byte_level_pieces, count_pieces

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def greedy(word, pieces):
    word, at, n = word + END, 0, 0
    while at < len(word) and word[at:] != END:
        end = next((e for e in range(len(word), at, -1) if word[at:e] in pieces), None)
        if end is None:
            return -1
        at, n = end, n + 1
    return n


@pytest.mark.parametrize("seed", range(30))
def test_automaton_equals_greedy(seed):
    r = random.Random(seed)
    text = lambda n: bytes(r.choice(b"abc") for _ in range(r.randint(1, n)))
    pieces = {text(5) + END * (r.random() < 0.3) for _ in range(r.randint(1, 25))}
    automaton = LongestMatch(pieces)
    for _ in range(300):
        word = text(12)
        assert automaton.count(word) == greedy(word, pieces), (pieces, word)


def test_counts_of_documents(spark, small, odd_docs, no_docs):
    pieces = set(byte_level_pieces(PATH))
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(60)
    got = {r["doc_id"]: r for r in count_pieces(docs, PATH).collect()}
    for r in docs.collect():
        words = (r["text"] or "").encode().lower().split()
        assert (got[r["doc_id"]]["n_words"], got[r["doc_id"]]["n_pieces"], got[r["doc_id"]]["n_unknown"]) == (len(words), sum(greedy(w, pieces) for w in words), 0)
    odd = count_pieces(odd_docs, PATH).collect()
    assert len(odd) == 11 and {r["n_pieces"] for r in odd if r["doc_id"] in (1, 2, 3)} == {0}
    assert count_pieces(no_docs, PATH).count() == 0


def recall(rows, got, k=20):
    """Share of the true nearest that were found; scores and order are checked on the way."""
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    mine = {}
    for r in sorted(got, key=lambda r: (r["query_id"], r["rank"])):
        mine.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    assert sorted(mine) == sorted(i for i in ids if i % 20 == 0)
    hits, at = 0, {i: n for n, i in enumerate(ids.tolist())}
    for q, found in mine.items():
        score = x @ x[at[q]]
        best = [i for i in ids[np.lexsort((ids, -score))] if i != q][:k]
        hits += len(set(best) & {v for v, _ in found})
        assert all(abs(s - score[at[v]]) < 1e-12 for v, s in found) and found == sorted(found, key=lambda f: (-f[1], f[0])) and len(found) == k
    return hits / (k * len(mine))


def test_recall(spark, sf):
    rows, stats = spark.read.parquet(f"{sf}/embeddings.parquet"), {}
    got = ann.nearest(rows, block_rows=100, stats=stats).collect()
    assert recall(rows.select("vec_id", "embedding").collect(), got) >= 0.9
    assert 0 < stats["share"] < 1 and stats["entries"] == 500


def test_search_stops_early_on_clusters(spark):
    """48 blocks' leaves of which most are never verified; other columns bear the operator's own names."""
    g = np.random.default_rng(3)
    middle = g.standard_normal((60, 32))
    x = middle[g.integers(0, 60, 6000)] + 0.05 * g.standard_normal((6000, 32))
    x = (x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32)
    rows = [(i, v.tolist(), -1, "x", 0.5) for i, v in enumerate(x)]
    stats = {}
    got = ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>, rep long, block string, score double"), block_rows=500, stats=stats)
    assert got.columns == ["query_id", "rank", "vec_id", "score"]
    assert recall(rows, got.collect()) >= 0.9
    assert stats["queries"] == 300 and stats["share"] < 0.3


def test_cells_split_evenly():
    g = np.random.default_rng(4)
    points = g.standard_normal((7000, 6))
    tree = ann.cut_tree(points, 7)
    held = np.bincount(ann.cells_of(points, tree), minlength=7)
    assert held.sum() == 7000 and held.min() > 900 and held.max() < 1100
    assert ann.cells_of(points[:5], None).tolist() == [0] * 5


def test_copies_ties_and_unusable_vectors(spark):
    rows = [(i, [1.0, 0.0]) for i in range(60)] + [(60, [0.0, 0.0]), (80, None), (100, [1.0, None]), (120, [float("nan"), 1.0]), (140, [float("inf"), 1.0]), (160, [0.5, 0.5]), (None, [1.0, 1.0])]
    got = {}
    for r in ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append(r["vec_id"])
    assert sorted(got) == [0, 20, 40, 160]
    assert got[0] == list(range(1, 21)) and got[20] == list(range(20)) and got[40] == list(range(20)) and got[160] == list(range(20))
    assert ann.nearest(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_few_candidates_and_repeated_rows(spark):
    rows = [(0, [1.0, 2.0]), (0, [1.0, 2.0]), (7, [2.0, 1.0])]
    got = sorted((r["query_id"], r["rank"], r["vec_id"]) for r in ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect())
    assert got == [(0, 1, 0), (0, 1, 0), (0, 2, 7), (0, 2, 7)]


def test_chi_square():
    assert ann.chi_square_cdf(np.array([7.344, 15.507]), 8) == pytest.approx([0.5, 0.95], abs=1e-3)
    assert ann.chi_square_quantile(0.95, 8) == pytest.approx(15.507, abs=1e-3)
