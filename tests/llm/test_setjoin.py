import random
from itertools import combinations

import numpy as np
import pytest

from slimgraph.llm import setjoin as S


def shingles(text, k=4):
    w = (text or "").encode().lower().split()
    k = min(k, len(w))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if w else frozenset()


def brute(rows, percent=85):
    sets = {i: shingles(t) for i, t in rows}
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in combinations(sets, 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            x, y = top(a), top(b)
            up[max(x, y)] = min(x, y)
    return sorted((i, len(s), top(i)) for i, s in sets.items())


def texts(seed):
    """Copies, near copies at the threshold, a group around one text, short sets, and a passage that most share."""
    r = random.Random(seed)
    word = lambda: f"w{r.randrange(4000)}"
    passage, base = [word() for _ in range(25)], [word() for _ in range(90)]
    out = []
    for i in range(150):
        kind = i % 5
        if kind == 0:
            t = [word() for _ in range(r.randrange(0, 14))]
        elif kind == 1:
            t = passage + [word() for _ in range(r.randrange(0, 40))]
        else:
            t = list(base)
            for _ in range(r.randrange(0, 7)):
                t[r.randrange(len(t))] = word()
        out.append(t)
        if r.random() < 0.5 and out[-1]:
            near = list(r.choice(out))
            if near and r.random() < 0.8:
                near[-1 if r.random() < 0.5 else r.randrange(len(near))] = word()
            out.append(near)
    return [(i, " ".join(t)) for i, t in enumerate(out)]


@pytest.mark.parametrize("seed,long_list,boundary", [(1, 64, None), (2, 3, 14), (3, 3, 0)])
def test_components_equal_brute_force(spark, monkeypatch, seed, long_list, boundary):
    monkeypatch.setattr(S, "LONG_LIST", long_list)
    rows = texts(seed)
    got = S.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string"), boundary=boundary).collect()
    assert sorted(map(tuple, got)) == brute(rows)


@pytest.mark.parametrize("seed,block,elements,readings,percent", [(4, 4, 10**6, 1, 85), (5, 1000, 300, 1, 80), (6, 7, 2000, 2, 85), (7, 1000, 10**6, 1, 60)])
def test_cells_of_several_blocks(spark, monkeypatch, seed, block, elements, readings, percent):
    """Every list of three members is long, and goes to cells after the first reading or the second."""
    for name, value in (("LONG_LIST", 2), ("CELL_BLOCK", block), ("CELL_ELEMENTS", elements), ("READINGS", readings), ("SHRINK", 1.0), ("OFTEN", 5), ("COLUMNS", 16)):
        monkeypatch.setattr(S, name, value)
    cells, seen = S.Verifier.cells, []
    monkeypatch.setattr(S.Verifier, "cells", lambda self, members: seen.append(members.count()) or cells(self, members))
    rows = texts(seed)
    got = S.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string"), percent=percent, boundary=0).collect()
    assert sorted(map(tuple, got)) == brute(rows, percent)
    assert seen and seen[0] > 2 * min(block, 50)


def test_overlaps_equal_sets(monkeypatch):
    monkeypatch.setattr(S, "COLUMNS", 7)
    r = random.Random(8)
    sets = [sorted(r.sample(range(200), r.randrange(1, 60))) for _ in range(40)]
    same = S.overlaps([np.array(s, np.uint64) for s in sets])
    assert all(same[i, j] == len(set(sets[i]) & set(sets[j])) for i, j in combinations(range(40), 2))


def test_light_sets_of_all_sizes(spark):
    r = random.Random(5)
    rows = []
    for n in range(1, 19):
        words = [f"x{n}_{j}" for j in range(n + 3)]
        rows += [words, [*words, "more"], [*words, "more", "again"], ["other", *words[1:]], words[1:]]
    rows = [(i, " ".join(t)) for i, t in enumerate(rows)]
    r.shuffle(rows)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, S.jaccard_components(df, boundary=16).collect())) == brute(rows)


def test_sizes():
    for a in range(1, 60):
        for b in range(1, 60):
            o = S.overlap_needed(a, b)
            assert 100 * o >= 85 * (a + b - o) and 100 * (o - 1) < 85 * (a + b - o + 1)
            assert (b in S.partners(a)) == (100 * min(a, b) >= 85 * max(a, b))
    assert 0 <= S.choose_boundary({n: 10 for n in range(1, 30)}, 4.0) <= S.MOST_LIGHT


def test_odd_rows(spark, odd_docs, no_docs):
    got = {(r[0], r[1], r[2]) for r in S.jaccard_components(odd_docs).collect()}
    assert {(1, 0, 1), (2, 0, 2), (3, 0, 3), (4, 9, 4), (5, 9, 4), (9, 10, 4), (7, 1, 7), (None, 2, None)} <= got
    assert S.jaccard_components(no_docs).count() == 0
