"""Greedy word-piece token counts by a linear longest-match automaton."""

from __future__ import annotations

import json
from collections import deque
from collections.abc import Iterable, Iterator
from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame

from .common import chunks, id_back, text_columns

#: Closes a word; never a byte of UTF-8.
END = b"\xff"


class LongestMatch:
    """Counts the pieces of a greedy longest-match split in one pass over a word, without making them.

    Pieces are byte strings; one that ends in END only matches at a word's end. Every trie node
    that is not itself a piece knows how many whole pieces its string starts with once the
    match cannot go on (popped), and the node of what is left (fail); both are set breadth-first from the parent's.
    """

    def __init__(self, pieces: Iterable[bytes]):
        self.step: dict[int, int] = {}  # node * 256 + byte -> node
        is_piece = [False]
        for piece in [*pieces, END]:
            node = 0
            for byte in piece:
                node = self.step.setdefault(node << 8 | byte, len(is_piece))
                if node == len(is_piece):
                    is_piece.append(False)
            is_piece[node] = len(piece) > 0
        children: list[list[tuple[int, int]]] = [[] for _ in is_piece]
        for edge, node in self.step.items():
            children[edge >> 8].append((edge & 255, node))
        self.fail, self.popped = [-1] * len(is_piece), [0] * len(is_piece)
        queue = deque([0])
        end_alone = self.step[END[0]]
        while queue:
            at = queue.popleft()
            for byte, node in children[at]:
                queue.append(node)
                if is_piece[node]:
                    # The end mark left alone is no piece of its own.
                    self.fail[node], self.popped[node] = 0, int(node != end_alone)
                    continue
                rest, count = self.fail[at], self.popped[at]
                while rest >= 0 and rest << 8 | byte not in self.step:
                    count += self.popped[rest]
                    rest = self.fail[rest]
                if rest >= 0:
                    self.fail[node], self.popped[node] = self.step[rest << 8 | byte], count

    def count(self, word: bytes) -> int:
        """Pieces of a word, or -1 if it cannot be split."""
        step, fail, popped = self.step, self.fail, self.popped
        node, total = 0, 0
        for byte in word + END:
            while (onward := step.get(node << 8 | byte)) is None:
                total += popped[node]
                node = fail[node]
                if node < 0:
                    return -1
            node = onward
        while node:
            total += popped[node]
            node = fail[node]
            if node < 0:
                return -1
        return total


def byte_level_pieces(path: str, end_mark: str = "</w>") -> list[bytes]:
    """Pieces of a byte-level vocabulary file, whose word ends carry end_mark."""
    plain = [c for c in range(256) if 33 <= c < 127 or 161 <= c < 173 or 174 <= c < 256]
    byte_of = {chr(c): c for c in plain} | {chr(256 + i): c for i, c in enumerate(c for c in range(256) if c not in set(plain))}
    with open(path, encoding="utf-8") as file:
        vocabulary = json.load(file)["model"]["vocab"]
    out = []
    for token in vocabulary:
        stem = token.removesuffix(end_mark)
        if all(c in byte_of for c in stem) and not (stem.startswith("<|") and stem.endswith("|>")):
            out.append(bytes(byte_of[c] for c in stem) + END * (stem != token))
    return out


class WordCounts(dict):
    """word -> pieces, kept for words seen lately."""

    MOST = 400_000

    def __init__(self, automaton: LongestMatch):
        super().__init__()
        self.automaton = automaton

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.MOST:
            self.clear()
        value = self[word] = self.automaton.count(word)
        return value


@lru_cache(maxsize=1)
def _counts(path: str) -> WordCounts:
    return WordCounts(LongestMatch(byte_level_pieces(path)))


def _measure(path: str):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known = _counts(path)
        for batch in chunks(batches):
            rows = []
            for doc, text in zip(batch["doc_id"], batch["text"], strict=True):
                n = list(map(known.__getitem__, text.encode().lower().split()))
                unknown = n.count(-1)
                rows.append((doc, len(n), sum(n) + 2 * unknown, unknown))
            yield pd.DataFrame(rows, columns=["doc_id", "n_words", "n_pieces", "n_unknown"])

    return run


def count_pieces(docs: DataFrame, vocabulary: str, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, n_words, n_pieces, n_unknown for every row: greedy longest-match word pieces of the whole text.

    Words are runs other than the six ASCII white-space characters, A-Z lower-cased. A word that cannot be split is
    one unknown piece. Null and empty texts have none. Repeated rows are counted each for itself; an
    empty table gives no rows; extra columns are ignored."""
    counted = text_columns(docs, text, doc_id).mapInPandas(_measure(vocabulary), "doc_id long, n_words long, n_pieces long, n_unknown long")
    return counted.withColumn("doc_id", id_back("doc_id"))
