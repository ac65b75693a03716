"""Bounded-space online packing of token streams into fixed windows."""

from __future__ import annotations

import os
import re
import zlib
from array import array
from bisect import bisect_left, insort
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import chunks, id_back, text_columns, written

WINDOW = 2048
#: Open windows of a task that packs documents, and of one that merges leftovers.
OPEN_WINDOWS, MERGE_WINDOWS = 256, 1024
END_ID = 1
#: Leftover windows merged by one task in a round.
MERGE_FAN = 20_000
#: In place of a fill: the row is a piece, not a window left open.
NO_FILL = -1
#: More moved windows than this are joined by shuffle, not broadcast.
BROADCAST_WINDOWS = 1_000_000

_PIECES = T.StructType([
    T.StructField("doc_id", T.LongType()), T.StructField("start", T.LongType()), T.StructField("length", T.LongType()),
    T.StructField("tokens", T.BinaryType()), T.StructField("doc_tokens", T.LongType()),
    T.StructField("window", T.LongType()), T.StructField("offset", T.LongType()), T.StructField("fill", T.LongType()),
])


class OpenWindows:
    """At most `count` open windows. put() places a run of `size` best-fit: in the window it leaves
    fullest. When it fits none and all are in use, the fullest is closed."""

    def __init__(self, window: int, count: int):
        self.window, self.count, self.free, self.opened = window, count, [], 0

    def put(self, size: int) -> tuple[int, int]:
        """(window number, offset of the run)."""
        at = bisect_left(self.free, (size, -1))
        if at == len(self.free):
            if len(self.free) >= self.count:
                self.free.pop(0)
            room, number = self.window, self.opened
            self.opened += 1
        else:
            room, number = self.free.pop(at)
        if room > size:
            insort(self.free, (room - size, number))
        return number, self.window - room

    def left(self) -> list[tuple[int, int]]:
        """(window number, tokens in it) of the windows still open."""
        return [(number, self.window - room) for room, number in self.free]


class WordTokens(dict):
    """Ids of a text from the ids of its white-space words (as bytes), kept for words seen lately.

    For vocabularies whose pre-tokenizer never joins across white space and drops it, the ids of a
    text are those of its words one after another. A word of Latin letters with closing marks is two
    pre-tokens; its letters go to the model at once. All else takes the whole tokenizer."""

    MOST = 800_000
    #: Python takes these for white space, the tokenizer does not.
    _SEPARATORS = "\x1c\x1d\x1e\x1f"
    _WORD = re.compile(r"(?:\S|[\x1c-\x1f])+")
    _END = ".,!?;:#*$%&|<>"

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer, self.stems = Tokenizer.from_file(path), {}
        self.letters = self.tokenizer.model.tokenize

    def _encoded(self, text: str) -> bytes:
        return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def _stem(self, text: str) -> bytes:
        low = text.lower()
        if low.isascii() and low.isalpha():
            return array("I", [t.id for t in self.letters(low)]).tobytes()
        if low.isalpha() and max(low) < "\u0250":
            # The model reads bytes as characters: printable Latin-1 ones stand for themselves, others are moved up.
            moved = "".join(chr(c) if 33 <= c < 127 or 161 <= c < 256 and c != 173 else _MOVED[c] for c in low.encode())
            return array("I", [t.id for t in self.letters(moved)]).tobytes()
        return self._encoded(text)

    def __missing__(self, word: str) -> bytes:
        stem = word.rstrip(self._END)
        if stem != word and not stem.isalpha():
            value = self._encoded(word)
        else:
            low = stem.lower() if stem.isascii() else stem
            if (value := self.stems.get(low)) is None:
                value = self.stems[low] = self._stem(low) if low else b""
            if end := word[len(stem) :]:
                if (tail := self.stems.get(end)) is None:
                    tail = self.stems[end] = self._encoded(end)
                value += tail
        self[word] = value
        return value

    def ids(self, texts: list[str]) -> list[np.ndarray]:
        if len(self) > self.MOST:
            self.clear()
            self.stems.clear()
        get = self.__getitem__
        out = []
        for t in texts:
            words = self._WORD.findall(t) if any(c in t for c in self._SEPARATORS) else t.split()
            out.append(np.frombuffer(b"".join(map(get, words)), np.uint32))
        return out


#: Byte-level vocabularies show the bytes that are not printable in Latin-1 as the code points from 256 on, in order.
_MOVED = {c: chr(256 + i) for i, c in enumerate(c for c in range(256) if not (33 <= c < 127 or 161 <= c < 173 or 174 <= c < 256))}


@lru_cache(maxsize=1)
def word_tokens(path: str) -> WordTokens:
    """One per worker process, so that later tasks find the words of earlier ones."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return WordTokens(path)


def _pack(path: str, window: int, count: int, end_id: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        base = TaskContext.get().partitionId() << 40
        tokens, open_ = word_tokens(path), OpenWindows(window, count)
        end = np.array([end_id], "<u4")
        for batch in chunks(batches):
            rows = []
            for doc, ids in zip(batch["doc_id"], tokens.ids(batch["text"].tolist()), strict=True):
                ids = np.concatenate([ids, end]).astype("<u4")
                for at in range(0, len(ids), window):
                    piece = ids[at : at + window]
                    number, offset = open_.put(len(piece))
                    rows.append((doc, at, len(piece), piece.tobytes(), len(ids), base + number, offset, NO_FILL))
            yield pd.DataFrame(rows, columns=_PIECES.names)
        yield pd.DataFrame([(0, 0, 0, b"", 0, base + number, 0, fill) for number, fill in open_.left()], columns=_PIECES.names)

    return run


def _merge(window: int, count: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        open_, into = OpenWindows(window, count), {}
        for batch in batches:
            rows = []
            for number, fill in zip(batch["window"], batch["fill"], strict=True):
                to, shift = open_.put(int(fill))
                rows.append((number, into.setdefault(to, number), shift, NO_FILL))
            yield pd.DataFrame(rows, columns=["window", "into", "shift", "fill"])
        yield pd.DataFrame([(into[to], into[to], 0, fill) for to, fill in open_.left()], columns=["window", "into", "shift", "fill"])

    return run


def pack_documents(docs: DataFrame, tokenizer: str, window: int = WINDOW, open_windows: int = OPEN_WINDOWS, end_id: int = END_ID, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Pack every text into sequences of at most `window` tokens.

    Returns one row per piece: doc_id, start (its document's ids before it), length, tokens
    (little-endian unsigned 32-bit ids), doc_tokens (with the end id), sequence_id, offset.

    A task keeps `open_windows` windows. A document is cut into runs of a whole window and a rest;
    each goes best-fit into an open window, and when it fits in none, the fullest is emitted, which is final.
    Windows still open at a task's end are leftovers. They are merged whole in the same way, a bounded number per task:
    what is emitted is final, and what is open at the end goes on to the next round, at most MERGE_WINDOWS of
    MERGE_FAN, until a round runs in one task. No window or document is split again and none is dropped.

    Null texts count as empty and have the end id alone. Repeated rows are packed each for itself.
    An empty table gives no rows. Columns other than the two named are not looked at."""
    made = written(text_columns(docs, text, doc_id).mapInPandas(_pack(tokenizer, window, open_windows, end_id), _PIECES), "pieces")
    pieces = made.where(F.col("fill") == NO_FILL).drop("fill")
    left = written(made.where(F.col("fill") != NO_FILL).select("window", "fill"), "leftover")
    moved = left.select("window", F.col("window").alias("into"), F.lit(0).cast("long").alias("shift"))
    tasks = 0
    while tasks != 1:
        tasks = max(1, -(-left.count() // MERGE_FAN))
        # Sorting within tasks makes a recomputed task give the same placements.
        dealt = left.repartition(tasks, "window") if tasks > 1 else left.coalesce(1)
        step = written(dealt.sortWithinPartitions(F.desc("fill"), "window").mapInPandas(_merge(window, MERGE_WINDOWS), "window long, into long, shift long, fill long"), "merge")
        further = step.where(F.col("fill") == NO_FILL).select(F.col("window").alias("into"), F.col("into").alias("into2"), F.col("shift").alias("shift2"))
        moved = written(moved.join(further, "into", "left").select("window", F.coalesce("into2", "into").alias("into"), (F.col("shift") + F.coalesce("shift2", F.lit(0))).alias("shift")), "moved")
        left = step.where(F.col("fill") != NO_FILL).select("window", "fill")
    # A few windows a task are moved: their number is checked, so that the tokens are not shuffled for them.
    placed = pieces.join(F.broadcast(moved) if moved.count() <= BROADCAST_WINDOWS else moved, "window", "left")
    return placed.select(
        id_back("doc_id"), "start", "length", "tokens", "doc_tokens",
        F.coalesce("into", "window").alias("sequence_id"), (F.col("offset") + F.coalesce("shift", F.lit(0))).alias("offset"),
    )


def padding(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """sequences, tokens, padded: sequences are filled up to the window, except those whose length is a power of two."""
    fill = pieces.groupBy("sequence_id").agg(F.sum("length").alias("fill"))
    power = F.col("fill").bitwiseAND(F.col("fill") - 1) == 0
    return fill.agg(
        F.count("*").alias("sequences"), F.coalesce(F.sum("fill"), F.lit(0)).alias("tokens"),
        F.coalesce(F.sum(F.when(power, 0).otherwise(window - F.col("fill"))), F.lit(0)).alias("padded"),
    )


def digest(pieces: DataFrame) -> DataFrame:
    """The contract's columns: tokens replaced by their crc32."""
    return pieces.select("doc_id", "start", "length", F.crc32("tokens").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def crc_of(ids: list[int]) -> int:
    return zlib.crc32(np.array(ids, "<u4").tobytes())
