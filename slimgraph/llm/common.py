"""Helpers shared by the text operators: tables in the shared folder, chunked text batches."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

#: Code points handled at once inside a Python worker; one longer text is handled alone.
CHUNK_CHARS = 1_000_000

#: Texts in one Arrow batch while a table is written: whole texts are large rows.
BATCH_ROWS = 1000
_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"

_fallback: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """Folder that every executor sees: spark.checkpoint.dir. Where that is unset, a temporary one in local mode (tests); on a cluster an error."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        app = spark.sparkContext.applicationId
        where = _fallback.setdefault(app, "file://" + tempfile.mkdtemp(prefix="slimgraph-"))
    return where.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/slimgraph/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write df as Parquet to the shared folder and read it back.

    The table outlives the call because lazily evaluated results read it."""
    spark, path = df.sparkSession, new_path(df.sparkSession, tag)
    rows = spark.conf.get(_BATCH)
    spark.conf.set(_BATCH, str(min(int(rows), BATCH_ROWS) if int(rows) > 0 else BATCH_ROWS))
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(_BATCH, rows)
    return spark.read.schema(df.schema).parquet(path)


def forget(*tables: DataFrame) -> None:
    """Remove written tables that nothing reads any more, and let the driver drop the shuffle files of finished steps.

    Safe once all that was made of them is written itself, as a lost task then goes back no further than that."""
    for df in tables:
        jvm = df.sparkSession.sparkContext._jvm
        for folder in {f.rpartition("/")[0] for f in df.inputFiles()}:
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)
    if tables:
        gc.collect()
        jvm.System.gc()


#: Ids up to so many are broadcast as a table, which takes the driver some hundred bytes each; more are packed.
BROADCAST_ROWS = 100_000


def _packed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    parts = [b.iloc[:, 0].to_numpy(np.int64) for b in batches]
    if parts:
        ids = np.sort(np.concatenate(parts))
        yield pd.DataFrame({"packed": [zlib.compress(np.diff(ids, prepend=np.int64(0)).tobytes(), 1)]})


def packed(ids: DataFrame) -> list[bytes]:
    """The numbers of a table of one column of type long, without nulls: sorted in its partitions, and only bytes of their steps come to the driver."""
    return [r["packed"] for r in ids.mapInPandas(_packed, "packed binary").toLocalIterator()]


def unpacked(parts: list[bytes]) -> np.ndarray:
    """The packed numbers, sorted."""
    each = [np.cumsum(np.frombuffer(zlib.decompress(x), np.int64)) for x in parts]
    return np.sort(np.concatenate(each)) if each else np.zeros(0, np.int64)


class Ids:
    """A written table of one column of ids (long, distinct, no nulls) that rows of other tables are matched with; those rows are shuffled only for more than `most` ids."""

    def __init__(self, ids: DataFrame, most: int):
        self.ids, (self.column,) = ids, ids.columns
        n = ids.count()
        self.small = n <= BROADCAST_ROWS
        self.sent = ids.sparkSession.sparkContext.broadcast(packed(ids)) if BROADCAST_ROWS < n <= most else None

    def _match(self, rows: DataFrame, anti: bool) -> DataFrame:
        if self.sent is None:
            return rows.join(F.broadcast(self.ids) if self.small else self.ids, self.column, "left_anti" if anti else "left_semi")
        sent = self.sent

        @F.pandas_udf("boolean")
        def held(columns: Iterator[pd.Series]) -> Iterator[pd.Series]:
            ids = unpacked(sent.value)
            for x in columns:
                x = x.to_numpy(np.int64)
                yield pd.Series(ids[np.minimum(np.searchsorted(ids, x), len(ids) - 1)] == x)

        found = held(F.coalesce(self.column, F.lit(NULL_ID)))
        return rows.where(~found if anti else found)

    def of(self, rows: DataFrame) -> DataFrame:
        """The rows whose id is one of these."""
        return self._match(rows, False)

    def none_of(self, rows: DataFrame) -> DataFrame:
        """The other rows."""
        return self._match(rows, True)


#: More files than this are numbered by a shuffled join.
BROADCAST_FILES = 500_000


def numbered(docs: DataFrame, columns: list[str]) -> DataFrame:
    """`columns` of every row with a number, `row`, that is the row's own whenever and wherever it is read: of its file and its place there.

    Rows that do not come straight from Parquet files are written as such first."""
    try:
        rows = docs.select(*columns, F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("place"))
    except AnalysisException:
        return numbered(written(docs.select(*columns), "rows"), columns)
    files = written(rows.select("file").distinct().select("file", (F.row_number().over(W.orderBy("file")) - 1).alias("number")), "files")
    known = rows.join(F.broadcast(files) if files.count() <= BROADCAST_FILES else files, "file")
    return known.select(*columns, (F.col("number") * F.lit(1 << 36) + F.col("place")).alias("row"))


#: Stands for a null id inside Python workers, where a column with nulls would turn to floats.
NULL_ID = -(1 << 63)


def id_in(name: str) -> Column:
    return F.coalesce(F.col(name).cast("long"), F.lit(NULL_ID))


def id_back(column: Column | str) -> Column:
    """The id with NULL_ID as null again."""
    c = F.col(column) if isinstance(column, str) else column
    out = F.when(c != NULL_ID, c)
    return out.alias(column) if isinstance(column, str) else out


def text_columns(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id (null: NULL_ID) and text (null: empty), and the columns in keep, whatever other columns the table has."""
    return docs.select(id_in(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"), *keep)


def chunks(batches: Iterator[pd.DataFrame], column: str = "text", most: int = CHUNK_CHARS) -> Iterator[pd.DataFrame]:
    """Cut Arrow batches into runs of rows whose texts together stay near `most` code points."""
    for batch in batches:
        if not len(batch):
            continue
        run = np.cumsum(batch[column].str.len().to_numpy(np.int64)) // most
        cuts = np.flatnonzero(np.diff(run)) + 1
        for part in np.split(np.arange(len(batch)), cuts):
            yield batch.iloc[part[0] : part[-1] + 1]


def splitmix(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit values."""
    with np.errstate(over="ignore"):
        x = x + np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


class WordHash(dict):
    """word (bytes) -> 64-bit hash, kept for words seen lately; bounded in size."""

    MOST = 150_000

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= self.MOST:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))
