"""WARC archives: writing, normalising monolithic gzip, reading by offset index.

Archives are real files in a folder that all executors share; they are opened through
pyarrow's file systems (file, hdfs, s3, gs URIs)."""

from __future__ import annotations

import base64
import hashlib
import io
import json
import posixpath
import uuid
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import NULL_ID, new_path, written

#: Raw bytes after which a task starts another archive.
ARCHIVE_BYTES = 256 << 20
READ_BYTES = 1 << 20
#: More groups of equal payloads than this are joined by shuffle, not broadcast.
BROADCAST_GROUPS = 500_000
#: Fixed date of the records: archives of equal tables are equal.
RECORD_DATE = "2024-01-01T00:00:00Z"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_GZIP = 31

RECORDS = "page_id long, uri string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload binary"
INDEX = "archive string, offset long, length long, record_id string, record_type string, uri string, payload_digest string"


def sha1_base32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _fs(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


class SafeFile:
    """A file written under a name of its own and moved into place when complete, so that a retried or doubled task does no harm."""

    def __init__(self, uri: str):
        self.fs, self.path = _fs(uri)
        self.own = f"{self.path}.{uuid.uuid4().hex}.tmp"
        self.fs.create_dir(posixpath.dirname(self.path), recursive=True)
        self.out, self.at = self.fs.open_output_stream(self.own, compression=None), 0

    def write(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def close(self) -> None:
        from pyarrow import fs

        self.out.close()
        if not isinstance(self.fs, fs.LocalFileSystem) and self.fs.get_file_info(self.path).type != fs.FileType.NotFound:
            self.fs.delete_file(self.path)
        self.fs.move(self.own, self.path)


def _record_id(page_id) -> str:
    return f"<urn:x-page:{'null' if page_id is None else int(page_id)}>"


def _page_id(record_id: str | None):
    tail = (record_id or "").rstrip(">").rpartition(":")[2]
    return int(tail) if tail.lstrip("-").isdigit() else None


def make_record(page_id, uri: str | None, payload: bytes, first) -> bytes:
    """One WARC/1.1 record: a response, or a revisit of page `first`, which has the HTTP head alone."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if first is not None else http + payload
    target = "".join(c if c > " " else f"%{ord(c):02X}" for c in uri) if uri else _record_id(page_id)[1:-1]
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if first is None else 'revisit'}", f"WARC-Record-ID: {_record_id(page_id)}",
        f"WARC-Target-URI: {target}", f"WARC-Date: {RECORD_DATE}", f"WARC-Payload-Digest: sha1:{sha1_base32(payload)}",
    ]
    if first is not None:
        head += [f"WARC-Profile: {_PROFILE}", f"WARC-Refers-To: {_record_id(first)}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def _write(folder: str, archive_bytes: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        part, made = TaskContext.get().partitionId(), []
        file = squeeze = None
        raw = 0
        for batch in batches:
            for page_id, uri, payload, first in zip(batch["page_id"], batch["uri"], batch["payload"], batch["first"], strict=True):
                if file is None:
                    made.append(f"{folder}/part-{part:06d}-{len(made):04d}.warc.gz")
                    file, raw = SafeFile(made[-1]), 0
                    squeeze = zlib.compressobj(1, zlib.DEFLATED, _GZIP)
                record = make_record(None if page_id == NULL_ID else int(page_id), uri, bytes(payload), None if first == NULL_ID else int(first))
                file.write(squeeze.compress(record))
                raw += len(record)
                if raw >= archive_bytes:
                    file.write(squeeze.flush())
                    file.close()
                    file = None
        if file is not None:
            file.write(squeeze.flush())
            file.close()
        yield pd.DataFrame({"archive": pd.Series(made, dtype=object)})

    return run


def write_archives(pages: DataFrame, folder: str, min_revisit_bytes: int = 0, archive_bytes: int = ARCHIVE_BYTES, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Write every row as a WARC record into monolithic .warc.gz files (one gzip stream a file); returns their names.

    Of records with equal payloads of at least min_revisit_bytes, that with the smallest page_id is
    a response and the others are revisits of it. A null payload is empty; a null page_id is never
    chosen before another. Rows that repeat the smallest id are all responses."""
    rows = pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).alias("uri"), F.coalesce(F.col(html), F.lit("")).cast("binary").alias("payload"))
    keyed = rows.withColumn("sha", F.sha1("payload"))
    groups = keyed.where(F.octet_length("payload") >= min_revisit_bytes).groupBy("sha").agg(F.min("page_id").alias("first"), F.count("*").alias("n"))
    groups = written(groups.where("n > 1 and first is not null").select("sha", "first"), "equal-payloads")
    joined = keyed.join(F.broadcast(groups) if groups.count() <= BROADCAST_GROUPS else groups, "sha", "left")
    other = F.when(~F.col("page_id").eqNullSafe(F.col("first")), F.col("first"))
    # A column of ids with nulls would reach Python as floats, which do not tell large ids apart.
    ready = joined.select(F.coalesce("page_id", F.lit(NULL_ID)).alias("page_id"), "uri", "payload", F.coalesce(other, F.lit(NULL_ID)).alias("first"))
    return written(ready.mapInPandas(_write(folder, archive_bytes), "archive string"), "archives")


class Inflated:
    """Bytes of a gzip file inflated once, in pieces; one stream or many members."""

    def __init__(self, source):
        self.source, self.engine, self.held, self.over = source, zlib.decompressobj(_GZIP), bytearray(), False

    def _more(self) -> None:
        data = self.engine.unused_data if self.engine.eof else b""
        if self.engine.eof:
            self.engine = zlib.decompressobj(_GZIP)
        data = data or self.source.read(READ_BYTES)
        if not data:
            self.over = True
        else:
            self.held += self.engine.decompress(data)

    def head(self) -> bytes | None:
        """Up to and with the next blank line; None at the end."""
        at = 0
        while (end := self.held.find(b"\r\n\r\n", max(0, at - 3))) < 0:
            at = len(self.held)
            if self.over:
                if self.held.strip():
                    raise ValueError("archive ends inside a record's head")
                return None
            self._more()
        return self.take(end + 4)

    def take(self, n: int) -> bytes:
        out = bytes(self.held[:n])
        del self.held[:n]
        return out

    def pieces(self, n: int) -> Iterator[bytes]:
        while n:
            if not self.held:
                if self.over:
                    raise ValueError("archive ends inside a record")
                self._more()
                continue
            piece = self.take(min(n, READ_BYTES))
            n -= len(piece)
            yield piece


def fields(head: bytes) -> dict[str, str]:
    lines = head.decode("utf-8", "replace").split("\r\n")[1:]
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines if x)}


def _normalise(folder: str, level: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for archive in batch["archive"]:
                name = f"{folder}/{posixpath.basename(archive)}"
                fs, path = _fs(archive)
                out, rows = SafeFile(name), []
                with fs.open_input_stream(path, compression=None) as source:
                    stream = Inflated(source)
                    while (head := stream.head()) is not None:
                        about, start = fields(head), out.at
                        squeeze = zlib.compressobj(level, zlib.DEFLATED, _GZIP)
                        out.write(squeeze.compress(head))
                        for piece in stream.pieces(int(about["content-length"]) + 4):
                            out.write(squeeze.compress(piece))
                        out.write(squeeze.flush())
                        rows.append((name, start, out.at - start, about.get("warc-record-id"), about.get("warc-type"), about.get("warc-target-uri"), about.get("warc-payload-digest", "").removeprefix("sha1:") or None))
                out.close()
                side = SafeFile(f"{name}.idx")
                for row in rows:
                    side.write(json.dumps(row[1:]).encode() + b"\n")
                side.close()
                yield pd.DataFrame(rows, columns=["archive", "offset", "length", "record_id", "record_type", "uri", "payload_digest"])

    return run


def normalise_archives(archives: DataFrame, folder: str, level: int = 6) -> DataFrame:
    """Rewrite .warc.gz files so that every record is a gzip member of its own.

    archives: (archive) URIs of files that are one gzip stream, or any run of members. Each file is
    inflated once, in pieces; records pass through in pieces, too. Beside each new file goes a
    sidecar <file>.idx with a line for each record, its offset and length first. Returns the index. A damaged file
    raises an error; an empty one gives an empty file and index."""
    n = max(1, archives.count())
    return written(archives.repartition(n).mapInPandas(_normalise(folder, level), INDEX), "warc-index")


def parse_record(data: bytes) -> tuple:
    """(page_id, uri, type, refers_to, payload_bytes, digest, payload) of one inflated record."""
    stream = io.BytesIO(data)
    head = data[: data.index(b"\r\n\r\n") + 4]
    about = fields(head)
    stream.seek(len(head))
    block = stream.read(int(about["content-length"]))
    cut = block.index(b"\r\n\r\n") + 4
    http, payload = fields(block[:cut]), block[cut:]
    kind, digest = about["warc-type"], about.get("warc-payload-digest", "").removeprefix("sha1:")
    if kind == "response":
        size, found = len(payload), sha1_base32(payload)
        if found != digest:
            raise ValueError(f"payload of {about.get('warc-record-id')} does not have its digest")
    else:
        size, payload = int(http["content-length"]), None
    return _page_id(about.get("warc-record-id")), about.get("warc-target-uri"), kind, _page_id(about.get("warc-refers-to")), size, digest, payload


def _read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    names = ["page_id", "uri", "record_type", "refers_to", "payload_bytes", "payload_digest", "payload"]
    for batch in batches:
        for archive in batch["archive"]:
            fs, path = _fs(archive)
            with fs.open_input_stream(f"{path}.idx", compression=None) as side:
                entries = [json.loads(x)[:2] for x in side.read().splitlines()]
            with fs.open_input_file(path) as file:
                for at in range(0, len(entries), 500):
                    rows = []
                    for offset, length in entries[at : at + 500]:
                        file.seek(offset)
                        rows.append(parse_record(zlib.decompress(file.read(length), _GZIP)))
                    frame = pd.DataFrame(rows, columns=names, dtype=object)
                    for c in ("page_id", "refers_to", "payload_bytes"):
                        frame[c] = frame[c].astype("Int64")
                    yield frame


def read_archives(archives: DataFrame) -> DataFrame:
    """Every record of normalised archives, each inflated from its offset in the sidecar index.

    Columns as in RECORDS; a revisit has no payload, its size is that of its HTTP head. A response whose payload
    does not have the recorded digest raises an error."""
    return archives.repartition(max(1, archives.count())).mapInPandas(_read, RECORDS)


def round_trip(pages: DataFrame, min_revisit_bytes: int = 0) -> DataFrame:
    """Write pages as monolithic archives, normalise them, and read the records back by offset."""
    spark: SparkSession = pages.sparkSession
    folder = new_path(spark, "warc")
    made = write_archives(pages, f"{folder}/whole", min_revisit_bytes)
    index = normalise_archives(made, f"{folder}/members")
    return read_archives(index.select("archive").distinct())


def digest(records: DataFrame) -> DataFrame:
    return records.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
