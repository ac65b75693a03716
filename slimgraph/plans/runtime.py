"""Tables written between rounds, so that lineage stays short and lost executors cost one round."""

from __future__ import annotations

import tempfile
import time
import uuid
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

_fallback: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which all executors see; a temporary folder only where it is unset."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        where = _fallback.setdefault(spark.sparkContext.applicationId, "file://" + tempfile.mkdtemp(prefix="slimgraph-"))
    return where.rstrip("/")


def materialise(df: DataFrame, tag: str = "round") -> DataFrame:
    path = f"{shared_dir(df.sparkSession)}/slimgraph/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@dataclass
class Metrics:
    """One row per stage and round: candidates looked at, kept, seconds."""

    rows: list[tuple] = field(default_factory=list)

    @contextmanager
    def timed(self, stage: str, step: int = 0):
        began, counts = time.perf_counter(), {}
        yield counts
        self.rows.append((stage, step, counts.get("candidates"), counts.get("kept"), time.perf_counter() - began))

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "stage string, step int, candidates long, kept long, seconds double")

    def seconds(self, stage: str) -> float:
        return sum(r[4] for r in self.rows if r[0] == stage)
