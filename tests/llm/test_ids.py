"""Ids that rows are matched with reach the tasks as a table, packed, or by an exchange: the same rows, and only bytes at the driver."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from slimgraph.llm import common, setjoin
from slimgraph.llm.common import Ids, packed, unpacked, written


def test_packed_numbers_come_back(spark):
    values = [-(1 << 63), -5, 0, 1, 1 << 36, (1 << 63) - 1]
    ids = spark.createDataFrame([(v,) for v in values], "id long")
    assert unpacked(packed(ids)).tolist() == values and unpacked(packed(ids.limit(0))).tolist() == []


@pytest.mark.parametrize("rows, most", [(1000, 2000), (0, 2000), (0, 10)])
def test_matches_are_the_same_however_ids_are_sent(spark, monkeypatch, rows, most):
    monkeypatch.setattr(common, "BROADCAST_ROWS", rows)
    ids = Ids(written(spark.range(0, 300, 3).select(F.col("id").alias("row")), "some"), most)
    assert (ids.sent is not None) == (rows < 100 <= most)
    table = spark.range(400).select(F.when(F.col("id") < 399, F.col("id")).alias("row"), F.lit("x").alias("text"))
    assert sorted(r["row"] for r in ids.of(table).collect()) == list(range(0, 300, 3))
    assert ids.none_of(table).count() == 300 and ids.none_of(table).where("row is null").count() == 1


def test_many_ids_take_few_bytes_at_the_driver(spark, monkeypatch):
    sent = []
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda self, x, f=type(spark.sparkContext).broadcast: sent.append(x) or f(self, x))
    ids = Ids(written(spark.range(0, 400_000, 2), "many"), 1_000_000)
    found = ids.of(spark.range(400_000))
    assert sum(map(len, sent[0])) < 400_000 and found.count() == 200_000
    assert "Broadcast" not in found._jdf.queryExecution().toString()


def test_components_with_packed_ids(spark, odd_docs, monkeypatch):
    want = sorted(map(str, setjoin.jaccard_components(odd_docs).collect()))
    monkeypatch.setattr(common, "BROADCAST_ROWS", 0)
    assert sorted(map(str, setjoin.jaccard_components(odd_docs).collect())) == want
    assert np.unique(want).size > 5
