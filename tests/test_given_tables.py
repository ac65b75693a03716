"""Queries that made their data up now read a given table, and equal their SQL on it."""

import duckdb
import pytest

from slimgraph import catalog_operators as C

NAMES = ["op_join_cross_grid", "op_random_source", "op_udf_surface", "op_udtf_deletions", "op_udtf_paths"]


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_table(spark, small, name):
    found = C.queries()[name](spark, small)
    assert any(f.startswith(f"file://{small}") for f in found.inputFiles())
    rows = sorted(map(tuple, found.collect()))
    assert rows
    sql = C.oracle_sql().get(name)
    if sql:
        con = duckdb.connect()
        for t in ("lineitem", "conversations"):
            con.sql(f"create view {t} as select * from '{small}/{t}.parquet'")
        assert rows == sorted(con.sql(sql).fetchall())


def test_small_universe_is_read(spark, small, tmp_path):
    """Orders of six lines from six suppliers hold every small graph; a table of smaller orders holds fewer."""
    from slimgraph.catalog import order_universe
    from slimgraph.model.pattern import all_patterns

    for most in (5, 6):
        assert set(order_universe(spark, small, most)) == set(all_patterns(most))
    rows = [(1, 7), (1, 7), (1, 8), (2, 7), (3, 9), (3, 9)]
    spark.createDataFrame(rows, "l_orderkey long, l_suppkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert [len(p.edges) for p in order_universe(spark, str(tmp_path), 5).values()] == [2, 1]
