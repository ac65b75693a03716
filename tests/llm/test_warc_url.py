import base64
import gzip
import hashlib
import json
import zlib

import duckdb
from pyspark.sql import functions as F

from slimgraph.llm import queries, urlfilter, warc


def test_round_trip(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r for r in warc.round_trip(pages).collect()}
    rows = pages.collect()
    assert len(got) == len(rows)
    for r in rows:
        body = r["html"].encode()
        g = got[r["page_id"]]
        assert g["payload_bytes"] == len(body) and g["payload_digest"] == base64.b32encode(hashlib.sha1(body).digest()).decode()
        assert g["record_type"] == "response" and bytes(g["payload"]) == body and g["uri"] == r["url"]


def test_revisits_nulls_and_repeats(spark):
    rows = [(5, "http://a/", "same"), (3, "http://b/", "same"), (9, None, "same"), (1, "http://c/ d\r\nX: y", None), (2, "u", ""), (7, "v", "x" * 3_000_000), (7, "v", "x" * 3_000_000), (None, "n", "same")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("sha", F.lit("clash")).withColumn("first", F.lit(1))
    got = sorted(((r["page_id"] or -1, r["payload_bytes"], r["record_type"], r["refers_to"]) for r in warc.round_trip(pages).collect()), key=str)
    want = [(-1, 4, "revisit", 3), (1, 0, "response", None), (2, 0, "revisit", 1), (3, 4, "response", None), (5, 4, "revisit", 3), (7, 3_000_000, "response", None), (7, 3_000_000, "response", None), (9, 4, "revisit", 3)]
    assert got == sorted(want, key=str)
    small = warc.digest(warc.round_trip(pages, min_revisit_bytes=1)).collect()
    assert {(r["page_id"], r["record_type"]) for r in small if r["page_id"] in (1, 2)} == {(1, "response"), (2, "response")}


def test_large_ids(spark):
    """Ids that differ only beyond the precision of a double, beside null ones."""
    big = 1 << 53
    pages = spark.createDataFrame([(big + 1, "a"), (big + 3, "a"), (big + 5, "b"), (None, "a"), (None, "c"), (-big - 1, "b")], "page_id long, html string").withColumn("url", F.lit("http://x/")).coalesce(1)
    got = sorted(((r["page_id"], r["record_type"], r["refers_to"]) for r in warc.round_trip(pages).collect()), key=str)
    assert got == sorted([(big + 1, "response", None), (big + 3, "revisit", big + 1), (big + 5, "revisit", -big - 1), (None, "revisit", big + 1), (None, "response", None), (-big - 1, "response", None)], key=str)


def test_members_and_index(spark, tmp_path):
    pages = spark.createDataFrame([(i, f"http://h/{i}", "y" * i * 1000) for i in range(40)], "page_id long, url string, html string").coalesce(1)
    made = warc.write_archives(pages, f"file://{tmp_path}/whole", archive_bytes=200_000)
    assert made.count() > 1
    index = warc.normalise_archives(made, f"file://{tmp_path}/members").collect()
    assert len(index) == 40
    for name in {r["archive"] for r in index}:
        data = open(name.removeprefix("file://"), "rb").read()
        own = sorted((r["offset"], r["length"]) for r in index if r["archive"] == name)
        assert own[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(own, own[1:], strict=False)) and sum(own[-1]) == len(data)
        assert [json.loads(x)[:2] for x in open(name.removeprefix("file://") + ".idx")] == [list(x) for x in own]
        whole = open(name.removeprefix("file://").replace("/members/", "/whole/"), "rb").read()
        assert b"".join(zlib.decompress(data[a : a + n], 31) for a, n in own) == gzip.decompress(whole)
    again = warc.normalise_archives(spark.createDataFrame([(r["archive"],) for r in index], "archive string").distinct(), f"file://{tmp_path}/again")
    assert again.count() == 40


def test_no_pages(spark):
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_rules_equal_sql(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    con = duckdb.connect()
    con.execute(f"create view pages as select * from '{sf}/pages.parquet'")
    want = con.execute(queries.oracle_sql()["op6_url_filter"]).fetchdf()
    got = urlfilter.judge_urls(pages, queries.URL_RULES).toPandas()[list(want.columns)]
    key = lambda d: sorted(map(str, d.itertuples(index=False)))
    assert key(got.astype(object).where(got.notna(), None)) == key(want.astype(object).where(want.notna(), None))


def test_aliases(spark):
    link = lambda u: f'<html><head><link rel="canonical" href="{u}"></head>'
    rows = [
        (1, "http://Good.org/a#x", link("https://mid.org/b")), (2, "http://mid.org/b", '<meta http-equiv="refresh" content="0; url=//evil.net/c">'), (3, "http://good.org/fr/x", link("http://mid.org/b")),
        (4, "http://alone.org/", "<p>"), (5, None, link("http://evil.net/")), (6, "no scheme", None), (7, "http://far.org", "<link href='http://good.org/a' rel=canonical>"), (8, "http://deep.example.net/en/1", ""),
        (9, "http://deep.example.net?x", ""), (7, "http://far.org", "<link href='http://good.org/a' rel=canonical>"), (10, "http://rel.org/x", '<link rel="canonical" href="/y">'), (11, "http://rel.org/y", link("http://example.com/de/z")),
    ]
    pages = spark.createDataFrame([(*r, "rule", "verdict") for r in rows], "page_id long, url string, html string, rule string, verdict string")
    got = {}
    for r in urlfilter.judge_urls(pages, queries.URL_RULES).collect():
        got.setdefault(r["page_id"], []).append((r["host"], r["path"], r["rule"], r["verdict"]))
    assert got[1] == [("good.org", "/a", None, "block")] and got[2] == [("mid.org", "/b", None, "block")]
    assert got[3] == [("good.org", "/fr/x", "org/fr/", "allow")]  # its own rule stands
    assert got[4] == [("alone.org", "/", None, "allow")] and got[5] == [("", "", None, "allow")] == got[6]
    assert got[7] == [("far.org", "", None, "block")] * 2
    assert got[8] == [("deep.example.net", "/en/1", "example.net/en/", "allow")] and got[9] == [("deep.example.net", "", None, "allow")]
    assert got[10][0][3] == "block" and got[11][0][3] == "block"


def test_no_pages_to_judge(spark):
    assert urlfilter.judge_urls(spark.createDataFrame([], "page_id long, url string, html string"), queries.URL_RULES).count() == 0


ALIAS_FORMS = [
    '<meta content="0; url=http://evil.net/x" http-equiv="refresh">', "<meta http-equiv=refresh content=\"0;url='http://evil.net/x'\">", "<meta http-equiv='Refresh' content='0;URL=\"http://evil.net/x\"'/>",
    "<meta http-equiv=refresh content=0;url=http://evil.net/x>", "<meta content=0;url=http://evil.net/x http-equiv=refresh>", '<link rel="canonical" href="/ok"><link rel="canonical" href="http://evil.net/x">',
    '<link href="http://evil.net/x" rel="nofollow canonical">', '<link rel="canonical" href="../to/b?q=1#f">', '<link rel="canonical" href="b?q=1">', '<link rel="canonical" href="./b?q=1">', '<meta http-equiv="refresh" content="5; url=b?q=1">',
]


def test_alias_forms(spark):
    """Each form leads to a blocked page, directly or by way of /to/b; other tags lead nowhere."""
    rows = [(i, f"http://good{i}.org/to/a", html) for i, html in enumerate(ALIAS_FORMS)]
    rows += [(100 + i, f"http://good{i}.org/to/b?q=1", "<link rel=canonical href=http://evil.net/x>") for i in range(len(ALIAS_FORMS))]
    rows += [(200, "http://fine.org/", '<meta name="refresh" content="0;url=http://evil.net/x"><link rel="icon" href="http://evil.net/x">')]
    got = {r["page_id"]: r["verdict"] for r in urlfilter.judge_urls(spark.createDataFrame(rows, "page_id long, url string, html string"), queries.URL_RULES).collect()}
    assert got.pop(200) == "allow" and [i for i, v in got.items() if v != "block"] == []
