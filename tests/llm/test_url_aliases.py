"""Spelling and targets of aliases, ties of rules, larger graphs, and the SQL on the same pages."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F
from tilelocate.llm import queries, urls

SCHEMA = "page_id long, url string, html string"
PLAIN = {
    "HTTP://Example.COM:80": "http://example.com/",
    "https://a.b:443/x/../y/./z?q=1#top": "https://a.b/y/z?q=1",
    "http://a.b:8080/x/..": "http://a.b:8080/",
    "http://a.b/x/y/.": "http://a.b/x/y/",
    "http://a.b/../../x//y": "http://a.b/x//y",
    "ftp://a.b?c": "ftp://a.b/?c",
    "no scheme": None,
}


def link(u):
    return f'<link href="{u}" rel="canonical">'


def _verdicts(spark, pages):
    got = {r["page_id"]: r["verdict"] for r in urls.judge(spark.createDataFrame(pages, SCHEMA)).collect()}
    c = duckdb.connect()
    c.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR, html VARCHAR)")
    c.executemany("INSERT INTO pages VALUES (?, ?, ?)", pages)
    assert got == dict(c.execute(f"SELECT page_id, verdict FROM ({queries.ORACLES['op8_url_filters']})").fetchall())
    return got


def test_nodes(spark):
    df = spark.createDataFrame([(u,) for u in PLAIN], "u string")
    assert {r[0]: r[1] for r in df.select("u", urls.node(F.col("u"))).collect()} == PLAIN


@pytest.mark.parametrize(
    "target",
    ["HTTP://BAD.example.com:80/en/1#x", "//bad.example.com/en/1", "/en/1", "1", "./1", "../en/1", "other/../1", "?#", "http://bad.example.com/x/../en/1"],
)
def test_targets(spark, target):
    pages = [(1, "http://bad.example.com/en/0#here", link(target)), (2, "http://third.test/", link("http://bad.example.com/en/1")), (3, "http://alone.test/", link("mailto:x@y"))]
    got = _verdicts(spark, pages)
    assert got == {1: "block", 2: "block", 3: "allow"}


def test_rules_of_equal_length(spark):
    df = spark.createDataFrame([("a.org", "/xy")], "h string, p string")
    for rules in ((("block", "a.org", "/x"), ("allow", "a.org", "/x")), (("allow", "a.org", "/x"), ("block", "a.org", "/x"))):
        assert df.select(urls.rule_of(F.col("h"), F.col("p"), rules)["action"]).head()[0] == "allow"


def test_chains_and_stars(spark):
    r = random.Random(4)
    pages = [(i, f"http://c{i}.test/", link(f"http://c{i + 1}.test")) for i in range(60)]  # a chain that ends in a blocked page
    pages += [(60, "http://c60.test/", link("http://x.example.com/en/2"))]
    pages += [(100 + i, f"http://s{i}.test/{r.randint(0, 9)}", link("http://hub.test/")) for i in range(80)]  # a star with one allowed page
    pages += [(300, "http://hub.test/", link("http://q.example.com/en/7")), (301, "http://hub.test", link("http://x.example.com/en/3"))]
    pages += [(400 + i, "http://same.test/", "") for i in range(20)]
    got = _verdicts(spark, pages)
    assert all(got[i] == "block" for i in range(61))
    assert all(v == "allow" for i, v in got.items() if i >= 100)
