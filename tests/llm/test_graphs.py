"""Components and URL decisions."""

import random

from tilelocate.llm import queries, urls
from tilelocate.llm.components import components


def test_components_of_random_graphs(spark):
    r = random.Random(2)
    edges = [(r.randint(0, 400), r.randint(0, 400)) for _ in range(260)] + [(1000 + i, 1001 + i) for i in range(60)] + [(2000, 2000 + i) for i in range(100)] + [(None, 3), (7, 7)]
    parent = {}

    def find(a):
        while parent.setdefault(a, a) != a:
            a = parent[a]
        return a

    for a, b in edges:
        if a is not None and a != b:
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    got = {x["node"]: x["component"] for x in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {a: find(a) for a in list(parent)}


def test_rules(spark, sf):
    for r in queries.op8_url_filters(spark, sf).collect():
        fits = [(len(h + p), a, h + p) for a, h, p in urls.RULES if (r["host"] == h or r["host"].endswith("." + h)) and r["path"].startswith(p)]
        assert (r["rule"], r["verdict"]) == ((max(fits)[2], max(fits)[1]) if fits else (None, "allow"))


def test_decisions_travel_along_redirects(spark):
    link = lambda u: f'<head><link href="{u}" rel="canonical"></head>'
    pages = [
        (1, "http://a.example.com/en/1", ""),  # blocked by its own rule
        (2, "http://alias.test/x", link("http://a.example.com/en/1")),
        (3, "http://further.test/y", '<meta http-equiv="refresh" content="0; url=http://alias.test/x">'),
        (4, "http://b.example.com/en/7", ""),  # allowed by its own rule
        (5, "http://both.test/", link("http://b.example.com/en/7")),
        (6, "http://a.example.com/en/2", link("http://both.test/")),  # blocked itself, in a component with an allowed one
        (7, "http://alone.test/", link("/self")),
    ]
    got = {r["page_id"]: r["verdict"] for r in urls.judge(spark.createDataFrame(pages, "page_id long, url string, html string")).collect()}
    assert got == {1: "block", 2: "block", 3: "block", 4: "allow", 5: "allow", 6: "block", 7: "allow"}
    more = spark.createDataFrame([("http://alone.test/", "http://a.example.com/en/1")], "a string, b string")
    assert {r["page_id"]: r["verdict"] for r in urls.judge(spark.createDataFrame(pages, "page_id long, url string, html string"), edges=more).collect()}[7] == "block"


def test_oracles(spark, sf):
    import duckdb

    for name, sql in queries.ORACLES.items():
        c = duckdb.connect()
        for t in ("documents", "pages"):
            c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
        found = c.execute(sql)
        names = [d[0] for d in found.description]
        df = queries.QUERIES[name](spark, sf)
        assert sorted(names) == sorted(df.columns), name
        text = lambda v: "%.9g" % (v + 0.0) if isinstance(v, float) else str(v)
        assert sorted(tuple(map(text, r)) for r in found.fetchall()) == sorted(tuple(text(r[n]) for n in names) for r in df.collect()), name


def test_oracle_follows_redirects(spark):
    import duckdb

    c = duckdb.connect()
    link = lambda u: f'<link href="{u}" rel="canonical">'
    rows = [(1, "http://a.example.com/en/1", ""), (2, "http://alias.test/x", link("http://a.example.com/en/1")), (3, "http://further.test/y", '<meta http-equiv="refresh" content="0; url=http://alias.test/x">'), (4, None, None)]
    c.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR, html VARCHAR)")
    c.executemany("INSERT INTO pages VALUES (?, ?, ?)", rows)
    want = {r[0]: r[4] for r in c.execute("SELECT page_id, host, path, rule, verdict FROM (" + queries.ORACLES["op8_url_filters"] + ")").fetchall()}
    got = {r["page_id"]: r["verdict"] for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert want == got == {1: "block", 2: "block", 3: "block", 4: "allow"}
