"""URL filters with redirect equivalence, in DataFrame operations only.

A rule is (action, host, path): it fits its host and all subdomains where the url's path starts with the rule's; the
longest fitting rule decides. Where none fits, the verdict comes from the url's aliases: redirects (a refresh that
names a url) and canonical links found in the pages, or any further edges given, connect urls; a component that holds
an explicitly allowed url is allowed, else one that holds a blocked url is blocked, else it is allowed. Aliases are
compared in one spelling (``node``): small letters in scheme and host, no default port, no fragment, no dot segments,
``/`` for no path. Targets may be absolute, or relative to the scheme, the host, the page's folder or the page itself.

Rules of equal length: allow goes first. Null url, or one without ``://``: host and path are empty, no rule fits and it has no aliases: allow. Null html: no
edges. Repeated pages each get a row. Only page_id, url and html are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components
from .common import materialize

#: (action, host, path)
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
_CANONICAL = r"""(?i)<link\b(?=[^>]*\brel\s*=\s*["']?canonical\b)[^>]*\bhref\s*=\s*["']?([^"'\s>]+)"""
_REFRESH = r"""(?i)<meta\b(?=[^>]*\bhttp-equiv\s*=\s*["']?refresh\b)[^>]*\bcontent\s*=\s*["'][^"'>]*?url\s*=\s*['"]?([^"'\s>]+)"""


def _lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty without ``://``."""
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    rest = F.coalesce(rest, F.lit(""))
    return _lower(F.regexp_extract(rest, r"^([^/?#]*)", 1)), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """struct(rule, action) of the longest fitting rule, else null; equal lengths: allow goes first."""
    out = F.lit(None).cast("struct<rule:string,action:string>")
    for action, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[0] == "allow")):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(action).alias("action"))).otherwise(out)
    return out


def _path(p: Column) -> Column:
    """A path that starts with / without its dot segments."""
    parts = F.split(p, "/")
    walked = F.aggregate(
        F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0))),
        F.lit(""),
        lambda done, x: F.when(x == "..", F.regexp_replace(done, "/[^/]*$", "")).when(x == ".", done).otherwise(F.concat(done, F.lit("/"), x)),
    )
    whole = F.when(F.element_at(parts, -1).isin(".", ".."), F.concat(walked, F.lit("/"))).otherwise(walked)
    return F.when(whole == "", "/").otherwise(whole)


def node(url: Column) -> Column:
    """The spelling by which aliases are compared; null without ``://``."""
    scheme = F.lower(F.regexp_extract(url, "^([^:/?#]+)://", 1))
    host = F.lower(F.regexp_extract(url, "^[^:/?#]+://([^/?#]*)", 1))
    port = F.when(scheme == "http", ":80$").when(scheme == "https", ":443$").otherwise(":$")
    host = F.regexp_replace(host, port, F.lit(""))
    path, query = F.regexp_extract(url, r"^[^:/?#]+://[^/?#]*([^?#]*)", 1), F.regexp_extract(url, r"^[^?#]*(\?[^#]*)", 1)
    return F.when(scheme != "", F.concat(scheme, F.lit("://"), host, _path(path), query))


def alias_edges(pages: DataFrame) -> DataFrame:
    """(a, b) nodes: each page's own and the one that its canonical link or refresh names."""
    html = F.col("html")
    named = F.array(
        F.when(F.contains(F.lower(html), F.lit("canonical")), F.regexp_extract(html, _CANONICAL, 1)),
        F.when(F.contains(F.lower(html), F.lit("http-equiv")), F.regexp_extract(html, _REFRESH, 1)),
    )
    found = pages.where(F.contains("url", F.lit("://"))).select("url", F.explode(named).alias("t")).where("t is not null and t <> ''")
    found = found.withColumn("t", F.replace(F.col("t"), F.lit("&amp;"), F.lit("&")))
    t, part = F.col("t"), lambda pattern: F.regexp_extract("url", pattern, 1)
    target = (
        F.when(t.rlike("^[A-Za-z][A-Za-z0-9+.-]*://"), t)
        .when(t.startswith("//"), F.concat(part("^([^:/?#]+:)"), t))
        .when(t.rlike("^[A-Za-z][A-Za-z0-9+.-]*:"), None)  # another kind of address
        .when(t.startswith("/"), F.concat(part("^([^:/?#]+://[^/?#]*)"), t))
        .when(t.startswith("?") | t.startswith("#"), F.concat(part("^([^?#]*)"), t))
        .otherwise(F.concat(part("^([^:/?#]+://[^/?#]*)"), F.lit("/"), part("^[^:/?#]+://[^/?#]*/([^?#]*/)?"), t))
    )
    return found.select(node(F.col("url")).alias("a"), node(target).alias("b")).where("a <> b")


def judge(pages: DataFrame, rules=RULES, edges: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages; edges (a, b): further redirects known from crawling."""
    host, path = split_url(F.col("url"))
    own = pages.select("page_id", "url", "html").withColumn("host", host).withColumn("path", path)
    own = own.withColumn("_r", rule_of(F.col("host"), F.col("path"), rules))
    links = alias_edges(own)
    if edges is not None:
        links = links.unionByName(edges.select(node(F.col("a")).alias("a"), node(F.col("b")).alias("b")))
    links = materialize(links, "aliases")
    out = own.select("page_id", "url", "host", "path", F.col("_r.rule").alias("rule"), F.col("_r.action").alias("action"))
    if links.isEmpty():
        return out.select("page_id", "host", "path", "rule", F.coalesce("action", F.lit("allow")).alias("verdict"))
    member = components(links)
    h, p = split_url(F.col("node"))
    acted = member.withColumn("_a", rule_of(h, p, rules)["action"]).groupBy("component").agg(
        F.max(F.col("_a") == "allow").alias("allowed"), F.max(F.col("_a") == "block").alias("blocked")
    )
    heard = member.join(acted, "component").select("node", F.when(F.col("allowed"), "allow").when(F.col("blocked"), "block").otherwise("allow").alias("_heard"))
    return out.withColumn("node", node(F.col("url"))).join(heard, "node", "left").select("page_id", "host", "path", "rule", F.coalesce("action", "_heard", F.lit("allow")).alias("verdict"))
