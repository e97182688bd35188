"""Links of pages against an HTML parser, and against the SQL of the same rule."""

from html.parser import HTMLParser
from urllib.parse import urljoin, urlsplit

import duckdb
import pytest
from pyspark.sql import functions as F

from adjpack.plans import sqltext as S
from adjpack.sources import web

PAGES = [
    ("http://A.com/x/y.html?q=1", """<a href="/p">1</a><a href='/q?z#f'>2</a><A HREF=/r>3</A><a class="k" title="a > b" href="s.html">4</a><a href="../up">5</a><a href="./here">6</a>"""),
    ("https://b.org", """<a href="http://C.net/Path/">1</a><a href="HTTPS://d.net">2</a><a href="//e.net/z?x">3</a><a href="mailto:x@y.z">4</a><a href="javascript:void(0)">5</a><a name="here">6</a><a data-href="/no" href="/yes">7</a>"""),
    ("http://f.com/a/b/c/", """<a href="">self</a><a href="#top">self</a><a href="?page=2">self</a><a href="d">d</a><a href="../../../../root">r</a><a href="e/./f/../g">g</a><a href="..">up</a><a href=' /sp ace '>s</a>"""),
    ("http://g.com/1", """<!-- <a href="/comment">x</a> --><script>var a = '<a href="/script">';</script><style><a href="/style"></style><abbr href="/abbr">x</abbr><a\nid=1\nhref\n=\n"/multi"\n>m</a><a title=' href="/fake"' href="/real">r</a><a href="/amp?a=1&amp;b=2">a</a><a href="/x/y&amp;z">z</a>"""),
    ("http://h.com/x", None), (None, '<a href="/lost">x</a>'), ("http://i.com/e", ""), ("http://j.com/t", '<a href="/cut'), ("http://k.com/p;v=1/q", '<a href="r;w">x</a><a href=a/b/>y</a>'),
    ("http://l.com/dup", '<a href="/d">1</a><a href="/d">2</a><a href="/1" href="/2">3</a>'),
]


class Anchors(HTMLParser):
    def __init__(self):
        super().__init__()
        self.found = []

    def handle_starttag(self, tag, attrs):
        if tag == "a":
            for k, v in attrs:
                if k == "href":
                    self.found.append(v or "")
                    break


def plain(url: str | None, html: str | None) -> list[tuple[str, str]]:
    if url is None or html is None:
        return []
    p = Anchors()
    p.feed(html)
    key = lambda u: urlsplit(u).netloc.lower() + (urlsplit(u).path or "/")
    out = []
    for h in p.found:
        u = urljoin(url, h.strip().replace("\n", ""))
        if urlsplit(u).scheme.lower() in ("http", "https"):
            out.append((key(url), key(u)))
    return out


def test_links_equal_a_parser_and_sql(spark):
    want = sorted(x for u, h in PAGES for x in plain(u, h))
    pages = spark.createDataFrame(PAGES, "url string, html string")
    assert sorted(map(tuple, web.extract_links(pages).collect())) == want and len(want) > 25
    con = duckdb.connect()
    con.execute("CREATE TABLE pages (url VARCHAR, html VARCHAR)")
    con.executemany("INSERT INTO pages VALUES (?, ?)", PAGES)
    assert sorted(con.execute(f"WITH {S._WEB} SELECT s, t FROM links").fetchall()) == want
    keys = sorted(r["key"] for r in web.page_keys(pages).collect())
    assert keys == sorted(r[0] for r in con.execute(f"SELECT {S.KEY} FROM pages WHERE url IS NOT NULL").fetchall())


def test_links_of_the_tables(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet").select("url", "html")
    assert sorted(map(tuple, web.extract_links(pages).collect())) == sorted(x for r in pages.collect() for x in plain(r["url"], r["html"]))


@pytest.mark.parametrize("key, want", [("a/b/../c", "a/c"), ("a/./b/.", "a/b/"), ("a/../../x", "a/x"), ("a/b/..", "a/"), ("a/.hidden", "a/.hidden"), ("a/b", "a/b"), ("a/...", "a/...")])
def test_dots(spark, key, want):
    assert spark.range(1).select(web.without_dots(F.lit(key)).alias("k")).first()["k"] == want
