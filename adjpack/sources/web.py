"""Links of web pages: canonical keys of pages and of the targets of their anchors.

A key is the lower-cased host and the path; scheme, query and fragment are left out, and an empty path is /. Targets are resolved against
the page: with a scheme (http and https only), without one (//host/path), from the root, from the page's folder, or the page itself (an
empty target, or just a query or fragment); . and .. are worked off. Anchors in comments, scripts, styles and other raw text don't
count, nor those without an href.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What holds no markup, the attributes of an anchor, and one attribute (Java patterns).
RAW = r"(?is)<!--.*?-->|<(script|style|textarea|template|title|noscript|iframe)\b.*?</\1\s*>"
ANCHOR = r"""(?is)<a(\s(?:[^>"']++|"[^"]*+"|'[^']*+')*+)>"""
ATTRIBUTE = r"""(?is)[^\s=/"'>]++(?:\s*=\s*(?:"[^"]*"|'[^']*'|[^\s"'>]++))?"""


def _bare(url: Column) -> Column:
    return F.regexp_extract(url, "^(?:[a-zA-Z]+://)?([^?#]*)", 1)


def with_path(bare: Column) -> Column:
    """host/path from host, host/ or host/path."""
    return F.concat(F.lower(F.substring_index(bare, "/", 1)), F.when(F.contains(bare, F.lit("/")), F.regexp_extract(bare, "(?s)/.*$", 0)).otherwise("/"))


def page_key(url: Column) -> Column:
    """The url without its scheme and without anything from the first ? or #."""
    return with_path(_bare(url))


def host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, "://([^/?#]*)", 1))


def key_host(key: Column) -> Column:
    return F.substring_index(key, "/", 1)


def href_of(attributes: Column) -> Column:
    """The value of the first href among an anchor's attributes; null without one."""
    first = F.try_element_at(F.filter(F.regexp_extract_all(attributes, F.lit(ATTRIBUTE), F.lit(0)), lambda a: a.rlike(r"(?i)^href\s*=")), F.lit(1))
    value = F.regexp_replace(first, r"(?is)^href\s*=\s*", "")
    quoted = F.substring(value, 1, 1).isin('"', "'")
    value = F.when(quoted, F.substring(value, F.lit(2), F.length(value) - 2)).otherwise(value)
    return F.replace(F.regexp_replace(F.regexp_replace(value, r"^\s+|\s+$", ""), r"[\t\r\n]", ""), F.lit("&amp;"), F.lit("&"))


def without_dots(key: Column) -> Column:
    """key with . and .. of its path worked off."""
    path = F.slice(F.split(key, "/"), F.lit(2), F.size(F.split(key, "/")))
    step = lambda a, x: F.when(x == ".", a).when(x == "..", F.regexp_replace(a, "/[^/]*$", "")).otherwise(F.concat(a, F.lit("/"), x))
    end = F.when(F.try_element_at(path, F.lit(-1)).isin(".", ".."), "/").otherwise("")
    return F.when(F.contains(key, F.lit("/.")), F.concat(key_host(key), F.aggregate(path, F.lit(""), step), end)).otherwise(key)


def target_key(key: Column, href: Column) -> Column:
    """The key that href means on the page of this key; null for other schemes."""
    to = F.regexp_replace(href, r"(?s)[?#].*$", "")
    return without_dots(
        F.when(to.rlike("(?i)^https?://[^/]"), with_path(F.regexp_replace(to, "(?i)^https?://", "")))
        .when(to.rlike("^[a-zA-Z][a-zA-Z0-9+.-]*:"), F.lit(None))
        .when(to.rlike("^//[^/]"), with_path(F.substring(to, F.lit(3), F.length(to))))
        .when(to.startswith("/"), F.concat(key_host(key), to))
        .when(to == "", key)
        .otherwise(F.concat(F.regexp_replace(key, "[^/]*$", ""), to))
    )


def extract_links(pages: DataFrame) -> DataFrame:
    """src_key, dst_key for each anchor, as often as it stands there; only url and html are read."""
    anchors = F.explode(F.regexp_extract_all(F.regexp_replace("html", RAW, " "), F.lit(ANCHOR), F.lit(1)))
    rows = pages.select(page_key(F.col("url")).alias("src_key"), anchors.alias("a")).select("src_key", href_of(F.col("a")).alias("href"))
    return rows.where("src_key IS NOT NULL AND href IS NOT NULL").select("src_key", target_key(F.col("src_key"), F.col("href")).alias("dst_key")).where("dst_key IS NOT NULL")


def page_keys(pages: DataFrame) -> DataFrame:
    return pages.select(page_key(F.col("url")).alias("key")).where("key IS NOT NULL")
