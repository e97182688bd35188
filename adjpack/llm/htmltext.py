"""Main text of HTML pages: structure first, and nearest-URL page differencing for what no markup decides.

A page is read tag by tag into a flat list of elements. Elements that are never main text (menus, headers, footers, sidebars, notices, adverts,
forms, comments of readers, scripts, styles) are left out by tag, by role, or by a whole class or id name whose words all say so; `has-sidebar` or
`comment-count-3` don't. Class names never count on inline elements, nor on an element that holds a marked main part, nor (but for
comments of readers) on article and main. If anything remains inside article or main, that is the result. Whether it does is known from the parse
alone. Otherwise the blocks that remain are lines that may be template: each page is paired with the page of the same host whose URL path
is nearest (the one before or after it in order of paths, by the longer common prefix), the two pages' lines are aligned by a longest
common subsequence, and shared lines are deleted.

Differencing alone can't give right results (README, figures): pages of one host differ in their menus and adverts, and copies of an article
share its lines. So it doesn't touch lines inside a marked main part.

Each page is parsed once. Pages of one host with the same lines are one unit, so copies and repeated rows never meet each other and get the same
text; a unit isn't paired with another version of the same page_id either. Only hashes of unmarked pages' lines are shuffled, sorted by host
and path over range partitions, and never grouped by host. The alignment takes memory in proportion to the lines, and time to the product of the
two numbers of lines over 64. Edge cases: null and empty pages give an empty text; a page without a partner on its host keeps
its lines; repeated rows (equal page_id and html) get the same text, rows of equal page_id and different html their own; unclosed tags and
cut-off pages are read as far as they go.
"""

from __future__ import annotations

import html as html_lib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common as C
from .urls import host_of, path_of

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*+)>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)(?:>|\Z)", re.S)
#: Elements by their part in a page.
RAW = frozenset("script style noscript template textarea iframe object svg math canvas title xmp".split())
OUT = frozenset("head nav header footer aside form select button menu dialog fieldset noframes audio video".split())
MAIN = frozenset("article main".split())
WRAPS = frozenset("form fieldset dialog".split())  # of OUT, those that stay if they hold a main part
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
IN_HEAD = frozenset("base link meta".split()) | RAW
BLOCK = frozenset("address article blockquote body center dd details div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 hr html li main ol p pre section summary table tbody td tfoot th thead tr ul caption".split())
ALONE = frozenset("li dt dd td th tr option".split())  # one that follows another closes it
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q ruby s samp small span strike strong sub sup time tt u var".split())
#: Words of class and id names, and roles, that mark such elements.
OUT_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising adsense sponsor sponsors sponsored promo promos promotion banner banners cookie cookies consent gdpr notice notices alert alerts popup popups modal overlay"
    " sidebar sidebars aside nav navbar navigation menu menus breadcrumb breadcrumbs masthead footer footers comment comments disqus replies respond share sharing social related recommended newsletter subscribe"
    " subscription signup login search searchform toolbar pagination pager widget widgets".split()
)
COMMENT_WORDS = frozenset("comment comments disqus replies respond".split())
HEADER_WORDS, OF_PAGE = frozenset("header headers".split()), frozenset("site page top main global masthead".split())
#: Words that may stand beside one of them in a name without changing what it says.
BESIDE = frozenset("site page top bottom left right main primary secondary global box area section sections list wrap wrapper container block blocks bar body content footer header links form the post article entry inner outer row unit slot div".split())
OUT_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert form menu menubar toolbar".split())
NUMBER = re.compile(r"\d+(?:x\d+)?\Z")
ATTR = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
WORD = re.compile(r"[A-Z]?[a-z0-9]+|[A-Z]+")


def says_out(name: str) -> str:
    """What one class or id name says of its element: "" nothing, "out", "comment" for comments of readers, "header" for the page's header."""
    words = [w.lower() for part in re.split(r"[-_]+", name) for w in WORD.findall(part)]
    rest = [w for w in words if not NUMBER.match(w)]
    if not rest:
        return ""
    own = [w for w in rest if w in OUT_WORDS]
    if own:
        if all(w in OUT_WORDS or w in BESIDE for w in rest):
            return "comment" if any(w in COMMENT_WORDS for w in own) else "out"
        return ""
    if rest[-1] in HEADER_WORDS and all(w in OF_PAGE or w in HEADER_WORDS for w in rest):
        return "header"
    return ""


class Element:
    """tag; parent; what its names say; whether it marks a main part, holds one that counts, and is left out."""

    __slots__ = ("tag", "parent", "says", "main", "holds", "gone", "inside")

    def __init__(self, tag: str, parent: Element | None, attrs: str):
        self.tag, self.parent, self.holds, self.gone, self.inside = tag, parent, False, False, False
        self.main, self.says = tag in MAIN, frozenset()
        if attrs:
            said = set()
            for k in ATTR.finditer(attrs):
                for name in (k[2] or k[3] or k[4] or "").split():
                    if k[1].lower() != "role":
                        said.add(says_out(name))
                    elif name.lower() == "main":
                        self.main = True
                    elif name.lower() in OUT_ROLES:
                        said.add("out")
            if said and tag not in INLINE and tag not in ("body", "html"):
                self.says = frozenset(said)

    def by_tag(self) -> bool:
        return self.tag in OUT and not self.main

    def open_out(self) -> bool:
        """Whether it may be left out, as far as is known where it begins."""
        return self.by_tag() or bool({"out", "comment"} & self.says)

    def decide(self) -> None:
        """Called in page order, after all of holds is known."""
        p = self.parent
        self.gone, within = (p.gone, p.inside) if p else (False, False)
        if not self.gone:
            if self.main:
                self.gone = "comment" in self.says and not self.holds
            elif self.by_tag():
                self.gone = not (self.tag == "header" and within) and not (self.tag in WRAPS and self.holds)
            elif self.says:
                self.gone = not self.holds and bool({"out", "comment"} & self.says or ("header" in self.says and not within))
        self.inside = not self.gone and (within or self.main)


def blocks(page: str) -> list[tuple[str, bool]]:
    """The page's blocks that aren't left out, in order, and whether each lies in a marked main part."""
    elements: list[Element] = []
    parts: list[tuple[str | None, Element | None]] = []  # text and where it stands; None: a block ends
    stack: list[Element] = []
    at, size = 0, len(page)
    while at < size:
        m = TOKEN.search(page, at)
        end = m.start() if m else size
        if end > at:
            parts.append((page[at:end], stack[-1] if stack else None))
        if not m:
            break
        at = m.end()
        name = m[2] or m[5]
        if not name:
            continue
        name, closing, attrs = name.lower(), bool(m[1] or m[4]), m[3] if m[2] else m[6]
        if name == "br":
            parts.append((" ", stack[-1] if stack else None))
            continue
        edge = name in BLOCK or name in OUT
        if edge:
            parts.append((None, None))
        if closing:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i].tag == name:
                    del stack[i:]
                    break
                if stack[i].open_out() and stack[i].tag not in ("li", "p", "ul", "ol"):
                    break  # an end tag inside a left-out element doesn't close what is around it
            continue
        if stack and stack[-1].tag == "head" and name not in IN_HEAD:
            stack.pop()
        if name in VOID:
            continue
        if name in RAW:
            if not attrs.endswith("/") or name not in ("svg", "math"):
                k = re.compile(rf"</{name}\b[^>]*>?", re.I).search(page, at)
                at = k.end() if k else size
            continue
        if attrs.endswith("/") and name not in BLOCK:
            continue
        if stack and ((edge and stack[-1].tag == "p") or (name in ALONE and stack[-1].tag == name)):
            stack.pop()
        e = Element(name, stack[-1] if stack else None, attrs)
        elements.append(e)
        stack.append(e)
    for e in elements:  # a main part counts for the elements around it unless a menu, sidebar or the like is between, or it is a comment itself
        if e.main and "comment" not in e.says:
            p = e.parent
            around = []
            while p and not (p.by_tag() and p.tag not in WRAPS):
                around.append(p)
                p = p.parent
            if p is None:
                for q in around:
                    q.holds = True
    for e in elements:
        e.decide()
    out: list[tuple[str, bool]] = []
    text: list[str] = []
    inside = False

    def flush() -> None:
        if text:
            t = " ".join(html_lib.unescape("".join(text)).split())
            text.clear()
            if t:
                out.append((t, inside))

    for t, e in parts:
        if t is None:
            flush()
        elif e is None or not e.gone:
            if (e is not None and e.inside) != inside:
                flush()
                inside = not inside
            text.append(t)
    flush()
    return out


def parsed(page: str | None) -> tuple[str | None, list[str] | None]:
    """(text, None) of a page with a main part that isn't empty, else (None, its lines)."""
    got = blocks(page or "")
    main = [t for t, m in got if m]
    return ("\n\n".join(main), None) if main else (None, [t for t, _ in got])


def sure_text(page: str | None) -> str:
    return parsed(page)[0] or ""


def lines(page: str | None) -> list[str]:
    return [t for t, _ in blocks(page or "")]


def _rows(a: list[int], place: dict[int, int], width: int) -> list[int]:
    """For each prefix of a: a number whose bit j is 0 if the longest common subsequence with b grows at b's place j."""
    full = (1 << width) - 1
    v, out = full, []
    for x in a:
        m = v & place.get(x, 0)
        v = ((v + m) | (v - m)) & full
        out.append(v)
    return out


def _last(a: list[int], place: dict[int, int], width: int) -> np.ndarray:
    """Length of a longest common subsequence of a with each prefix of b (0 to width places)."""
    full = (1 << width) - 1
    v = full
    for x in a:
        m = v & place.get(x, 0)
        v = ((v + m) | (v - m)) & full
    grows = np.unpackbits(np.frombuffer((full ^ v).to_bytes(-(-width // 8), "little"), np.uint8), bitorder="little")[:width]
    return np.r_[0, np.cumsum(grows, dtype=np.int64)]


def _places(b: list[int]) -> dict[int, int]:
    at: dict[int, list[int]] = {}
    for j, x in enumerate(b):
        at.setdefault(x, []).append(j)
    out = {}
    for x, js in at.items():
        flags = np.zeros(-(-len(b) // 8) * 8, np.uint8)
        flags[js] = 1
        out[x] = int.from_bytes(np.packbits(flags, bitorder="little").tobytes(), "little") if len(js) > 64 else sum(1 << j for j in js)
    return out


#: Bits of rows that an alignment keeps; a larger one is halved first.
KEPT_BITS = 1 << 25


def shared_positions(a: list[int], b: list[int]) -> list[int]:
    """Positions in a of a longest common subsequence with b."""
    out: list[int] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        lo, hi, c, d = todo.pop()
        while lo < hi and c < d and a[lo] == b[c]:
            out.append(lo)
            lo, c = lo + 1, c + 1
        while lo < hi and c < d and a[hi - 1] == b[d - 1]:
            out.append(hi - 1)
            hi, d = hi - 1, d - 1
        both = set(a[lo:hi]) & set(b[c:d])
        xi = [i for i in range(lo, hi) if a[i] in both]
        y = [v for v in b[c:d] if v in both]
        if not xi or not y:
            continue
        x = [a[i] for i in xi]
        if len(x) * len(y) <= KEPT_BITS or len(x) == 1:
            rows = _rows(x, _places(y), len(y))
            i, j = len(x), len(y)
            while i and j:
                if rows[i - 1] >> (j - 1) & 1:
                    j -= 1
                elif i > 1 and not rows[i - 2] >> (j - 1) & 1:
                    i -= 1
                else:
                    i, j = i - 1, j - 1
                    out.append(xi[i])
            continue
        # halve x: the split of y at which the two halves' common subsequences add up to most
        h = len(x) // 2
        k = int((_last(x[:h], _places(y), len(y)) + _last(x[h:][::-1], _places(y[::-1]), len(y))[::-1]).argmax())
        back = [j for j in range(c, d) if b[j] in both]
        todo.append((xi[0], xi[h], c, back[k] if k < len(back) else d))
        todo.append((xi[h], hi, back[k] if k < len(back) else d, d))
    return sorted(out)


def common_prefix(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b):
        if x != y:
            break
        n += 1
    return n


def ranked(df: DataFrame, *keys: str) -> DataFrame:
    """df, written out, with pos: its dense position in the order of keys, without any window over all rows."""
    parts = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    part = df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys)
    part = C.cut(part.withColumn("part", F.spark_partition_id()).withColumn("row", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)), "ranked")
    sizes = part.groupBy("part").agg(F.count("*").alias("size"))  # a row for each partition
    before = F.coalesce(F.sum("size").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before")
    return part.join(F.broadcast(sizes.select("part", before)), "part").withColumn("pos", F.col("before") + F.col("row")).drop("part", "row", "before")


UNIT = ["host", "h1", "h2"]


def units(rows: DataFrame) -> DataFrame:
    """rows (page_id, url, lines) with their unit, host, h1, h2 (host and content), path, and hashes of the lines."""
    own = rows.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url"))).withColumn("hashes", F.transform("lines", lambda t: F.xxhash64(t)))
    return own.withColumn("h1", F.xxhash64("hashes")).withColumn("h2", F.xxhash64("hashes", F.lit(1)))


def template_lines(rows: DataFrame) -> DataFrame:
    """rows: page_id, url, lines of unmarked pages. host, h1, h2, drop: for each unit the positions of lines that it shares with its nearest one."""
    one = units(rows.where(F.size("lines") > 0)).groupBy(*UNIT).agg(F.min("path").alias("path"), F.min("page_id").alias("lo"), F.max("page_id").alias("hi"), F.first("hashes").alias("hashes"))
    at = C.cut(ranked(one, "host", "path", "h1", "h2"), "positions")
    other = at.select(F.explode(F.array(F.col("pos") - 1, F.col("pos") + 1)).alias("pos"), F.struct("host", "path", "hashes", "lo", "hi", F.col("pos").alias("pos")).alias("o"))
    same_page = F.expr("lo <=> hi AND lo <=> o.lo AND lo <=> o.hi")
    near = at.join(other, "pos").where((F.col("host") == F.col("o.host")) & ~same_page)
    near = near.groupBy("pos").agg(*[F.first(c).alias(c) for c in (*UNIT, "path", "hashes")], F.collect_list("o").alias("others"))  # two at most

    def aligned(batches):
        for b in batches:
            drops = []
            for r in b.select(["path", "hashes", "others"]).to_pylist():
                best = max(r["others"], key=lambda o: (common_prefix(r["path"], o["path"]), -o["pos"]))
                drops.append(shared_positions(r["hashes"], best["hashes"]))
            yield pa.RecordBatch.from_arrays([*(C.field(b, c) for c in UNIT), pa.array(drops, pa.list_(pa.int32()))], names=[*UNIT, "drop"])

    return near.mapInArrow(aligned, "host string, h1 long, h2 long, drop array<int>")


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text for each row of pages (page_id, url, html)."""

    def parse(batches):
        for b in C.pieces(batches, "html"):
            got = [parsed(h) for h in C.field(b, "html").to_pylist()]
            yield pa.RecordBatch.from_arrays([C.field(b, "page_id"), C.field(b, "url"), pa.array([t for t, _ in got], pa.string()), pa.array([x for _, x in got], pa.list_(pa.string()))], names=["page_id", "url", "text", "lines"])

    pages = C.columns_only(pages, "page_id", "url", "html").withColumn("html", F.coalesce("html", F.lit("")))
    done = C.cut(pages.mapInArrow(parse, "page_id long, url string, text string, lines array<string>"), "parsed")
    drops = template_lines(done.where("text IS NULL"))
    left = "array_except(sequence(0, size(lines) - 1), coalesce(drop, cast(array() as array<int>)))"  # by hashing, in order
    kept = F.expr(f"CASE WHEN size(lines) = 0 THEN '' ELSE array_join(transform({left}, i -> lines[i]), '\n\n') END")
    rest = units(done.where("text IS NULL")).join(drops, UNIT, "left").select("page_id", "url", kept.alias("text"))
    return done.where("text IS NOT NULL").select("page_id", "url", "text").unionByName(rest)


def op8_html_text(spark, sf_dir: str) -> DataFrame:
    return extract(C.table(spark, sf_dir, "pages")).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
