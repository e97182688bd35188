"""DuckDB text for the oracles: graphs as CTEs, and costs of candidates worked out with joins and windows only."""

from __future__ import annotations

from ..functions.codes import length_sql
from ..functions.ints import fold_sql
from ..params import DEFAULT_CODES

_BARE = "regexp_extract(url, '^(?:[a-zA-Z]+://)?([^?#]*)', 1)"


def _pathed(bare: str) -> str:
    return f"(lower(split_part({bare}, '/', 1)) || CASE WHEN contains({bare}, '/') THEN substr({bare}, strpos({bare}, '/')) ELSE '/' END)"


KEY = _pathed(_BARE)
_RAW = "|".join(["<!--.*?-->", *(f"<{t}\\b.*?</{t}\\s*>" for t in ("script", "style", "textarea", "template", "title", "noscript", "iframe"))])
#: Anchors by the rule, in steps: raw text goes, attributes up to the first href, the value, what it means on its page, dots.
_WEB = f"""pg AS (SELECT {KEY} AS s, regexp_replace(html, '(?is){_RAW}', ' ', 'g') AS html FROM pages WHERE url IS NOT NULL),
wa AS (SELECT s, unnest(regexp_extract_all(html, '(?is)<a(\\s(?:[^>"'']|"[^"]*"|''[^'']*'')*)>', 1)) AS a FROM pg),
wq AS (SELECT s, regexp_extract(a, '(?is)^(?:[\\s/]+[^\\s=>/"'']+(?:\\s*=\\s*(?:"[^"]*"|''[^'']*''|[^\\s>"'']+))?)*?[\\s/]+href\\s*=\\s*("[^"]*"|''[^'']*''|[^\\s>"'']+)', 1) AS q FROM wa),
wv AS (SELECT s, regexp_replace(regexp_replace(replace(trim(CASE WHEN q[1] IN ('"', '''') THEN q[2:-2] ELSE q END, ' ' || chr(9) || chr(10) || chr(13)), '&amp;', '&'), '[\\t\\r\\n]', '', 'g'), '(?s)[?#].*$', '') AS v FROM wq WHERE q <> ''),
wu AS (SELECT s, CASE WHEN v = '' THEN s WHEN regexp_matches(v, '(?i)^https?://[^/]') THEN {_pathed("substr(v, strpos(v, '//') + 2)")} WHEN regexp_matches(v, '^[a-zA-Z][a-zA-Z0-9+.-]*:') THEN NULL
 WHEN regexp_matches(v, '^//[^/]') THEN {_pathed("substr(v, 3)")} WHEN v[1] = '/' THEN split_part(s, '/', 1) || v ELSE regexp_extract(s, '^.*/') || v END AS u FROM wv),
links AS (SELECT s, CASE WHEN contains(u, '/.') THEN split_part(u, '/', 1) || list_reduce(string_split(u, '/')[2:], lambda a, x: CASE x WHEN '.' THEN a WHEN '..' THEN regexp_replace(a, '/[^/]*$', '') ELSE a || '/' || x END, '') || CASE WHEN regexp_matches(u, '/\\.\\.?$') THEN '/' ELSE '' END ELSE u END AS t FROM wu WHERE u IS NOT NULL),
keys AS (SELECT s AS key FROM links UNION SELECT t FROM links UNION SELECT s FROM pg),
nodes AS (SELECT row_number() OVER (ORDER BY key) - 1 AS node, key FROM keys)"""
_CONV = """turns AS (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nx FROM conversations),
links AS (SELECT lpad(CAST(conv_id AS VARCHAR), 12, '0') || '/' || lpad(CAST(turn AS VARCHAR), 6, '0') AS s, lpad(CAST(conv_id AS VARCHAR), 12, '0') || '/' || lpad(CAST(nx AS VARCHAR), 6, '0') AS t FROM turns WHERE nx IS NOT NULL),
keys AS (SELECT s AS key FROM links UNION SELECT t FROM links UNION SELECT lpad(CAST(conv_id AS VARCHAR), 12, '0') || '/' || lpad(CAST(turn AS VARCHAR), 6, '0') FROM conversations),
nodes AS (SELECT row_number() OVER (ORDER BY key) - 1 AS node, key FROM keys)"""
_BY_KEYS = "arcs AS (SELECT DISTINCT {a} AS src, {b} AS dst FROM links JOIN nodes x ON x.key = s JOIN nodes y ON y.key = t), n AS (SELECT count(*) AS n FROM nodes)"
_TOK = """tok AS (SELECT doc_id, unnest(list_distinct(regexp_extract_all(lower(text), '[a-z]+'))) AS key FROM documents),
ranks AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS node FROM (SELECT DISTINCT key FROM tok))"""


def _plain(src: str, dst: str, frm: str) -> str:
    return f"arcs AS (SELECT DISTINCT CAST({src} AS BIGINT) AS src, CAST({dst} AS BIGINT) AS dst FROM {frm}), n AS (SELECT coalesce(max(src), -1) + 1 AS n FROM arcs)"


_CP = "orders JOIN lineitem ON o_orderkey = l_orderkey"
GRAPHS = {
    "pages": f"{_WEB}, {_BY_KEYS.format(a='x.node', b='y.node')}",
    "pages_t": f"{_WEB}, {_BY_KEYS.format(a='y.node', b='x.node')}",
    "sp": _plain("l_suppkey", "l_partkey", "lineitem"),
    "ps": _plain("l_partkey", "l_suppkey", "lineitem"),
    "cp": _plain("o_custkey", "l_partkey", _CP),
    "pc": _plain("l_partkey", "o_custkey", _CP),
    "op": _plain("l_orderkey", "l_partkey", "lineitem"),
    "co": _plain("o_custkey", "o_orderkey", "orders"),
    "oc": _plain("o_orderkey", "o_custkey", "orders"),
    "day": _plain("date_diff('day', DATE '1990-01-01', CAST(l_shipdate AS DATE))", "l_orderkey", "lineitem"),
    "nc": _plain("c_nationkey", "c_custkey", "customer"),
    "ue": _plain("user_id", "event_id", "events"),
    "conv": f"{_CONV}, {_BY_KEYS.format(a='x.node', b='y.node')}",
    "pp": "arcs AS (SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey), n AS (SELECT coalesce(max(src), -1) + 1 AS n FROM arcs)",
    "dt": f"{_TOK}, arcs AS (SELECT DISTINCT doc_id AS src, node AS dst FROM tok JOIN ranks USING (key)), n AS (SELECT count(*) AS n FROM documents)",
    "td": f"{_TOK}, arcs AS (SELECT DISTINCT node AS src, doc_id AS dst FROM tok JOIN ranks USING (key)), n AS (SELECT coalesce(max(src), -1) + 1 AS n FROM arcs)",
}


_DOCS_ORDERED = "(SELECT row_number() OVER (ORDER BY lang NULLS FIRST, source NULLS FIRST, text NULLS FIRST, doc_id) - 1 AS node, text FROM documents)"
GRAPHS["dt_ordered"] = GRAPHS["dt"].replace("SELECT doc_id, unnest(", "SELECT node AS doc_id, unnest(").replace("AS key FROM documents)", f"AS key FROM {_DOCS_ORDERED})")
_RECT = f"""{_WEB}, sk AS (SELECT row_number() OVER (ORDER BY key) - 1 AS node, key FROM (SELECT DISTINCT s AS key FROM pg)), tk AS (SELECT row_number() OVER (ORDER BY key) - 1 AS node, key FROM (SELECT DISTINCT t AS key FROM links)),
arcs AS (SELECT DISTINCT {{a}} AS src, {{b}} AS dst FROM links JOIN sk x ON x.key = s JOIN tk y ON y.key = t), n AS (SELECT count(*) AS n FROM {{of}})"""
GRAPHS["rect"], GRAPHS["rect_t"] = _RECT.format(a="x.node", b="y.node", of="sk"), _RECT.format(a="y.node", b="x.node", of="tk")


def _number(*parts: str) -> str:
    return f"CAST('0x' || substr(md5(concat_ws(':', '7', {', '.join(parts)})), 1, 8) AS BIGINT)"


def _synthetic(src: str, dst: str, copy: float = 0.95, site: int = 200, folder: int = 40) -> str:
    """The copying model of sources.graphs over the customers."""
    node = lambda v: f"least(greatest({v}, 0), (SELECT n - 1 FROM n))"
    kind = "CASE WHEN k < 12 THEN -1 ELSE kind END"
    return f"""n AS (SELECT coalesce(max(c_custkey), -1) + 1 AS n FROM customer), ids AS (SELECT DISTINCT CAST(c_custkey AS BIGINT) AS id FROM customer WHERE c_custkey IS NOT NULL),
bs AS (SELECT id, id // {site} * {site} AS s, id // {folder} AS f, {_number("'kind'", "id")} % 2 AS kind FROM ids),
al AS (SELECT id AS a, unnest(range(s, least(s + {min(4, site - 1)}, (SELECT n - 1 FROM n)) + 1)) AS b FROM bs
 UNION ALL SELECT id, {node(f"s - {site} + {_number(chr(39) + 'link' + chr(39), 'f', 'k', kind)} % {2 * site}")} FROM bs, range(0, 15) u(k) WHERE {_number("'u'", "id", "k")} / 4294967296.0::DOUBLE < {copy}::DOUBLE
 UNION ALL SELECT id, {node(f"id - {site // 4} + {_number(chr(39) + 'near' + chr(39), 'id')} % {site // 2}")} FROM bs UNION ALL SELECT id, {node(f"{_number(chr(39) + 'far' + chr(39), 'id')} % (SELECT n FROM n)")} FROM bs),
arcs AS (SELECT DISTINCT {src} AS src, {dst} AS dst FROM al)"""


GRAPHS["synthetic"], GRAPHS["synthetic_t"] = _synthetic("a", "b"), _synthetic("b", "a")
_NEAR = """qv AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL),
sm AS (SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.e, b.e), 9) AS s FROM qv a JOIN qv b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0),
al AS (SELECT a, b FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY s DESC, b) AS k FROM sm) WHERE k <= 8), arcs AS (SELECT {} AS src, {} AS dst FROM al), n AS (SELECT coalesce(max(vec_id), -1) + 1 AS n FROM qv)"""
GRAPHS["nn"], GRAPHS["nn_t"] = _NEAR.format("a", "b"), _NEAR.format("b", "a")


def graph(name: str, select: str) -> str:
    return f"WITH {GRAPHS[name]} {select}"


def bits(n: str, code: str) -> str:
    return length_sql(n, code, "duckdb")


def gaps_cte() -> str:
    """gp(src, dst, gap) over arcs."""
    return f"gp AS (SELECT src, dst, CASE WHEN p IS NULL THEN {fold_sql('dst - src')} ELSE dst - p - 1 END AS gap FROM (SELECT src, dst, lag(dst) OVER (PARTITION BY src ORDER BY dst) AS p FROM arcs))"


def candidates(w: int, l_min: int | None = 3, codes: dict[str, str] | None = None) -> str:
    """CTEs from arcs and n to cand(x, d, r, b, n_copied, n_int, n_res, bits): every node with r = 0, and each r with shared successors."""
    c = codes or DEFAULT_CODES
    by_int = l_min is not None
    lm = l_min if by_int else 1 << 60
    cell = "PARTITION BY x, r ORDER BY"
    return f"""dg AS (SELECT src AS x, count(*) AS d FROM arcs GROUP BY src),
un AS (SELECT x, coalesce(d, 0) AS d FROM (SELECT unnest(range(0, (SELECT n FROM n))) AS x) LEFT JOIN dg USING (x)),
pr AS (SELECT a.src AS x, k.r, count(*) AS c FROM arcs a, range(1, {w + 1}) k(r) JOIN arcs y ON y.dst = a.dst AND y.src = a.src - k.r GROUP BY ALL UNION ALL SELECT x, 0, 0 FROM un),
mk AS (SELECT pr.x, pr.r, row_number() OVER (PARTITION BY pr.x, pr.r ORDER BY y.dst) AS pos, CAST(o.dst IS NOT NULL AS INT) AS bit FROM pr JOIN arcs y ON y.src = pr.x - pr.r LEFT JOIN arcs o ON o.src = pr.x AND o.dst = y.dst WHERE pr.r > 0),
ch AS (SELECT *, CASE WHEN bit <> lag(bit, 1, 1) OVER ({cell} pos) THEN 1 ELSE 0 END AS c FROM mk),
rk AS (SELECT x, r, sum(c) OVER ({cell} pos) AS k FROM ch),
rn AS (SELECT x, r, k, count(*) AS len FROM rk GROUP BY ALL UNION ALL SELECT x, r, 0, 0 FROM mk WHERE pos = 1 AND bit = 0),
bk AS (SELECT x, r, max(k) AS b, sum(CASE WHEN k = mx THEN 0 WHEN k = 0 THEN {bits('len', c['block'])} ELSE {bits('len - 1', c['block'])} END) AS bits FROM (SELECT *, max(k) OVER (PARTITION BY x, r) AS mx FROM rn) GROUP BY x, r),
ex AS (SELECT pr.x, pr.r, a.dst FROM pr JOIN arcs a ON a.src = pr.x LEFT JOIN arcs y ON y.src = pr.x - pr.r AND y.dst = a.dst AND pr.r > 0 WHERE y.dst IS NULL),
il AS (SELECT x, r, min(dst) AS lo, count(*) AS len FROM (SELECT *, dst - row_number() OVER ({cell} dst) AS g FROM ex) GROUP BY x, r, g),
iv AS (SELECT x, r, count(*) AS i, sum(len) AS n_int, sum({bits("CASE WHEN p IS NULL THEN " + fold_sql("lo - x") + " ELSE lo - p - 1 END", c['left'])} + {bits(f'len - {l_min or 1}', c['len'])}) AS bits FROM (SELECT *, lag(lo + len) OVER ({cell} lo) AS p FROM il WHERE len >= {lm}) GROUP BY x, r),
rs AS (SELECT x, r, count(*) AS n_res, sum({bits("CASE WHEN p IS NULL THEN " + fold_sql("v - x") + " ELSE v - p - 1 END", c['residual'])}) AS bits FROM (SELECT *, lag(v) OVER ({cell} v) AS p FROM (SELECT x, r, unnest(range(lo, lo + len)) AS v FROM il WHERE len < {lm})) GROUP BY x, r),
cand AS MATERIALIZED (SELECT pr.x, un.d, pr.r, coalesce(bk.b, 0) AS b, pr.c AS n_copied, coalesce(iv.n_int, 0) AS n_int, coalesce(rs.n_res, 0) AS n_res, CAST({bits('un.d', c['d'])} + CASE WHEN un.d > 0{'' if w else ' AND false'} THEN {bits('pr.r', c['r'])} ELSE 0 END
 + CASE WHEN pr.r > 0 THEN {bits('bk.b', c['b'])} + bk.bits ELSE 0 END + CASE WHEN un.d > pr.c THEN {bits('coalesce(iv.i, 0)', c['i']) if by_int else '0'} + coalesce(iv.bits, 0) + coalesce(rs.bits, 0) ELSE 0 END AS BIGINT) AS bits
 FROM pr JOIN un ON un.x = pr.x LEFT JOIN bk ON bk.x = pr.x AND bk.r = pr.r LEFT JOIN iv ON iv.x = pr.x AND iv.r = pr.r LEFT JOIN rs ON rs.x = pr.x AND rs.r = pr.r)"""


def choices(w: int, r_max: int | None, name: str, where: str = "") -> str:
    """CTE `name`(x, r, bits, chain): the pass from left to right with the last w chain lengths as state. Needs cand."""
    limit = 1 << 30 if r_max is None else r_max
    return f"""{name}_l AS MATERIALIZED (SELECT x, list({{'r': r, 'bits': bits}} ORDER BY bits, r) AS c FROM cand WHERE r <= {w}{where} GROUP BY x),
{name}_r AS (SELECT CAST(-1 AS BIGINT) AS x, CAST({[0] * w} AS INT[]) AS ring, CAST(0 AS BIGINT) AS r, CAST(0 AS BIGINT) AS bits, 0 AS chain
 UNION ALL SELECT x, list_prepend(chain, ring[1:{w - 1}]), r, bits, chain FROM (SELECT x, ring, CAST(p.r AS BIGINT) AS r, p.bits AS bits, CASE WHEN p.r = 0 THEN 0 ELSE ring[p.r] + 1 END AS chain
 FROM (SELECT l.x, q.ring, list_filter(l.c, lambda e: e.r = 0 OR q.ring[e.r] < {limit})[1] AS p FROM {name}_r q JOIN {name}_l l ON l.x = q.x + 1))),
{name} AS (SELECT x, r, bits, chain FROM {name}_r WHERE x >= 0)"""


def with_choice(g: str, w: int, r_max: int | None, select: str, l_min: int | None = 3) -> str:
    return f"WITH RECURSIVE {GRAPHS[g]}, {candidates(w, l_min)}, {choices(w, r_max, 'ch1')} {select}"


def values() -> str:
    """CTEs after with_choice(..., name ch1): dch(x, d, r, bits, n_copied) of the chosen records, and vals(kind, value) of all that they write."""
    return f"""dch AS (SELECT c.x, c.d, c.r, c.bits, c.n_copied FROM ch1 JOIN cand c USING (x, r)), mx AS (SELECT x, r, k, len, max(k) OVER (PARTITION BY x, r) AS mx FROM rn),
vals AS (SELECT 'd' AS kind, d AS value FROM dch UNION ALL SELECT 'r', r FROM dch WHERE d > 0 UNION ALL SELECT 'b', bk.b FROM dch JOIN bk USING (x, r)
 UNION ALL SELECT 'block', CASE WHEN k = 0 THEN len ELSE len - 1 END FROM dch JOIN mx USING (x, r) WHERE k < mx.mx
 UNION ALL SELECT 'i', coalesce(iv.i, 0) FROM dch LEFT JOIN iv USING (x, r) WHERE d > n_copied
 UNION ALL SELECT 'left', CASE WHEN p IS NULL THEN {fold_sql("lo - x")} ELSE lo - p - 1 END FROM dch JOIN (SELECT *, lag(lo + len) OVER (PARTITION BY x, r ORDER BY lo) AS p FROM il WHERE len >= 3) USING (x, r)
 UNION ALL SELECT 'len', len - 3 FROM dch JOIN il USING (x, r) WHERE len >= 3
 UNION ALL SELECT 'residual', CASE WHEN p IS NULL THEN {fold_sql("v - x")} ELSE v - p - 1 END FROM dch JOIN (SELECT *, lag(v) OVER (PARTITION BY x, r ORDER BY v) AS p FROM (SELECT x, r, unnest(range(lo, lo + len)) AS v FROM il WHERE len < 3)) USING (x, r))"""


def grid(g: str, ws=(1, 3, 7), rs=(None, 3, 1), label: str | None = None) -> str:
    """Rows of measures for each cell; a cell's choice is a CTE of its own."""
    ctes, rows = [], []
    for w in ws:
        for r in rs:
            name = f"c{w}_{r or 0}"
            ctes.append(choices(w, r, name))
            rows.append(
                f"SELECT '{label or g}' AS graph, {w} AS w, {r if r is not None else 'CAST(NULL AS INT)'} AS r_max, count(*) AS n, (SELECT count(*) FROM arcs) AS m, CAST(sum(bits) AS BIGINT) AS bits, "
                f"round(sum(bits) / CAST(count(*) AS DOUBLE), 6) AS bits_per_node, round(sum(bits) / CAST((SELECT count(*) FROM arcs) AS DOUBLE), 6) AS bits_per_link, round(sum(chain) / CAST(count(*) AS DOUBLE), 6) AS avg_chain, max(chain) AS chain_max, count(*) FILTER (r > 0) AS n_ref FROM {name}"
            )
    return f"WITH RECURSIVE {GRAPHS[g]}, {candidates(max(ws))}, {', '.join(ctes)} " + " UNION ALL ".join(rows)
