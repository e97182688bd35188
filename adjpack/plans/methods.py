"""Queries over the methods, baselines, measures and workloads, each with its DuckDB text where SQL can say it."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import codes, ints
from ..operators import adjacency, analytics, baselines, chains, explore, gaps, intervals, measures, numbering, offsets, packed, reference, shards, stats, verbs
from ..operators.graph import Graph
from ..params import KINDS, PackParams
from ..sources import graphs as G
from ..sources import web
from ..sources.tables import cut, load, new_folder
from . import sqltext as S

P = PackParams()
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def joined(col: str, alias: str):
    return F.array_join(F.transform(col, lambda v: v.cast("string")), ",").alias(alias)


# ---------------------------------------------------------------- numbering, lists, gaps

query("pages_arcs", f"WITH {S._WEB} SELECT DISTINCT s AS src_key, t AS dst_key FROM links")(lambda s, d: web.extract_links(load(s, d, "pages")).distinct())
query("pages_nodes", f"WITH {S._WEB} SELECT node, key FROM nodes")(lambda s, d: G.pages(s, d).nodes)
for _g in ("pages", "pages_t"):
    query(f"{_g}_adj" if _g == "pages" else "pages_transpose_adj", S.graph(_g, "SELECT x AS node, count(dst) AS d, coalesce(string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst), '') AS succ FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x"))(
        lambda s, d, g=_g: adjacency.build(G.load_graph(s, d, g)).select("node", "d", joined("succ", "succ"))
    )
for _g in ("sp", "ps"):
    query(f"{_g}_degree", S.graph(_g, "SELECT x AS node, count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x"))(lambda s, d, g=_g: adjacency.degrees(G.load_graph(s, d, g)))


@query("fold_roundtrip", f"SELECT c_custkey, v, {ints.fold_sql('v')} AS folded, v AS back FROM (SELECT c_custkey, CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer)")
def fold_roundtrip(s, d):
    t = load(s, d, "customer").select("c_custkey", F.round(F.col("c_acctbal") * 100).cast("long").alias("v"))
    t = t.withColumn("folded", ints.fold(F.col("v")))
    return t.withColumn("back", ints.unfold(F.col("folded")))


for _g in ("pages", "cp"):
    query(f"{_g}_gaps", S.graph(_g, "") + f", {S.gaps_cte()} SELECT src AS node, dst AS succ, gap FROM gp")(lambda s, d, g=_g: gaps.encode_long(G.load_graph(s, d, g).arcs))


@query("gaps_decode_roundtrip", S.graph("pages", "SELECT src AS node, dst AS succ FROM arcs"))
def gaps_decode_roundtrip(s, d):
    back = gaps.decode(gaps.encode(adjacency.build(G.pages(s, d))))
    return back.select("node", F.explode("succ").alias("succ"))


@query("code_lengths", "SELECT o_orderkey AS n, " + ", ".join(f"CAST({S.bits('o_orderkey', c)} AS BIGINT) AS {c}" for c in codes.ALL) + " FROM orders")
def code_lengths(s, d):
    t = load(s, d, "orders").select(F.col("o_orderkey").alias("n"))
    return t.select("n", *[codes.length("n", c).alias(c) for c in codes.ALL])


_NAIVE = ("pages", "sp", "ps", "cp", "op", "nc")
query("naive_bits", " UNION ALL ".join(f"SELECT * FROM ({S.graph(g, f'''SELECT '{g}' AS graph, n, (SELECT count(*) FROM arcs) AS m, (n + (SELECT count(*) FROM arcs)) * 32 AS bits FROM n''')})" for g in _NAIVE))(
    lambda s, d: _union(baselines.naive_bits(G.load_graph(s, d, g)).select(F.lit(g).alias("graph"), "*") for g in _NAIVE)
)


def _union(frames):
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


_CODES = ("gamma", "delta", "zeta2", "zeta3", "zeta5", "nibble")
query(
    "gap_bits_by_code",
    " UNION ALL ".join(
        f"SELECT * FROM ({S.graph(g, '')}, {S.gaps_cte()}, dg AS (SELECT count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x) "
        + " UNION ALL ".join(f"SELECT '{g}' AS graph, '{c}' AS code, (SELECT count(*) FROM arcs) AS m, CAST((SELECT sum({S.bits('gap', c)}) FROM gp) + (SELECT sum({S.bits('d', c)}) FROM dg) AS BIGINT) AS bits" for c in _CODES) + ")"
        for g in ("pages", "pages_t", "sp", "ps", "cp")
    ),
)(lambda s, d: _union(baselines.gap_bits(G.load_graph(s, d, g), _CODES).select(F.lit(g).alias("graph"), "*") for g in ("pages", "pages_t", "sp", "ps", "cp")))

# ---------------------------------------------------------------- references, blocks, intervals

_MASK = "mk AS (SELECT y.src + 1 AS node, y.dst AS succ, row_number() OVER (PARTITION BY y.src ORDER BY y.dst) - 1 AS pos, CASE WHEN o.dst IS NULL THEN 0 ELSE 1 END AS bit FROM arcs y LEFT JOIN arcs o ON o.src = y.src + 1 AND o.dst = y.dst WHERE y.src + 1 IN (SELECT src FROM arcs))"
_RUNS = f"""{_MASK}, rk AS (SELECT *, sum(c) OVER (PARTITION BY node ORDER BY pos) AS k FROM (SELECT *, CASE WHEN bit <> lag(bit, 1, 1) OVER (PARTITION BY node ORDER BY pos) THEN 1 ELSE 0 END AS c FROM mk)),
rn AS (SELECT node, k, count(*) AS run FROM rk GROUP BY node, k UNION ALL SELECT node, 0, 0 FROM mk WHERE pos = 0 AND bit = 0)"""


@query("ps_copylist", S.graph("ps", "").rstrip() + f", {_MASK}, ex AS (SELECT src AS node, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS extra FROM arcs a WHERE NOT EXISTS (SELECT 1 FROM arcs y WHERE y.src = a.src - 1 AND y.dst = a.dst) GROUP BY src) SELECT m.node, bits, coalesce(extra, '') AS extra FROM (SELECT node, string_agg(CAST(bit AS VARCHAR), '' ORDER BY pos) AS bits FROM mk GROUP BY node) m LEFT JOIN ex ON ex.node = m.node")
def ps_copylist(s, d):
    arcs = cut(G.ps(s, d).arcs)
    flat = lambda df, v, o, sep, name: df.groupBy("node").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(o, v))), lambda x: x[v].cast("string")), sep).alias(name))
    ex = reference.extras_long(arcs).withColumn("s", F.col("succ"))
    return flat(reference.copy_list_long(arcs), "bit", "pos", "", "bits").join(flat(ex, "s", "succ", ",", "extra"), "node", "left").select("node", "bits", F.coalesce("extra", F.lit("")).alias("extra"))


@query("ps_copyblocks", S.graph("ps", "").rstrip() + f", {_RUNS} SELECT node, CAST(k AS BIGINT) AS k, run, CASE WHEN k = max(k) OVER (PARTITION BY node) THEN NULL WHEN k = 0 THEN run ELSE run - 1 END AS stored FROM rn")
def ps_copyblocks(s, d):
    return reference.blocks_long(reference.copy_list_long(cut(G.ps(s, d).arcs)))


@query("ps_beta", S.graph("ps", "").rstrip() + f", {_MASK} SELECT node, CAST(sum(bit) AS BIGINT) AS by_mask, CAST(sum(bit) AS BIGINT) AS by_blocks, CAST(sum(bit) AS BIGINT) AS by_arrays FROM mk GROUP BY node")
def ps_beta(s, d):
    """The copied count by the mask, by runs in long form, and by stored blocks in array form."""
    arcs = cut(G.ps(s, d).arcs)
    mask = cut(reference.copy_list_long(arcs))
    a = mask.groupBy("node").agg(F.sum("bit").alias("by_mask"), F.transform(F.array_sort(F.collect_list(F.struct("pos", "bit"))), lambda x: x["bit"] == 1).alias("m"))
    b = reference.copied_long(reference.blocks_long(mask))
    return a.join(b, "node").select("node", "by_mask", F.col("n_copied").alias("by_blocks"), reference.copied(reference.blocks(F.col("m")), F.size("m").cast("long")).alias("by_arrays"))


_ISL = "il AS (SELECT src AS node, min(dst) AS lo, count(*) AS len FROM (SELECT *, dst - row_number() OVER (PARTITION BY src ORDER BY dst) AS g FROM arcs) GROUP BY src, g)"
for _g, _q in (("sp", "sp_intervals"), ("pages_t", "pages_t_intervals")):
    query(_q, S.graph(_g, "").rstrip() + f", {_ISL} " + " UNION ALL ".join(f"SELECT {lm} AS l_min, node, lo AS \"left\", len, CASE WHEN p IS NULL THEN {ints.fold_sql('lo - node')} ELSE lo - p - 1 END AS left_delta, len - {lm} AS len_delta FROM (SELECT *, lag(lo + len) OVER (PARTITION BY node ORDER BY lo) AS p FROM il WHERE len >= {lm})" for lm in (2, 3)))(
        lambda s, d, g=_g: (lambda rows: _union(intervals.encode(intervals.split(rows, lm)[0], lm).select(F.lit(lm).alias("l_min"), "*") for lm in (2, 3)))(G.load_graph(s, d, g).arcs.select(F.col("src").alias("node"), F.col("dst").alias("succ")))
    )


@query("sp_residual_deltas", S.graph("sp", "").rstrip() + f", {_ISL} SELECT node, v AS succ, CASE WHEN p IS NULL THEN {ints.fold_sql('v - node')} ELSE v - p - 1 END AS delta FROM (SELECT *, lag(v) OVER (PARTITION BY node ORDER BY v) AS p FROM (SELECT node, unnest(range(lo, lo + len)) AS v FROM il WHERE len < 3))")
def sp_residual_deltas(s, d):
    return intervals.residual_deltas(intervals.split(G.sp(s, d).arcs.select(F.col("src").alias("node"), F.col("dst").alias("succ")), 3)[1])


# ---------------------------------------------------------------- candidates, choices, grids

@query("pages_candidates", S.graph("pages_t", "").rstrip() + f", {S.candidates(7)} SELECT x AS node, CAST(r AS INT) AS r, CAST(b AS BIGINT) AS b, CAST(n_copied AS BIGINT) AS n_copied, bits FROM cand")
def pages_candidates(s, d):
    return shards.candidates(G.load_graph(s, d, "pages_t"), P)


@query("exact_candidates_sharded", ORACLES["pages_candidates"])
def exact_candidates_sharded(s, d):
    """Seven shards with halos: the same rows as with one."""
    return shards.exact_candidates(G.load_graph(s, d, "pages_t"), P, 7)


_CHOICE = "SELECT x AS node, CAST(r AS INT) AS r, bits, chain AS chain_len FROM ch1"
for _w, _r, _name in ((1, None, "w1"), (3, None, "w3"), (7, None, "w7"), (7, 1, "r1"), (7, 3, "r3")):
    query(f"pages_choice_{_name}", S.with_choice("pages_t", _w, _r, _CHOICE))(lambda s, d, w=_w, r=_r: shards.choice(G.load_graph(s, d, "pages_t"), P.but(w=w, r_max=r)).select("node", "r", "bits", "chain_len"))
query("pages_choice_islands", ORACLES["pages_choice_r3"])(lambda s, d: shards.exact_choice(G.load_graph(s, d, "pages_t"), P, 5))
query("ps_choice_islands_repair", S.with_choice("ps", 3, 2, _CHOICE))(lambda s, d: shards.exact_choice(G.ps(s, d), P.but(w=3, r_max=2), 3, max_island=150))
query("pages_t7_grid", S.grid("pages") + " UNION ALL SELECT * FROM (" + S.grid("pages_t") + ")")(lambda s, d: measures.grid({"pages": (g := G.pages(s, d)), "pages_t": g.transpose()}))
query("ps_t7_grid", S.grid("ps"))(lambda s, d: measures.grid({"ps": G.ps(s, d)}))
query("sp_t7_grid", S.grid("sp"))(lambda s, d: measures.grid({"sp": G.sp(s, d)}))
query("cp_t7_grid", S.grid("cp"))(lambda s, d: measures.grid({"cp": G.cp(s, d)}))


@query("w0_lmin_ablation", " UNION ALL ".join(f"SELECT * FROM ({S.graph(g, '').rstrip()}, {S.candidates(0, lm)} SELECT '{g}' AS graph, {lm or 0} AS l_min, CAST(sum(bits) AS BIGINT) AS bits FROM cand)" for g in ("pages_t", "sp", "ps") for lm in (2, 3, 4, None)))
def w0_lmin_ablation(s, d):
    """Records without references, by least interval length; 0 stands for no intervals."""
    out = []
    for g in ("pages_t", "sp", "ps"):
        x = G.load_graph(s, d, g)
        out += [shards.grid(x, (0,), (None,), P.but(l_min=lm)).select(F.lit(g).alias("graph"), F.lit(lm or 0).alias("l_min"), "bits") for lm in (2, 3, 4, None)]
    return _union(out)


def _explicit(g: str, deletions: bool) -> str:
    """Costs with explicit lists in SQL: w = 7, no chain limit."""
    gone = f", dl AS (SELECT x, r, count(*) AS k, sum({S.bits('CASE WHEN p IS NULL THEN pos - 1 ELSE pos - p - 1 END', 'gamma')}) AS bits FROM (SELECT *, lag(pos) OVER (PARTITION BY x, r ORDER BY pos) AS p FROM mk WHERE bit = 0) GROUP BY x, r), sz AS (SELECT x, r, count(*) AS size FROM mk GROUP BY x, r)"
    cost = f"{S.bits('coalesce(dl.k, 0)', 'gamma')} + coalesce(dl.bits, 0)" if deletions else "sz.size"
    return f"""{S.graph(g, '').rstrip()}, {S.candidates(7, None)}{gone}
SELECT '{g}' AS graph, (SELECT n FROM n) AS n, (SELECT count(*) FROM arcs) AS m, CAST(sum(b) AS BIGINT) AS bits FROM (SELECT c.x, min({S.bits('c.d', 'gamma')} + CASE WHEN c.d > 0 THEN c.r + 1 ELSE 0 END + CASE WHEN c.r > 0 THEN {cost} ELSE 0 END + coalesce(rs.bits, 0)) AS b
FROM cand c LEFT JOIN sz ON sz.x = c.x AND sz.r = c.r LEFT JOIN dl ON dl.x = c.x AND dl.r = c.r LEFT JOIN rs ON rs.x = c.x AND rs.r = c.r GROUP BY c.x)"""


for _n, _del in (("copylist_bits", False), ("deletion_list_bits", True)):
    query(_n, " UNION ALL ".join(f"SELECT * FROM ({_explicit(g, _del)})" for g in ("pages_t", "ps")))(
        lambda s, d, x=_del: _union(baselines.explicit_bits(G.load_graph(s, d, g), P.but(r_max=None), x).select(F.lit(g).alias("graph"), "*") for g in ("pages_t", "ps"))
    )


@query(
    "copylist_vs_blocks",
    " UNION ALL ".join(
        [f"SELECT * FROM ({S.graph(g, '').rstrip()}, {S.candidates(w, lm)} SELECT '{g}' AS graph, '{v}' AS variant, (SELECT count(*) FROM arcs) AS m, CAST(sum(b) AS BIGINT) AS bits FROM (SELECT x, min(bits) AS b FROM cand GROUP BY x))" for g in ("pages_t", "ps") for v, w, lm in (("blocks", 7, None), ("intervals", 0, 3), ("full", 7, 3))]
        + [f"SELECT graph, '{v}', m, bits FROM ({_explicit(g, x)})" for g in ("pages_t", "ps") for v, x in (("copylist", False), ("deletions", True))]
    ),
)
def copylist_vs_blocks(s, d):
    return _union(baselines.variants(G.load_graph(s, d, g), P.but(r_max=None)).select(F.lit(g).alias("graph"), "variant", "m", "bits") for g in ("pages_t", "ps"))


@query(
    "ref_code_window",
    " UNION ALL ".join(
        f"SELECT * FROM ({S.graph('pages_t', '').rstrip()}, {S.candidates(64, 3, P.codes | {'r': c})} " + " UNION ALL ".join(f"SELECT {w} AS w, '{c}' AS r_code, (SELECT count(*) FROM arcs) AS m, CAST(sum(b) AS BIGINT) AS bits FROM (SELECT x, min(bits) AS b FROM cand WHERE r <= {w} GROUP BY x)" for w in (7, 16, 32, 64)) + ")"
        for c in ("unary", "gamma")
    ),
)
def ref_code_window(s, d):
    return explore.ref_code_window(G.load_graph(s, d, "pages_t"))


_KIND_CODES = " UNION ALL ".join(f"SELECT k.kind, '{c}' AS code, CAST(coalesce(sum({S.bits('value', c)}), 0) AS BIGINT) AS bits FROM kinds k LEFT JOIN vals v ON v.kind = k.kind GROUP BY k.kind" for c in codes.ALL[:9])
query("best_codes", S.with_choice("pages_t", 7, 3, "").rstrip() + f", {S.values()}, kinds AS (SELECT unnest({list(KINDS)}) AS kind) {_KIND_CODES}")(lambda s, d: explore.best_codes(G.load_graph(s, d, "pages_t"), P))
query(
    "param_grid",
    " UNION ALL ".join(
        f"SELECT * FROM ({S.graph('pages_t', '').rstrip()}, {S.candidates(7, lm, P.codes | {'residual': c})} " + " UNION ALL ".join(f"SELECT {w} AS w, {lm or 0} AS l_min, '{c}' AS residual, CAST(sum(b) AS BIGINT) AS bits FROM (SELECT x, min(bits) AS b FROM cand WHERE r <= {w} GROUP BY x)" for w in (1, 7)) + ")"
        for lm in (2, 3, None) for c in ("zeta2", "zeta3", "gamma")
    ),
)(lambda s, d: explore.grid(G.load_graph(s, d, "pages_t")))
query("redundant_intervals")(lambda s, d: explore.redundant_intervals(G.load_graph(s, d, "pages_t"), P))
query("link_classes", S.with_choice("pages_t", 7, None, "SELECT 7 AS w, CAST(NULL AS INT) AS r_max, (SELECT count(*) FROM arcs) AS m, CAST(sum(n_copied) AS BIGINT) AS n_copied, CAST(sum(n_int) AS BIGINT) AS n_interval, CAST(sum(n_res) AS BIGINT) AS n_residual FROM ch1 JOIN cand USING (x, r)"))(
    lambda s, d: measures.link_classes(shards.grid(G.load_graph(s, d, "pages_t"), (7,), (None,)))
)


@query("front_coded_keys", f"WITH {S._WEB}, p AS (SELECT node, key, coalesce(lag(key) OVER (PARTITION BY node // 64 ORDER BY node), '') AS prev FROM nodes), q AS (SELECT *, least(length(key), length(prev), 255) AS m FROM p), f AS (SELECT node, key, coalesce(list_filter(range(1, m + 1), lambda i: key[i] <> prev[i])[1] - 1, m) AS shared FROM q) SELECT node, CAST(shared AS BIGINT) AS shared, 16 + 8 * strlen(key[shared + 1:]) AS bits FROM f")
def front_coded_keys(s, d):
    return numbering.front_coded_bits(G.pages(s, d).nodes)


query("key_lookup", f"WITH {S._WEB} SELECT key, node FROM nodes")(lambda s, d: (lambda n: numbering.lookup_key(n, numbering.lookup_node(n, n.select("node")).select("key")))(G.pages(s, d).nodes))
_BY_KIND = " UNION ALL ".join(f"SELECT '{k}' AS kind, count(value) AS n, CAST(coalesce(sum({S.bits('value', c)}), 0) AS BIGINT) AS bits FROM vals WHERE kind = '{k}'" for k, c in P.codes.items())
query("bits_by_component", S.with_choice("pages_t", 7, None, "").rstrip() + f", {S.values()} {_BY_KIND}")(lambda s, d: shards.component_bits(G.load_graph(s, d, "pages_t"), P.but(r_max=None)))
query("chain_lengths", S.with_choice("pages_t", 7, None, "SELECT x AS node, chain AS chain_len FROM ch1"))(lambda s, d: chains.lengths(shards.choice(G.load_graph(s, d, "pages_t"), P.but(r_max=None))))
query("chain_histogram", S.with_choice("ps", 7, None, "SELECT chain AS chain_len, count(*) AS nodes FROM ch1 GROUP BY chain"))(lambda s, d: chains.histogram(shards.choice(G.ps(s, d), P.but(r_max=None))))

# ---------------------------------------------------------------- statistics

_HIST = "hs AS (SELECT gap, count(*) AS n FROM (SELECT dst - lag(dst) OVER (PARTITION BY src ORDER BY dst) AS gap FROM arcs) WHERE gap IS NOT NULL GROUP BY gap)"
for _g, _n in (("pages", "gap_hist_pages"), ("pages_t", "gap_hist_pages_t"), ("cp", "gap_hist_cp")):
    query(_n, S.graph(_g, "").rstrip() + f", {_HIST} SELECT gap, n FROM hs")(lambda s, d, g=_g: stats.gap_histogram(G.load_graph(s, d, g)))
query(
    "power_law",
    " UNION ALL ".join(
        f"SELECT * FROM ({S.graph(g, '').rstrip()}, {_HIST} SELECT '{g}' AS graph, CASE WHEN NOT isnan(regr_slope(ln(n), ln(gap))) THEN round(regr_slope(ln(n), ln(gap)), 6) END AS slope, CASE WHEN NOT isnan(regr_intercept(ln(n), ln(gap))) THEN round(regr_intercept(ln(n), ln(gap)), 6) END AS intercept, CASE WHEN NOT isnan(regr_r2(ln(n), ln(gap))) THEN round(regr_r2(ln(n), ln(gap)), 6) END AS r2, round(max(n) FILTER (gap = 1) / exp(regr_intercept(ln(n), ln(gap))), 6) AS excess FROM hs)"
        for g in ("pages", "pages_t", "cp")
    ),
)(lambda s, d: _union(stats.power_law(stats.gap_histogram(G.load_graph(s, d, g))).select(F.lit(g).alias("graph"), "*") for g in ("pages", "pages_t", "cp")))
query("gap_hist_log_binned", S.graph("cp", "").rstrip() + f", {_HIST} SELECT CAST(length(bin(gap)) - 1 AS BIGINT) AS bin, count(*) AS gaps, round(sum(n) / pow(2.0, length(bin(gap)) - 1), 6) AS density FROM hs GROUP BY 1, length(bin(gap))")(lambda s, d: stats.log_binned(stats.gap_histogram(G.cp(s, d))))
query("locality_share", S.graph("pages", "SELECT count(*) AS m, CAST(sum(CAST(split_part(a.key, '/', 1) = split_part(b.key, '/', 1) AS INT)) AS BIGINT) AS same_host, max(abs(src - dst)) AS farthest, quantile_cont(abs(src - dst), 0.1) AS p10, quantile_cont(abs(src - dst), 0.5) AS p50, quantile_cont(abs(src - dst), 0.9) AS p90 FROM arcs JOIN nodes a ON a.node = src JOIN nodes b ON b.node = dst"))(lambda s, d: stats.locality(G.pages(s, d)))
_SIM = "WITH {} SELECT '{}' AS graph, CAST(r AS INT) AS r, count(*) AS pairs, CAST(sum(c) AS BIGINT) AS shared FROM (SELECT a.src, k.r, count(*) AS c FROM arcs a, range(1, 8) k(r) JOIN arcs y ON y.dst = a.dst AND y.src = a.src - k.r GROUP BY ALL) GROUP BY r"
query("similarity_w", " UNION ALL ".join(f"SELECT * FROM ({_SIM.format(S.GRAPHS[g], g)})" for g in ("pages_t", "ps")))(lambda s, d: _union(stats.similarity(G.load_graph(s, d, g)).select(F.lit(g).alias("graph"), "*") for g in ("pages_t", "ps")))
query(
    "similarity_concentration",
    S.graph("ps", "").rstrip()
    + ", b AS (SELECT x, max(c) AS s FROM (SELECT a.src AS x, k.r, count(*) AS c FROM arcs a, range(1, 8) k(r) JOIN arcs y ON y.dst = a.dst AND y.src = a.src - k.r GROUP BY ALL) GROUP BY x) SELECT CAST(CASE WHEN coalesce(s, 0) = 0 THEN 0 ELSE least(4, floor(s * 4 / d) + 1) END AS BIGINT) AS bucket, count(*) AS lists FROM (SELECT src AS x, count(*) AS d FROM arcs GROUP BY src) LEFT JOIN b USING (x) GROUP BY 1",
)(lambda s, d: stats.concentration(G.ps(s, d)))
query("consecutivity", S.graph("sp", "").rstrip() + f", {_ISL} SELECT len, count(*) AS intervals FROM il GROUP BY len")(lambda s, d: stats.consecutivity(G.sp(s, d)))
_DUAL = "WITH {} SELECT '{}' AS graph, (SELECT count(*) FROM arcs a JOIN arcs b ON b.src = a.src AND b.dst = a.dst + 1) AS consecutive, (SELECT count(*) FROM arcs a JOIN arcs b ON b.src = a.src AND b.dst = a.dst + 1) AS shared, (SELECT count(*) FROM arcs a JOIN arcs b ON b.dst = a.dst AND b.src = a.src + 1) AS consecutive_t, (SELECT count(*) FROM arcs a JOIN arcs b ON b.dst = a.dst AND b.src = a.src + 1) AS shared_t"
query("duality", " UNION ALL ".join(f"SELECT * FROM ({_DUAL.format(S.GRAPHS[g], g)})" for g in ("pages", "sp", "cp")))(lambda s, d: _union(stats.duality(G.load_graph(s, d, g)).select(F.lit(g).alias("graph"), "*") for g in ("pages", "sp", "cp")))

_ORDERS = {
    "lexicographic": "key", "random": "md5(key)", "host_reversed": "array_to_string(list_reverse(string_split(split_part(key, '/', 1), '.')), '.') || substr(key, length(split_part(key, '/', 1)) + 1)",
    "path_first": "substr(key, strpos(key, '/')) || ' ' || split_part(key, '/', 1)", "degree": "-dg",
}
_BY_DEGREE = "FROM (SELECT key, coalesce(dg, 0) AS dg FROM keys LEFT JOIN (SELECT s AS key, count(DISTINCT t) AS dg FROM links GROUP BY s) USING (key)))"


@query(
    "numbering_ablation",
    " UNION ALL ".join(
        f"SELECT * FROM (WITH {S._WEB.replace('ORDER BY key', f'ORDER BY {o}, key').replace('FROM keys)', _BY_DEGREE)}, {S._BY_KEYS.format(a='x.node', b='y.node')}, {S.gaps_cte()} SELECT '{k}' AS numbering, count(*) AS m, CAST(sum({S.bits('gap', 'gamma')}) AS BIGINT) AS gap_bits FROM gp)"
        for k, o in _ORDERS.items()
    ),
)
def numbering_ablation(s, d):
    g = G.pages(s, d)
    key = F.col("key")
    orders = {"random": numbering.random_order(key), "host_reversed": numbering.host_reversed(key), "path_first": numbering.path_first(key)}
    graphs = {"lexicographic": g} | {k: g.renumber(o) for k, o in orders.items()}
    d = g.nodes.join(adjacency.degrees(g), "node")
    graphs["degree"] = g.renumber(-F.col("d"), d)
    return _union(gaps.encode_long(x.arcs).agg(F.count("*").alias("m"), F.sum(codes.length("gap", "gamma")).alias("gap_bits")).select(F.lit(k).alias("numbering"), "*") for k, x in graphs.items())


@query("key_map_both_ways", f"WITH {S._WEB.replace('ORDER BY key', 'ORDER BY ' + _ORDERS['host_reversed'] + ', key')} SELECT key, node FROM nodes")
def key_map_both_ways(s, d):
    """A stored map, asked from nodes to keys and back."""
    nodes = G.pages(s, d).nodes
    m = numbering.KeyMap.write(numbering.by(nodes.select("key"), numbering.host_reversed(F.col("key")), "key"), new_folder(s, "map"))
    return m.nodes_of(m.keys_of(nodes.select("node")).select("key"))


# ---------------------------------------------------------------- offsets and layout

def _bits(s, d, g="pages_t", p=P):
    return shards.choice(G.load_graph(s, d, g), p)


_OFF = "of AS (SELECT x AS node, bits, coalesce(sum(bits) OVER (ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS o FROM ch1)"
query("offsets_full", S.with_choice("pages_t", 7, 3, "").rstrip() + f", {_OFF} SELECT node, CAST(o AS BIGINT) AS bit_offset FROM of")(lambda s, d: offsets.full(_bits(s, d)))
query("offsets_jump_16", S.with_choice("pages_t", 7, 3, "").rstrip() + f", {_OFF} SELECT node // 16 AS block, node AS first_node, CAST(o AS BIGINT) AS bit_offset FROM of WHERE node % 16 = 0")(lambda s, d: offsets.jump(_bits(s, d), 16))
query("offset_sizes", S.with_choice("pages_t", 7, 3, "SELECT j, (SELECT n FROM n) AS n, CAST(ceil((SELECT n FROM n) / j) AS BIGINT) AS entries, CAST(ceil((SELECT n FROM n) / j) * (SELECT length(bin(CAST(sum(bits) AS BIGINT))) FROM ch1) AS BIGINT) AS size FROM (VALUES (1), (4), (16), (64)) v(j)"))(
    lambda s, d: _bits(s, d).agg(F.count("*").alias("n"), F.length(F.bin(F.sum("bits"))).alias("w")).select(F.explode(F.array(*[F.lit(j) for j in (1, 4, 16, 64)])).alias("j"), "n", "w").select("j", "n", F.ceil(F.col("n") / F.col("j")).alias("entries"), (F.ceil(F.col("n") / F.col("j")) * F.col("w")).cast("long").alias("size"))
)
query("align_overhead", S.with_choice("pages_t", 7, 3, "SELECT CAST(sum(bits) AS BIGINT) AS plain_bits, CAST(sum((bits + 7) // 8 * 8) AS BIGINT) AS aligned_bits, round(CAST(sum((bits + 7) // 8 * 8) - sum(bits) AS DOUBLE) / sum(bits), 6) AS overhead FROM ch1"))(lambda s, d: offsets.align_overhead(_bits(s, d)))
query("offsets_bytes", S.with_choice("pages_t", 7, 3, "SELECT x AS node, CAST(coalesce(sum((bits + 7) // 8) OVER (ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS byte_offset FROM ch1"))(lambda s, d: offsets.byte_aligned(_bits(s, d)))
query("offsets_tiered", S.with_choice("pages_t", 7, 3, "SELECT tier, nodes, CAST(20 AS BIGINT) AS width, CAST(ceil(nodes / CASE tier WHEN 0 THEN 16 WHEN 1 THEN 4 ELSE 1 END) * 20 AS BIGINT) AS size FROM (SELECT CAST(CASE WHEN d < 4 THEN 0 WHEN d < 16 THEN 1 ELSE 2 END AS BIGINT) AS tier, count(*) AS nodes FROM un GROUP BY 1)"))(lambda s, d: offsets.tiered(_bits(s, d), (1 << 20) - 1))
query("offsets_split", S.with_choice("pages_t", 7, 3, "").rstrip() + f", {_OFF} SELECT CASE WHEN d >= 2 THEN 'memory' ELSE 'disk' END AS part, count(*) AS entries, CAST(sum(o) AS BIGINT) AS total FROM of JOIN un ON un.x = node GROUP BY 1")(
    lambda s, d: _union(df.agg(F.count("*").alias("entries"), F.sum("bit_offset").alias("total")).select(F.lit(n).alias("part"), "*") for n, df in zip(("memory", "disk"), offsets.split_by_degree(_bits(s, d), 2)))
)
query("block_header_bits", S.with_choice("pages_t", 7, 3, f"SELECT ch1.x // 16 AS block, min(ch1.x) AS first_node, CAST(sum({S.bits('d', 'gamma')}) AS BIGINT) AS header_bits, CAST(sum(bits - {S.bits('d', 'gamma')}) AS BIGINT) AS body_bits FROM ch1 JOIN un USING (x) GROUP BY ch1.x // 16"))(lambda s, d: offsets.block_layout(_bits(s, d), 16, "gamma"))

# ---------------------------------------------------------------- packed graphs

for _g in ("dt", "td"):  # the largest graphs go through storage, so that lists aren't encoded and decoded at the same time in an executor
    query(f"roundtrip_{_g}", S.graph(_g, "SELECT src, dst FROM arcs"))(lambda s, d, g=_g: packed.pack(G.load_graph(s, d, g), P).stored().arcs())
for _g in ("pages", "pages_t", "sp", "ps", "cp", "op", "co", "oc", "day", "nc", "ue", "conv"):
    query(f"roundtrip_{_g}", S.graph(_g, "SELECT src, dst FROM arcs"))(lambda s, d, g=_g: packed.pack(G.load_graph(s, d, g), P, 3 if g in ("ps", "op") else None).arcs())
query("packed_bits", S.with_choice("pages_t", 7, 3, f"SELECT (SELECT n FROM n) AS n, CAST(sum({S.bits('d', 'gamma')}) AS BIGINT) AS degree_bits, CAST(sum(bits - {S.bits('d', 'gamma')}) AS BIGINT) AS payload_bits FROM ch1 JOIN un USING (x)"))(lambda s, d: packed.pack(G.load_graph(s, d, "pages_t"), P, 1).measures())
_LISTS = "SELECT x AS node, count(dst) AS d, coalesce(string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst), '') AS succ FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x"
for _g, _n in (("pages_t", "random_access_sample"), ("ps", "random_access_ps")):
    query(_n, S.graph(_g, _LISTS))(lambda s, d, g=_g: (lambda x: packed.pack(x, P).lookup(x.ids()).select("node", "d", joined("succ", "succ")))(G.load_graph(s, d, g)))
query("random_access_unbounded", S.graph("ps", _LISTS))(lambda s, d: (lambda x: packed.pack(x, P.but(r_max=None)).lookup(x.ids()).select("node", "d", joined("succ", "succ")))(G.ps(s, d)))
query("first_k_lazy", S.graph("ps", "SELECT x AS node, coalesce(string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) FILTER (k <= 5), '') AS succ FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY src ORDER BY dst) AS k FROM arcs) ON src = x GROUP BY x"))(
    lambda s, d: (lambda x: packed.pack(x, P).first_k(x.ids(), 5).select("node", joined("succ", "succ")))(G.ps(s, d))
)
query("degree_from_headers", S.graph("ps", "SELECT x AS node, count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x"))(lambda s, d: (lambda x: packed.pack(x, P).degree(x.ids()))(G.ps(s, d)))
@query("has_arc_lazy", S.graph("ps", "SELECT src, dst, EXISTS (SELECT 1 FROM arcs a WHERE a.src = q.src AND a.dst = q.dst) AS found FROM (SELECT src, dst FROM arcs UNION SELECT src, dst + 1 FROM arcs) q"))
def has_arc_lazy(s, d):
    """Whether each link, and the pair after each link, is there."""
    g = G.ps(s, d)
    return packed.pack(g, P).has_arc(g.arcs.select("src", F.explode(F.array(F.col("dst"), F.col("dst") + 1)).alias("dst")).distinct())


query("lazy_vs_eager_touch")(lambda s, d: (lambda x: packed.pack(x, P).touched(x.ids(), 5))(G.ps(s, d)))
query("positioning_touch")(lambda s, d: (lambda x: packed.pack(x, P.but(j=16)).positioning(x.ids()))(G.ps(s, d)))
query("repack_w7_to_w1", S.with_choice("pages_t", 1, 3, f"SELECT (SELECT n FROM n) AS n, CAST(sum({S.bits('d', 'gamma')}) AS BIGINT) AS degree_bits, CAST(sum(bits - {S.bits('d', 'gamma')}) AS BIGINT) AS payload_bits FROM ch1 JOIN un USING (x)"))(lambda s, d: packed.pack(G.load_graph(s, d, "pages_t"), P, 1).repack(P.but(w=1)).measures())


def _within(k: int) -> str:
    """A choice without references across the borders of k shards of equal size."""
    return S.choices(7, 3, f"k{k}", f" AND r <= x % (((SELECT n FROM n) + {k - 1}) // {k})")


@query("shard_cut_loss", f"WITH RECURSIVE {S.GRAPHS['ps']}, {S.candidates(7)}, {', '.join(_within(k) for k in (1, 4, 16))} " + " UNION ALL ".join(f"SELECT {k} AS shards, CAST(sum(bits) AS BIGINT) AS bits FROM k{k}" for k in (1, 4, 16)))
def shard_cut_loss(s, d):
    """shards, bits: what forbidding references across shards costs."""
    return shards.within(G.ps(s, d), (1, 4, 16), P)


_JUMPS = ", q AS (SELECT x AS node FROM ch1 UNION ALL SELECT q.node - ch1.r FROM q JOIN ch1 ON ch1.x = q.node WHERE ch1.r > 0) SELECT CAST(j AS INT) AS jump, (SELECT n FROM n) AS n, count(*) AS read, CAST(sum(node % j) AS BIGINT) AS passed FROM q, (VALUES (1), (4), (16), (64)) v(j) GROUP BY j"


@query("jump_slowdown", S.with_choice("pages_t", 7, 3, "").rstrip() + _JUMPS)
def jump_slowdown(s, d):
    """Lists that single accesses to all nodes read, and those that they pass over to find them, by the jump of known positions."""
    return packed.pack(G.load_graph(s, d, "pages_t"), P, 1).skips()


def _naive(g: str) -> str:
    return S.graph(g, f"SELECT '{g}' AS graph, 'naive' AS variant, (n + (SELECT count(*) FROM arcs)) * 32 AS bits FROM n")


_SIZES = " UNION ALL ".join(
    [f"SELECT graph, variant, bits FROM ({ORACLES['copylist_vs_blocks']})"]
    + [f"SELECT * FROM ({_naive(g)})" for g in ("pages_t", "ps")]
    + [f"SELECT * FROM ({S.graph(g, '').rstrip()}, {S.gaps_cte()}, dg AS (SELECT count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x) SELECT '{g}' AS graph, 'gaps' AS variant, CAST((SELECT sum({S.bits('gap', 'zeta3')}) FROM gp) + (SELECT sum({S.bits('d', 'zeta3')}) FROM dg) AS BIGINT) AS bits)" for g in ("pages_t", "ps")]
)


@query("size_ratios", f"SELECT graph, variant, bits, round(CAST(bits AS DOUBLE) / max(bits) FILTER (variant = 'full') OVER (PARTITION BY graph), 6) AS ratio FROM ({_SIZES})")
def size_ratios(s, d):
    """Bits of each simpler way, and over those of the full record."""

    def one(g):
        x = G.load_graph(s, d, g)
        rows = baselines.variants(x, P.but(r_max=None)).select("variant", "bits")
        rows = rows.unionAll(baselines.naive_bits(x).select(F.lit("naive"), "bits")).unionAll(baselines.gap_bits(x, ("zeta3",)).select(F.lit("gaps"), "bits"))
        rows = cut(rows, "sizes")
        full = rows.where("variant = 'full'").select(F.col("bits").alias("f"))
        return rows.crossJoin(F.broadcast(full)).select(F.lit(g).alias("graph"), "variant", "bits", F.round(F.col("bits") / F.col("f"), 6).alias("ratio"))  # one row

    return _union(one(g) for g in ("pages_t", "ps"))


@query("parquet_baseline")
def parquet_baseline(s, d):
    """graph, m, parquet_bits, full_bits: lists as compressed Parquet beside the full record (SQL can't say a file's size)."""

    def one(g):
        x = G.load_graph(s, d, g)
        bits = baselines.parquet_bits(adjacency.build(x), new_folder(s, "parquet"))
        full = shards.grid(x, (7,), (None,))
        return full.select(F.lit(g).alias("graph"), "m", F.lit(bits).cast("long").alias("parquet_bits"), F.col("bits").alias("full_bits"))

    return _union(one(g) for g in ("pages_t", "ps"))


@query("records_symbols", S.with_choice("pages_t", 7, 3, "SELECT x AS node, bits FROM ch1"))
def records_symbols(s, d):
    """Bits of a record as the sum over its symbols."""
    return shards.symbols(G.load_graph(s, d, "pages_t"), P).groupBy("node").agg(F.sum("bits").alias("bits"))


# ---------------------------------------------------------------- users of graphs, document graphs

_PR = "r{i} AS MATERIALIZED (SELECT u.x, 0.15 / n.n + 0.85 * (coalesce(g.v, 0) + l.v / n.n) AS v FROM un u CROSS JOIN n CROSS JOIN (SELECT coalesce(sum(v), 0) AS v FROM r{p} JOIN un USING (x) WHERE d = 0) l LEFT JOIN (SELECT dst, sum(v / d) AS v FROM arcs JOIN r{p} ON r{p}.x = src JOIN un ON un.x = src GROUP BY dst) g ON g.dst = u.x)"
_UN = "un AS (SELECT x, count(dst) AS d FROM (SELECT unnest(range(0, (SELECT n FROM n))) AS x) LEFT JOIN arcs ON src = x GROUP BY x)"
query("pagerank_10", S.graph("pages", "").rstrip() + f", {_UN}, r0 AS (SELECT x, 1.0::DOUBLE / n AS v FROM un, n), " + ", ".join(_PR.format(i=i + 1, p=i) for i in range(10)) + " SELECT x AS node, round(v, 9) AS rank FROM r10")(
    lambda s, d: analytics.pagerank(G.pages(s, d)).select("node", F.round("rank", 9).alias("rank"))
)
_HA = "a{i} AS MATERIALIZED (SELECT x, v / sum(v) OVER () AS v FROM (SELECT dst AS x, sum(v) AS v FROM arcs JOIN h{p} ON h{p}.x = src GROUP BY dst)), h{i} AS MATERIALIZED (SELECT x, v / sum(v) OVER () AS v FROM (SELECT src AS x, sum(v) AS v FROM arcs JOIN a{i} ON a{i}.x = dst GROUP BY src))"
query("hub_authority_10", S.graph("pages", "").rstrip() + f", {_UN}, h0 AS (SELECT x, 1.0::DOUBLE AS v FROM un), " + ", ".join(_HA.format(i=i + 1, p=i) for i in range(10)) + " SELECT un.x AS node, round(coalesce(h10.v, 0), 9) AS hub, round(coalesce(a10.v, 0), 9) AS authority FROM un LEFT JOIN h10 ON h10.x = un.x LEFT JOIN a10 ON a10.x = un.x")(
    lambda s, d: analytics.hub_authority(G.pages(s, d)).select("node", F.round("hub", 9).alias("hub"), F.round("authority", 9).alias("authority"))
)
query(
    "doc_inverted_index_bits",
    S.graph("td", "").rstrip() + f", {S.gaps_cte()}, dg AS (SELECT count(*) AS d FROM arcs GROUP BY src) " + " UNION ALL ".join(f"SELECT '{c}' AS code, (SELECT count(*) FROM arcs) AS m, CAST((SELECT sum({S.bits('gap', c)}) FROM gp) + (SELECT sum({S.bits('d', c)}) FROM dg) AS BIGINT) AS bits" for c in ("gamma", "delta", "zeta3")),
)(lambda s, d: baselines.gap_bits(G.td(s, d), ("gamma", "delta", "zeta3")))
query("doc_similarity_refs", S.grid("dt_ordered", (7,), (None, 3), "by_key") + " UNION ALL SELECT * FROM (" + S.grid("dt", (7,), (None, 3), "by_id") + ")")(lambda s, d: measures.grid({"by_key": G.dt(s, d, True), "by_id": G.dt(s, d)}, ws=(7,), rs=(None, 3)))
query("quality_subgraph", S.graph("dt", "SELECT src, dst FROM arcs WHERE src IN (SELECT doc_id FROM labels WHERE quality = 1) AND src NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)"))(
    lambda s, d: (lambda g, l: g.arcs.join(l.where("quality = 1").select(F.col("doc_id").alias("src")), "src", "left_semi").join(l.where("toxic = 1").select(F.col("doc_id").alias("src")), "src", "left_anti"))(G.dt(s, d), load(s, d, "labels"))
)
query("bench_passages", "SELECT doc_id AS src, item_id AS dst FROM documents d JOIN benchmark b ON contains(d.text, b.text)")(lambda s, d: G.db(s, d).arcs)
query("knn_graph_bits", S.grid("nn", (3,), (None, 3)) + " UNION ALL SELECT * FROM (" + S.grid("nn_t", (3,), (None, 3)) + ")")(lambda s, d: measures.grid({"nn": (g := G.nn(s, d)), "nn_t": g.transpose()}, ws=(3,), rs=(None, 3)))
query("conv_chain", S.graph("conv", "SELECT src, dst FROM arcs"))(lambda s, d: G.conv(s, d).arcs)


@query("pages_rect_grid", S.grid("rect") + " UNION ALL SELECT * FROM (" + S.grid("rect_t") + ")")
def pages_rect_grid(s, d):
    g = G.pages_rect(s, d)
    return measures.grid({"rect": g, "rect_t": g.transpose()})


@query("synthetic_grid", S.grid("synthetic") + " UNION ALL SELECT * FROM (" + S.grid("synthetic_t") + ")")
def synthetic_grid(s, d):
    g = G.customers(s, d)
    return measures.grid({"synthetic": g, "synthetic_t": g.transpose()})
