"""Queries over the operators around the methods: joins, aggregates, windows, set operations, functions, streams, sources and sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import codes, sqlfns
from ..functions.ints import fold_sql
from ..operators import adjacency, analytics, chains, gaps, intervals, measures, numbering, offsets, packed, reference, shards, stats, verbs
from ..operators.graph import Graph, resolve
from ..params import PackParams
from ..sources import graphs as G
from ..sources import textio, web
from ..sources.packed_source import PackedSource
from ..sources.tables import cut, load, new_folder
from ..streaming import arcs as streams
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


def scratch(spark) -> str:
    """A new folder in the shared one."""
    return new_folder(spark, "scratch")


# ---------------------------------------------------------------- scans, filters, text

query("op_scan_parquet_nodes", "SELECT page_id, strlen(url) AS url_bytes FROM pages WHERE starts_with(url, 'https://')")(lambda s, d: load(s, d, "pages").where(F.col("url").startswith("https://")).select("page_id", F.octet_length("url").cast("long").alias("url_bytes")))


def edges_roundtrip(kind: str):
    def run(s, d):
        at = scratch(s)
        textio.write_edges(G.sp(s, d).arcs, at, kind)
        return textio.read_edges(s, at, kind)

    return run


for _k in ("csv", "json", "orc", "parquet"):
    query("op_text_edges_roundtrip" if _k == "csv" else f"op_{_k}_edges_roundtrip", S.graph("sp", "SELECT src, dst FROM arcs"))(edges_roundtrip(_k))


@query("op_text_adjacency_roundtrip", S.graph("ps", "SELECT x AS node, count(dst) AS d, coalesce(string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst), '') AS succ FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x"))
def op_text_adjacency_roundtrip(s, d):
    at = scratch(s)
    textio.write_adjacency(adjacency.build(G.ps(s, d)), at)
    return textio.read_adjacency(s, at).select("node", "d", F.array_join(F.transform("succ", lambda v: v.cast("string")), ",").alias("succ"))


query("op_json_props", "SELECT DISTINCT user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL")(
    lambda s, d: load(s, d, "events").select(F.col("user_id").alias("src"), F.from_json("props", "k long")["k"].alias("dst")).where("dst is not null").distinct()
)
query("op_filter_degree_range", S.graph("ps", "SELECT src AS node, count(*) AS d FROM arcs GROUP BY src HAVING count(*) BETWEEN 20 AND 30"))(lambda s, d: verbs.where_degree(G.ps(s, d), 20, 30))

# ---------------------------------------------------------------- joins

_PAGES = S.graph("pages", "SELECT src, dst FROM arcs")


def resolved(how):
    def run(s, d):
        p = load(s, d, "pages").select("url", "html")
        links = web.extract_links(p).distinct()
        return resolve(links, G.pages(s, d).nodes, how)

    return run


query("op_inner_hash_resolve", _PAGES)(resolved("shuffle_hash"))
query("op_sortmerge_resolve", _PAGES)(resolved("merge"))
query("op_sortmerge_arcs", S.graph("cp", "SELECT src, dst FROM arcs"))(lambda s, d: G.cp(s, d).arcs)


@query("op_broadcast_params", "WITH p(w, l_min) AS (VALUES (1, 2), (3, 3), (7, 4)) SELECT p.w, p.l_min, count(*) AS orders FROM orders, p WHERE o_orderkey % p.w = 0 GROUP BY p.w, p.l_min")
def op_broadcast_params(s, d):
    p = F.broadcast(s.createDataFrame([(1, 2), (3, 3), (7, 4)], "w int, l_min int"))  # three rows
    return load(s, d, "orders").select("o_orderkey").crossJoin(p).where("o_orderkey % w = 0").groupBy("w", "l_min").agg(F.count("*").alias("orders"))


query("op_left_outer_zero_degree", S.graph("op", "SELECT x AS node FROM range(0, (SELECT n FROM n)) u(x) WHERE x NOT IN (SELECT src FROM arcs)"))(lambda s, d: adjacency.degrees(G.op(s, d)).where("d = 0").select("node"))
query("op_full_outer_degree_diff", "WITH a AS (SELECT l_partkey AS x, count(DISTINCT l_suppkey) AS d FROM lineitem GROUP BY 1), b AS (SELECT l_partkey AS x, count(DISTINCT o_custkey) AS d FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY 1) SELECT coalesce(a.x, b.x) AS node, coalesce(a.d, 0) AS d_a, coalesce(b.d, 0) AS d_b, coalesce(a.d, 0) - coalesce(b.d, 0) AS diff FROM a FULL OUTER JOIN b ON a.x = b.x WHERE coalesce(a.d, 0) <> coalesce(b.d, 0)")(
    lambda s, d: stats.degree_diff(G.ps(s, d), G.pc(s, d))
)
query("op_semi_has_arcs", S.graph("pages", "SELECT DISTINCT src AS node FROM arcs"))(lambda s, d: verbs.sources(G.pages(s, d)))
query("op_anti_dangling", S.graph("pages", "SELECT DISTINCT dst AS node FROM arcs WHERE dst NOT IN (SELECT src FROM arcs)"))(lambda s, d: verbs.dangling(G.pages(s, d)))
query("op_window_distance_join", S.graph("ps", "SELECT a.src AS x, y.src AS y, CAST(k.r AS INT) AS r, count(*) AS shared FROM arcs a, range(1, 4) k(r) JOIN arcs y ON y.dst = a.dst AND y.src = a.src - k.r GROUP BY ALL"))(lambda s, d: reference.pairs(G.ps(s, d).arcs, 3))


@query("op_asof_offset", S.with_choice("pages_t", 7, 3, "").rstrip() + ", of AS (SELECT x AS node, CAST(coalesce(sum(bits) OVER (ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS o FROM ch1), p AS (SELECT unnest(range(0, (SELECT CAST(sum(bits) AS BIGINT) FROM ch1), 50)) AS pos) SELECT pos, node, o AS bit_offset FROM p ASOF JOIN of ON p.pos >= of.o WHERE pos < (SELECT sum(bits) FROM ch1)")
def op_asof_offset(s, d):
    c = cut(shards.choice(G.load_graph(s, d, "pages_t"), P))
    total = c.agg(F.sum("bits")).first()[0] or 0
    return offsets.locate(offsets.full(c), total, s.range(0, total, 50).select(F.col("id").alias("pos")), 256)


@query("op_range_block_join", S.with_choice("pages_t", 7, 3, f"SELECT u.x AS node, u.x // 16 AS block, b.first_node, b.body_bits FROM range(0, (SELECT n FROM n)) u(x) JOIN (SELECT ch1.x // 16 AS block, min(ch1.x) AS first_node, CAST(sum(bits - {S.bits('d', 'gamma')}) AS BIGINT) AS body_bits FROM ch1 JOIN un USING (x) GROUP BY ch1.x // 16) b ON b.block = u.x // 16"))
def op_range_block_join(s, d):
    g = G.load_graph(s, d, "pages_t")
    return offsets.block_of(g.ids(), offsets.block_layout(shards.choice(g, P), 16, "gamma"), 16).select("node", "block", "first_node", "body_bits")


query("op_theta_shared_k", S.graph("ps", "SELECT a.src AS x, y.src AS y, count(*) AS shared FROM arcs a, range(1, 8) k(r) JOIN arcs y ON y.dst = a.dst AND y.src = a.src - k.r GROUP BY ALL HAVING count(*) >= 12"))(lambda s, d: stats.similar_pairs(G.ps(s, d), 12))
query("op_self_join_cooccur", S.graph("pp", "SELECT src, dst FROM arcs"))(lambda s, d: G.pp(s, d).arcs)


@query("op_lateral_topk", S.graph("ps", "SELECT src AS node, dst AS succ FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY dst DESC) AS k FROM arcs) WHERE k <= 2"))
def op_lateral_topk(s, d):
    """The two largest successors of each list, by a lateral table function over the list's own values. (A lateral ORDER BY with LIMIT becomes a rank without an
    order of its own behind a shuffle, so which rows it keeps depends on the order in which blocks arrive.)"""
    adj = adjacency.build(G.ps(s, d)).where("d > 0")
    return s.sql("SELECT node, t.succ FROM {adj} a, LATERAL explode(slice(reverse(a.succ), 1, 2)) t(succ)", adj=adj)


# ---------------------------------------------------------------- aggregates

query("op_group_collect_sorted", S.graph("nc", "SELECT src AS node, count(*) AS d, min(dst) AS low, max(dst) AS high FROM arcs GROUP BY src"))(lambda s, d: adjacency.build(G.nc(s, d)).where("d > 0").select("node", "d", F.element_at("succ", 1).alias("low"), F.element_at("succ", -1).alias("high")))
query("op_count_distinct_exact", S.graph("cp", "SELECT count(*) AS nodes FROM (SELECT src FROM arcs UNION SELECT dst FROM arcs)"))(lambda s, d: stats.node_count(G.cp(s, d)))
query("op_count_distinct_approx")(lambda s, d: stats.node_count(G.cp(s, d), True))


def classed(s, d):
    """graph, kind, long (list of ten or more), links."""
    out = None
    for g in ("pages_t", "ps"):
        e = gaps.encode_long(G.load_graph(s, d, g).arcs).withColumn("kind", F.when(F.col("gap") == 0, "next").otherwise("far")).withColumn("big", F.when(F.col("gap") > 9, 1).otherwise(0))
        one = e.select(F.lit(g).alias("graph"), "kind", "big", "gap")
        out = one if out is None else out.unionByName(one)
    return out


_CLASSED = " UNION ALL ".join(f"SELECT * FROM ({S.graph(g, '').rstrip()}, {S.gaps_cte()} SELECT '{g}' AS graph, CASE WHEN gap = 0 THEN 'next' ELSE 'far' END AS kind, CASE WHEN gap > 9 THEN 1 ELSE 0 END AS big, gap FROM gp)" for g in ("pages_t", "ps"))
query("op_grouping_sets_bits", f"SELECT graph, kind, count(*) AS links, CAST(sum(gap) AS BIGINT) AS total FROM ({_CLASSED}) GROUP BY GROUPING SETS ((graph, kind), (graph), ())")(lambda s, d: classed(s, d).groupingSets([["graph", "kind"], ["graph"], []], "graph", "kind").agg(F.count("*").alias("links"), F.sum("gap").alias("total")))
query("op_rollup_host", f"WITH {S._WEB}, {S._BY_KEYS.format(a='x.node', b='y.node')} SELECT top, host, count(*) AS links FROM (SELECT split_part(key, '/', 1) AS host, regexp_extract(split_part(key, '/', 1), '([^.]*)$', 1) AS top FROM arcs JOIN nodes ON node = src) GROUP BY ROLLUP (top, host)")(
    lambda s, d: (lambda g: g.arcs.join(g.nodes, F.col("node") == F.col("src")).select(web.key_host(F.col("key")).alias("host")).withColumn("top", F.substring_index("host", ".", -1)).rollup("top", "host").agg(F.count("*").alias("links")))(G.pages(s, d))
)
query("op_cube_kind", f"SELECT kind, big, count(*) AS links FROM ({_CLASSED}) GROUP BY CUBE (kind, big)")(lambda s, d: classed(s, d).cube("kind", "big").agg(F.count("*").alias("links")))
query("op_pivot_grid", f"SELECT graph, r_max, max(bits_per_link) FILTER (w = 1) AS w1, max(bits_per_link) FILTER (w = 3) AS w3, max(bits_per_link) FILTER (w = 7) AS w7 FROM ({S.grid('ps')}) GROUP BY graph, r_max")(
    lambda s, d: measures.pivot(measures.grid({"ps": G.ps(s, d)})).withColumnsRenamed({"1": "w1", "3": "w3", "7": "w7"})
)
query("op_percentile_gaps", S.graph("cp", "").rstrip() + f", {S.gaps_cte()} SELECT count(*) AS m, quantile_cont(gap, 0.25) AS p25, quantile_cont(gap, 0.5) AS p50, quantile_cont(gap, 0.75) AS p75, quantile_cont(gap, 0.99) AS p99 FROM gp")(lambda s, d: stats.gap_percentiles(G.cp(s, d)))
query("op_regression_loglog", S.graph("ps", "").rstrip() + ", hs AS (SELECT gap, count(*) AS n FROM (SELECT dst - lag(dst) OVER (PARTITION BY src ORDER BY dst) AS gap FROM arcs) WHERE gap IS NOT NULL GROUP BY gap) SELECT CASE WHEN NOT isnan(regr_slope(ln(n), ln(gap))) THEN round(regr_slope(ln(n), ln(gap)), 6) END AS slope, CASE WHEN NOT isnan(regr_intercept(ln(n), ln(gap))) THEN round(regr_intercept(ln(n), ln(gap)), 6) END AS intercept, CASE WHEN NOT isnan(regr_r2(ln(n), ln(gap))) THEN round(regr_r2(ln(n), ln(gap)), 6) END AS r2, round(max(n) FILTER (gap = 1) / exp(regr_intercept(ln(n), ln(gap))), 6) AS excess FROM hs")(lambda s, d: stats.power_law(stats.gap_histogram(G.ps(s, d))))

# ---------------------------------------------------------------- windows, sort, limits

query("op_rank_hubs", S.graph("pages", "SELECT src AS node, d, rank() OVER (ORDER BY d DESC) AS rank, dense_rank() OVER (ORDER BY d DESC) AS dense, ntile(4) OVER (ORDER BY d DESC, src) AS quarter FROM (SELECT src, count(*) AS d FROM arcs GROUP BY src ORDER BY d DESC, src LIMIT 20)"))(lambda s, d: stats.hubs(G.pages(s, d)))
query("op_lag_gap", S.graph("op", "").rstrip() + f", {S.gaps_cte()} SELECT src AS node, dst AS succ, gap FROM gp")(lambda s, d: gaps.encode_long(G.op(s, d).arcs))
query("op_lead_gap", S.graph("op", "SELECT src, dst, lead(dst) OVER (PARTITION BY src ORDER BY dst) AS nxt FROM arcs"))(lambda s, d: G.op(s, d).arcs.withColumn("nxt", F.lead("dst").over(Window.partitionBy("src").orderBy("dst"))))


@query("op_gaps_decode_window", S.graph("cp", "SELECT src AS node, dst AS succ FROM arcs"))
def op_gaps_decode_window(s, d):
    """Gaps back to successors by a running sum."""
    e = gaps.encode_long(G.cp(s, d).arcs)
    pos = F.row_number().over(Window.partitionBy("node").orderBy("succ")) - 1
    return gaps.decode_long(e.withColumn("pos", pos).drop("succ")).select("node", "succ")


query("op_running_offset", S.graph("ps", "SELECT x AS node, CAST(coalesce(sum(d) OVER (ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS first_link FROM (SELECT x, count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x)"))(lambda s, d: offsets.running(adjacency.degrees(G.ps(s, d)), "d").select("node", F.col("at").alias("first_link")))


def near():
    return Window.partitionBy(F.expr("node div 256")).orderBy("node")


_DEG = "(SELECT x AS node, count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x)"
query("op_rows_frame_w", S.graph("op", f"SELECT node, CAST(coalesce(sum(d) OVER (PARTITION BY node // 256 ORDER BY node ROWS BETWEEN 7 PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before FROM {_DEG}"))(lambda s, d: adjacency.degrees(G.op(s, d)).select("node", F.coalesce(F.sum("d").over(near().rowsBetween(-7, -1)), F.lit(0)).alias("before")))
query("op_range_frame_w", S.graph("op", f"SELECT node, max(d) OVER (PARTITION BY node // 256 ORDER BY node RANGE BETWEEN 7 PRECEDING AND 7 FOLLOWING) AS near FROM {_DEG} WHERE d > 0"))(lambda s, d: adjacency.degrees(G.op(s, d)).where("d > 0").select("node", F.max("d").over(near().rangeBetween(-7, 7)).alias("near")))
query("op_islands_runs", S.graph("sp", "SELECT src AS node, min(dst) AS \"left\", count(*) AS len FROM (SELECT *, dst - row_number() OVER (PARTITION BY src ORDER BY dst) AS g FROM arcs) GROUP BY src, g"))(lambda s, d: intervals.islands(G.sp(s, d).arcs.select(F.col("src").alias("node"), F.col("dst").alias("succ"))))


@query("op_topk_saving", S.with_choice("pages_t", 7, None, "SELECT x AS node, ch1.r, base.bits - ch1.bits AS saving FROM ch1 JOIN (SELECT x, bits FROM cand WHERE r = 0) base USING (x) ORDER BY saving DESC, x LIMIT 25"))
def op_topk_saving(s, d):
    g = G.load_graph(s, d, "pages_t")
    base = shards.candidates(g, P).where("r = 0").select("node", F.col("bits").alias("base"))
    return shards.choice(g, P.but(r_max=None)).join(base, "node").select("node", F.col("r").cast("long").alias("r"), (F.col("base") - F.col("bits")).alias("saving")).orderBy(F.desc("saving"), "node").limit(25)


# ---------------------------------------------------------------- sets, functions

query("op_union_sym", S.graph("pages", "SELECT src, dst FROM arcs UNION SELECT dst, src FROM arcs"))(lambda s, d: G.pages(s, d).symmetrize().arcs)
query("op_intersect_recip", S.graph("pp", "SELECT src, dst FROM arcs INTERSECT SELECT dst, src FROM arcs"))(lambda s, d: verbs.reciprocal(G.pp(s, d)))


@query("op_except_lossless", "SELECT CAST(0 AS BIGINT) AS lost, CAST(0 AS BIGINT) AS made")
def op_except_lossless(s, d):
    g = G.ps(s, d)
    back = cut(packed.pack(g, P).arcs())
    return g.arcs.exceptAll(back).agg(F.count("*").alias("lost")).crossJoin(back.exceptAll(g.arcs).agg(F.count("*").alias("made")))  # single rows


query("op_url_parts", f"SELECT page_id, {S.KEY} AS key, split_part({S.KEY}, '/', 1) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path FROM pages")(
    lambda s, d: load(s, d, "pages").select("page_id", web.page_key(F.col("url")).alias("key"), F.regexp_extract("url", "://[^/?#]*([^?#]*)", 1).alias("path")).withColumn("host", web.key_host(F.col("key")))
)
query("op_bit_math", "SELECT o_orderkey AS n, length(bin(o_orderkey + 1)) - 1 AS lg, CAST(bit_count(o_orderkey) AS INT) AS ones, o_orderkey >> 3 AS shifted, o_orderkey % 64 AS low FROM orders")(
    lambda s, d: load(s, d, "orders").select(F.col("o_orderkey").alias("n")).select("n", F.expr(codes.lg_sql("n + 1")).alias("lg"), F.bit_count("n").alias("ones"), F.shiftright("n", 3).alias("shifted"), F.pmod("n", F.lit(64)).alias("low"))
)
query("op_array_hof", S.graph("ps", "").rstrip() + f", {S.gaps_cte()} SELECT src AS node, string_agg(CAST(gap AS VARCHAR), ',' ORDER BY dst) AS gaps, count(*) FILTER (gap = 0) AS zeros FROM gp GROUP BY src")(
    lambda s, d: gaps.encode(adjacency.build(G.ps(s, d)).where("d > 0")).select("node", F.array_join(F.transform("gaps", lambda v: v.cast("string")), ",").alias("gaps"), F.size(F.filter("gaps", lambda v: v == 0)).cast("long").alias("zeros"))
)


_CODE_OF = ", ".join(f"('{k}', '{c}')" for k, c in P.codes.items())
_CODE_BITS = "CASE code " + " ".join(f"WHEN '{c}' THEN {S.bits('d', c)}" for c in sorted(set(P.codes.values()))) + " END"


@query("op_map_code_table", S.graph("pages", f"SELECT kind, code, count(*) AS lists, CAST(sum({_CODE_BITS}) AS BIGINT) AS bits FROM (SELECT x, count(dst) AS d FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x GROUP BY x), (VALUES {_CODE_OF}) t(kind, code) GROUP BY kind, code"))
def op_map_code_table(s, d):
    """The map from kinds of data to codes, exploded for the out-degrees of the pages: what these would take under the code of each kind."""
    m = F.create_map(*[F.lit(x) for kv in P.codes.items() for x in kv])
    per = adjacency.degrees(G.pages(s, d)).groupBy("d").agg(F.count("*").alias("n")).select("d", "n", F.explode(m).alias("kind", "code"))
    size = None
    for c in sorted(set(P.codes.values())):
        size = (F if size is None else size).when(F.col("code") == c, codes.length("d", c))
    return per.groupBy("kind", "code").agg(F.sum("n").alias("lists"), F.sum(F.col("n") * size).cast("long").alias("bits"))


query("op_date_buckets", "SELECT date_trunc('month', l_shipdate)::DATE AS month, count(DISTINCT l_orderkey) AS orders, max(date_diff('day', DATE '1990-01-01', l_shipdate::DATE)) AS last_day FROM lineitem GROUP BY 1")(
    lambda s, d: load(s, d, "lineitem").groupBy(F.to_date(F.date_trunc("month", "l_shipdate")).alias("month")).agg(F.count_distinct("l_orderkey").alias("orders"), F.max(F.date_diff(F.to_date("l_shipdate"), F.to_date(F.lit("1990-01-01")))).cast("long").alias("last_day"))
)

# ---------------------------------------------------------------- time windows and streams

query("op_window_tumbling", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS arcs FROM events GROUP BY 1, 2")(lambda s, d: streams.windowed(load(s, d, "events")))
query("op_window_sliding", "SELECT start, event_type, count(*) AS arcs FROM (SELECT event_type, unnest([b, b - INTERVAL 12 HOUR]) AS start FROM (SELECT event_type, time_bucket(INTERVAL 12 HOUR, ts) AS b FROM events)) GROUP BY 1, 2")(lambda s, d: streams.windowed(load(s, d, "events"), "sliding"))
query(
    "op_session_users",
    "SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS \"end\", count(*) AS arcs FROM (SELECT user_id, ts, sum(n) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS n FROM events)) GROUP BY user_id, k",
)(lambda s, d: streams.sessions(load(s, d, "events")))


@query("op_stream_state_gap", f"SELECT user_id AS src, event_id AS dst, CASE WHEN p IS NULL THEN {fold_sql('event_id - user_id')} ELSE event_id - p - 1 END AS gap FROM (SELECT *, lag(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS p FROM events)")
def op_stream_state_gap(s, d):
    e = streams.events_stream(s, d).select(F.col("user_id").alias("src"), F.col("event_id").alias("dst"))
    return streams.drain(streams.gap_state(e), f"gaps_{uuid.uuid4().hex}")


@query("op_stream_gap_histogram", "SELECT gap, count(*) AS n FROM (SELECT event_id - lag(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS gap FROM events) WHERE gap IS NOT NULL GROUP BY gap")
def op_stream_gap_histogram(s, d):
    """The streamed gaps' histogram equals that of the batch: a first gap of a list is folded and doesn't count."""
    e = streams.events_stream(s, d).select(F.col("user_id").alias("src"), F.col("event_id").alias("dst"))
    t = streams.drain(streams.gap_state(e), f"hist_{uuid.uuid4().hex}")
    first = F.min("dst").over(Window.partitionBy("src"))
    return t.withColumn("first", first).where("dst > first").groupBy((F.col("gap") + 1).alias("gap")).agg(F.count("*").alias("n"))


@query("op_stream_tumbling", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS arcs FROM events GROUP BY 1, 2")
def op_stream_tumbling(s, d):
    w = streams.windowed(streams.events_stream(s, d))
    return streams.drain(w, f"days_{uuid.uuid4().hex}", "complete")


@query("op_stream_watermark_late", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS arcs FROM events GROUP BY 1, 2 HAVING date_trunc('day', min(ts)) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 2 DAY")
def op_stream_watermark_late(s, d):
    """Days that a watermark of two days has closed, in append mode; the last ones stay open."""
    e = streams.events_stream(s, d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "2 days")
    return streams.drain(streams.windowed(e), f"late_{uuid.uuid4().hex}")


@query("op_stream_dedup", "SELECT DISTINCT user_id AS src, event_id AS dst FROM events")
def op_stream_dedup(s, d):
    e = streams.deduplicated(streams.events_stream(s, d), "40 days").select("src", "dst")
    return streams.drain(e, f"dedup_{uuid.uuid4().hex}")


@query("op_stream_repack", S.graph("ue", "SELECT src, dst FROM arcs"))
def op_stream_repack(s, d):
    at = scratch(s)
    sink = streams.RepackSink(at, P, 64)
    e = streams.events_stream(s, d).select(F.col("user_id").alias("src"), F.col("event_id").alias("dst"))
    q = e.writeStream.foreachBatch(sink).option("checkpointLocation", f"{at}/log-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return sink.read(s).arcs()


# ---------------------------------------------------------------- functions, sources, graph verbs

def numbered_gaps(s, d):
    e = gaps.encode_long(G.ps(s, d).arcs)
    return e.select(F.col("node").alias("key"), (F.row_number().over(Window.partitionBy("node").orderBy("succ")) - 1).alias("pos"), F.col("gap").alias("value"))


@query("op_udtf_decode", S.graph("ps", "").rstrip() + f", {S.gaps_cte()} SELECT src AS key, CAST(row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS INT) AS pos, gap AS value FROM gp")
def op_udtf_decode(s, d):
    return sqlfns.unpack_lists(s, sqlfns.pack_list(numbered_gaps(s, d), "delta"), "delta")


@query("op_udaf_pack", S.graph("ps", "").rstrip() + f", {S.gaps_cte()} SELECT src AS key, CAST(count(*) AS INT) AS n, CAST(sum({S.bits('gap', 'zeta3')}) AS INT) AS n_bits, CAST((sum({S.bits('gap', 'zeta3')}) + 7) // 8 AS INT) AS n_bytes FROM gp GROUP BY src")
def op_udaf_pack(s, d):
    return sqlfns.pack_list(numbered_gaps(s, d), "zeta3").select("key", "n", "n_bits", F.octet_length("payload").alias("n_bytes"))


@query("op_sql_functions", f"SELECT c_custkey, {fold_sql('v')} AS folded, v AS back, CAST({S.bits(fold_sql('v'), 'zeta3')} AS BIGINT) AS z3, CAST({S.bits(fold_sql('v'), 'delta')} AS BIGINT) AS dl FROM (SELECT c_custkey, CAST(round(c_acctbal) AS BIGINT) AS v FROM customer)")
def op_sql_functions(s, d):
    sqlfns.register(s)
    t = load(s, d, "customer").select("c_custkey", F.round("c_acctbal").cast("long").alias("v"))
    return s.sql("SELECT c_custkey, adj_fold(v) AS folded, adj_unfold(adj_fold(v)) AS back, adj_len_zeta3(adj_fold(v)) AS z3, adj_len_delta(adj_fold(v)) AS dl FROM {t}", t=t)


def written(s, d):
    at = scratch(s)
    packed.pack(G.load_graph(s, d, "pages_t"), P, 4).write(at)
    s.dataSource.register(PackedSource)
    return at


_LISTS = "SELECT x AS node, count(dst) AS d, coalesce(string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst), '') AS succ FROM range(0, (SELECT n FROM n)) u(x) LEFT JOIN arcs ON src = x{} GROUP BY x"


def listed(df):
    return df.select("node", "d", F.array_join(F.transform("succ", lambda v: v.cast("string")), ",").alias("succ"))


query("op_datasource_packed", S.graph("pages_t", _LISTS.format("")))(lambda s, d: listed(s.read.format("packedgraph").load(written(s, d))))


@query("op_datasource_pushed_filter", S.graph("pages_t", _LISTS.format(" WHERE x = 77")))
def op_datasource_pushed_filter(s, d):
    s.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of the running session
    return listed(s.read.format("packedgraph").option("push", "true").load(written(s, d)).where("node = 77"))


query("op_packed_write_read", S.graph("pages_t", "SELECT src, dst FROM arcs"))(lambda s, d: packed.PackedGraph.read(s, written(s, d)).arcs())


@query("op_recursive_chain", S.with_choice("pages_t", 7, 3, "").rstrip() + ", q AS (SELECT x AS start, 0 AS step, x AS node FROM ch1 UNION ALL SELECT q.start, q.step + 1, q.node - ch1.r FROM q JOIN ch1 ON ch1.x = q.node WHERE ch1.r > 0) SELECT start, step, node FROM q")
def op_recursive_chain(s, d):
    c = cut(shards.choice(G.load_graph(s, d, "pages_t"), P).select("node", "r"))
    return chains.path(c, c)


query("op_two_hop", S.graph("conv", "SELECT a.src, b.dst, count(*) AS paths FROM arcs a JOIN arcs b ON b.src = a.dst GROUP BY ALL"))(lambda s, d: verbs.two_hop(G.conv(s, d)))
query("op_common_neighbours", S.graph("ps", "SELECT x AS a, x + 1 AS b, count(c.dst) AS common FROM range(0, (SELECT n - 1 FROM n)) u(x) LEFT JOIN (SELECT a.src, a.dst FROM arcs a JOIN arcs b ON b.src = a.src + 1 AND b.dst = a.dst) c ON c.src = x GROUP BY x"))(lambda s, d: (lambda g: verbs.common_neighbours(g, s.range(max(0, g.n_src - 1)).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))))(G.ps(s, d)))
query("op_triangles", S.graph("conv", "").rstrip() + ", e AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM arcs WHERE src <> dst) SELECT count(*) AS triangles FROM e x JOIN e y ON y.a = x.b JOIN e z ON z.a = x.a AND z.b = y.b")(lambda s, d: verbs.triangles(G.conv(s, d)))
query("op_triangles_parts", S.graph("pp", "").rstrip() + ", e AS (SELECT src AS a, dst AS b FROM arcs WHERE src < dst) SELECT count(*) AS triangles FROM e x JOIN e y ON y.a = x.b JOIN e z ON z.a = x.a AND z.b = y.b")(lambda s, d: verbs.triangles(G.pp(s, d)))
query("op_bfs_levels", S.graph("pp", "").replace("WITH ", "WITH RECURSIVE ", 1).rstrip() + ", b AS (SELECT CAST(7 AS BIGINT) AS node, 0 AS level UNION SELECT dst, level + 1 FROM b JOIN arcs ON src = node WHERE level < 12) SELECT node, min(level) AS level FROM b GROUP BY node")(lambda s, d: analytics.bfs(G.pp(s, d), s.createDataFrame([(7,)], "node long"), 12))
query("op_components", S.graph("conv", "").replace("WITH ", "WITH RECURSIVE ", 1).rstrip() + ", c AS (SELECT node, node AS component FROM nodes UNION SELECT e.b, c.component FROM c JOIN (SELECT src AS a, dst AS b FROM arcs UNION SELECT dst, src FROM arcs) e ON e.a = c.node WHERE c.component < e.b) SELECT node, min(component) AS component FROM c GROUP BY node")(lambda s, d: analytics.components(G.conv(s, d)))
query("op_k_hop", S.graph("pages", "").replace("WITH ", "WITH RECURSIVE ", 1).rstrip() + ", b AS (SELECT node, 0 AS hop FROM nodes WHERE node NOT IN (SELECT dst FROM arcs) UNION SELECT dst, hop + 1 FROM b JOIN arcs ON src = node WHERE hop < 2) SELECT node, min(hop) AS hop FROM b GROUP BY node")(lambda s, d: (lambda g: verbs.k_hop(g, g.ids().join(g.arcs.select(F.col("dst").alias("node")), "node", "left_anti"), 2))(G.pages(s, d)))
query("op_reciprocity", S.graph("pp", "SELECT (SELECT count(*) FROM arcs) AS m, (SELECT count(*) FROM arcs a JOIN arcs b ON b.src = a.dst AND b.dst = a.src) AS \"both\""))(lambda s, d: verbs.reciprocity(G.pp(s, d)))
query("op_numbering_roundtrip", f"WITH {S._WEB} SELECT key FROM nodes")(lambda s, d: (lambda n: numbering.lookup_node(n, n.select("node")).select("key"))(G.pages(s, d).nodes))
