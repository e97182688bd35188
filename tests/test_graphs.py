"""DataFrame operators and packed graphs on small graphs, and the registered queries against DuckDB."""

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from adjpack.functions import ints
from adjpack.operators import adjacency, analytics, baselines, chains, explore, gaps, intervals, kernel, measures, numbering, offsets, packed, reference, shards, stats, verbs
from adjpack.operators.graph import Graph
from adjpack.params import PackParams
from adjpack.plans import registry
from adjpack.sources import graphs as G

P = PackParams()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(df, *cols):
    return sorted(tuple(r) for r in (df.select(*cols) if cols else df).collect())


def graph(spark, adj, n=None):
    data = [(x, y) for x, s in enumerate(adj) for y in s]
    arcs = spark.createDataFrame(data, "src long, dst long") if data else spark.createDataFrame([], "src long, dst long")
    return Graph.from_arcs(arcs, n if n is not None else len(adj))


def test_example_in_dataframes(spark):
    g = G.example(spark)
    adj = adjacency.build(g)
    got = {r["node"]: r["gaps"] for r in gaps.encode(adj).where("node >= 15").collect()}
    assert got[15] == [3, 1, 0, 0, 0, 0, 3, 0, 178, 111, 718]
    assert got[16] == [1, 0, 0, 4, 0, 0, 290, 0, 0, 2723]
    assert got[17] == [] and got[18] == [9, 1, 0, 0, 32]
    assert rows(gaps.decode(gaps.encode(adj))) == rows(adj)
    s = {x: F.array(*[F.lit(v).cast("long") for v in G.EXAMPLE[x]]) for x in (15, 16, 18)}
    mask = reference.copy_list(s[16], s[15])
    one = spark.range(1).select(mask.alias("m"), reference.extras(s[16], s[15]).alias("x"), reference.blocks(mask).alias("b"), reference.copied(reference.blocks(mask), F.size(mask).cast("long")).alias("c"), reference.expand_blocks(reference.blocks(mask), F.size(mask).cast("long")).alias("e")).first()
    assert "".join("1" if b else "0" for b in one["m"]) == "01110011010"
    assert one["x"] == [22, 316, 317, 3041] and one["b"] == [0, 0, 2, 1, 1, 0, 0] and one["c"] == 6 and one["e"] == one["m"]


def test_set_semantics_and_zero_degree(spark):
    g = graph(spark, [[2, 2, 1], [], [0]])
    assert rows(adjacency.build(g)) == [(0, 2, [1, 2]), (1, 0, []), (2, 1, [0])]
    assert rows(adjacency.degrees(g)) == [(0, 2), (1, 0), (2, 1)]


def test_empty_graph(spark):
    g = graph(spark, [], 0)
    assert adjacency.build(g).count() == 0
    assert packed.pack(g, P).arcs().count() == 0
    g = graph(spark, [[], []])
    assert rows(packed.pack(g, P).scan(), "node", "d") == [(0, 0), (1, 0)]
    assert measures.grid({"e": g}, ws=(1,), rs=(None,)).first()["bits_per_link"] is None


def test_numbering_is_dense_and_ordered(spark):
    keys = ["b", "a", "é", "z", "a", "B", "b/1", None]
    got = rows(numbering.lexicographic(spark.createDataFrame([(k,) for k in keys], "key string")))
    assert got == list(enumerate(sorted({k for k in keys if k}, key=lambda k: k.encode())))


@pytest.mark.parametrize("n_shards", [1, 3, 7])
def test_packed_graph_reads(spark, sf, n_shards):
    g = G.ps(spark, sf)
    want = {r["node"]: r["succ"] for r in adjacency.build(g).collect()}
    p = packed.pack(g, P.but(j=16), n_shards)
    assert {r["node"]: r["succ"] for r in p.scan().collect()} == want
    ids = g.ids().where("node % 7 = 3")
    assert {r["node"]: r["succ"] for r in p.lookup(ids).collect()} == {x: s for x, s in want.items() if x % 7 == 3}
    assert {r["node"]: r["succ"] for r in p.first_k(ids, 2).collect()} == {x: s[:2] for x, s in want.items() if x % 7 == 3}
    assert {r["node"]: r["d"] for r in p.degree(ids).collect()} == {x: len(s) for x, s in want.items() if x % 7 == 3}
    t = p.touched(ids, 2).agg(F.sum("lazy"), F.sum("eager")).first()
    assert t[0] <= t[1]
    assert p.positioning(ids).where("header > plain").count() == 0


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_and_repack_are_narrow(spark, sf):
    p = packed.pack(G.ps(spark, sf), P.but(j=16), 4).stored()
    assert "Exchange" not in plan_of(p.scan()) and "Exchange" not in plan_of(p.repack(P.but(w=1)).rows)
    want = rows(p.arcs())
    assert rows(p.repack(P.but(w=1, j=64)).arcs()) == want and rows(p.repack(P.but(w=1, j=24)).arcs()) == want
    again = p.repack(P.but(w=3, j=24)).stored()
    assert {r["node"]: len(r["succ"]) for r in again.lookup(spark.range(0, again.n, 5).withColumnRenamed("id", "node")).collect()} == {r["node"]: r["d"] for r in p.scan().where("node % 5 = 0").collect()}
    torn = packed.PackedGraph(p.rows.repartition(7, "block"), p.p, p.n)
    with pytest.raises(Exception, match="gathered"):
        torn.scan().count()
    assert rows(torn.gathered().arcs()) == want


@pytest.mark.parametrize("r_max", [1, 3])
def test_access_reads_few_blocks(spark, r_max):
    """A list is found in the blocks of its chain and the one before, whatever the size of the shard."""
    g = G.synthetic(spark, 3000)
    p = packed.pack(g, P.but(r_max=r_max, j=16), 1).stored()
    total = p.rows.count()
    for x in (0, 17, 1500, 2999):
        r = p.access(spark.createDataFrame([(x,)], "node long")).first()
        assert r["blocks"] <= r_max + 1 < total / 20 and r["needed"] <= r_max + 1 and r["lists"] <= 16 * r["blocks"]


def test_positions_of_every_jump(spark, sf):
    g = G.ps(spark, sf)
    p = packed.pack(g, P.but(j=64), 3).stored()
    ids = g.ids().where("node % 11 = 3")
    want = rows(p.lookup(ids))
    read = []
    for jump in (1, 4, 16, 64):
        x = p.indexed(jump).stored()
        assert rows(x.lookup(ids)) == want and x.measures().collect() == p.measures().collect()
        a = x.access(ids).agg(F.sum("lists"), F.sum("needed")).first()
        read.append(a[0])
        assert a[0] == a[1] if jump == 1 else a[0] >= a[1]
    assert read == sorted(read) and read[0] < read[-1]
    with pytest.raises(ValueError):
        p.indexed(3)
    by = {r["jump"]: r for r in p.skips().collect()}
    assert by[1]["passed"] == 0 < by[4]["passed"] < by[16]["passed"] < by[64]["passed"]


def test_shards_are_cut_by_links(spark):
    """A hub has a shard to itself, and no shard has many more links than asked for."""
    hub = spark.range(200_000).select(F.lit(5000).cast("long").alias("src"), (F.col("id") * 7).alias("dst"))
    short = spark.range(60_000).select((F.col("id") % 20_000).alias("src"), F.pmod(F.xxhash64("id"), F.lit(10**6)).alias("dst"))
    g = Graph(hub.unionAll(short), 20_000, 1_400_000)
    p = P.but(shard_links=6000)
    c = shards.cuts(g, p, unit=p.j)
    links = {r["src"]: r["count"] for r in g.arcs.groupBy("src").count().collect()}
    size = [sum(links.get(x, 0) for x in range(a, a + n)) for a, n in zip(c.first.tolist(), c.sizes().tolist())]
    assert sorted(size)[-2] < 2 * 6000 and max(size) < 200_000 + 2 * 6000 and all(f % p.j == 0 for f in c.first)
    t = packed.pack(g, p)
    assert t.rows.select("shard").distinct().count() == len(c.first)
    assert rows(t.arcs().subtract(g.arcs)) == [] and t.arcs().count() == g.arcs.distinct().count()
    low = P.but(w=3, r_max=2, shard_links=6000)
    assert rows(shards.choice(g, low), "node", "r", "bits", "chain_len") == rows(shards.choice(g, low, 1), "node", "r", "bits", "chain_len")


def test_exact_choice_for_any_sharding(spark, sf):
    g = G.ps(spark, sf)
    p = P.but(w=3, r_max=2)
    want = rows(shards.choice(g, p, 1), "node", "r", "bits", "chain_len")
    assert rows(shards.exact_choice(g, p, 5)) == want
    assert rows(shards.exact_choice(g, p, 5, max_island=17)) == want
    loose = shards.exact_choice(g, p, 1, max_island=17, repair=False)
    assert loose.where("chain_len > 2").count() == 0 and loose.count() == g.n_src


def test_rows_do_not_depend_on_size(spark, sf):
    """Candidates, choices and grids are the same when the number of links makes many shards."""
    g = G.load_graph(spark, sf, "pages_t")
    one, many = PackParams(w=3, r_max=2), PackParams(w=3, r_max=2).but(shard_links=max(1, g.arcs.count() // 7))
    assert shards.cuts(g, many).many and not shards.cuts(g, one).many
    same = lambda f: sorted(map(str, f(many).collect())) == sorted(map(str, f(one).collect()))
    assert same(lambda p: shards.candidates(g, p).select("node", "r", "b", "n_copied", "bits"))
    assert same(lambda p: shards.choice(g, p).select("node", "d", "r", "bits", "chain_len", "n_copied"))
    assert same(lambda p: shards.grid(g, (0, 3), (None, 1), p).select(*shards.GRID_NAMES))


def test_chains_are_carried_over_parts(spark, monkeypatch):
    """Packing, decoding and grids a few links at a time: the same rows as with whole shards, and no more than some links in memory."""
    g = G.synthetic(spark, 700)
    arcs = sorted(tuple(r) for r in g.arcs.collect())
    src, dst = (np.array(x) for x in zip(*arcs))
    t = pa.record_batch({"shard": np.zeros(len(src) + 1, np.int64), "src": np.r_[-1, src], "dst": np.r_[700, dst]})
    most = 0
    for r_max in (None, 0, 2):
        p = P.but(j=16, r_max=r_max)
        whole = kernel.Encoded(kernel.Lists.of_arcs(src, dst, 0, 700), p)
        got, kept = [], None
        for s in shards.walk([t.slice(a, 100) for a in range(0, t.num_rows, 100)], p.w, unit=p.j, links=300):
            chain, low = s.kept or (None, None)
            e = kernel.Encoded(s.lists, p, skip=s.skip, chain=chain, low=low)
            s.kept = e.ring
            most = max(most, len(s.lists.succ))
            got += packed.packed_table(e, s.first, s.own).to_pylist()
        want = packed.packed_table(whole)
        assert got == want.to_pylist()
        lists = [(x, s) for n, o, v in packed.decoded(want, p, links=300) for x, s in zip(n.tolist(), np.split(v, o[1:-1]))]
        assert [(x, y) for x, s in lists for y in s.tolist()] == arcs and len(lists) == 700
    assert most < 2000
    p = PackParams()
    one = sorted(map(str, shards.grid(g, (1, 7), (None, 3, 1), p).collect()))
    monkeypatch.setattr(kernel, "CHUNK", 500)
    many = p.but(shard_links=2000)
    assert shards.cuts(g, many).many and sorted(map(str, shards.grid(g, (1, 7), (None, 3, 1), many).collect())) == one
    cells = shards.cells_of((7,), (None, 3, 1))
    assert sorted(map(str, shards.exact_totals(g, many, cells, warm=0).drop("size").where("w = 7").collect())) == [r for r in one if "w=7" in r]
    loss = {r["shards"]: r["bits"] for r in shards.within(g, (1, 4, 16), many).collect()}
    assert loss == {k: shards.grid(g, (7,), (3,), p, k).first()["bits"] for k in (1, 4, 16)}


@pytest.mark.parametrize("halo", [0, 64])
def test_shards_are_sorted_by_one_number(spark, halo):
    """Several shards in a partition: each together, its size first, then its nodes in order, those of the halo before its own; Spark sorts by one column."""
    g = graph(spark, [sorted({x * x % 97, x % 13, 5}) for x in range(500)], 520)
    c = shards.cuts(g, P.but(shard_links=100), least=64)
    df = shards.in_order(g, c, halo)
    sort = [x for x in plan_of(df).splitlines() if "Sort [" in x]
    assert len(c.first) > 5 and len(sort) == 1 and sort[0].count("ASC") == 1

    def run(batches):
        got = [(r["shard"], r["src"]) for b in batches for r in b.to_pylist()]
        yield pa.RecordBatch.from_pydict({"ok": [got == sorted(got)], "n": [len(got)]})

    per = df.mapInArrow(run, "ok boolean, n long").collect()
    assert all(r["ok"] for r in per) and sum(r["n"] for r in per) == shards.dealt(g, c, halo).count() and max(r["n"] for r in per) > 300


@pytest.mark.parametrize("name", ["ps", "op", "dt"])
def test_arcs_are_written_once(spark, sf, name):
    """Passes over a graph read its arcs, not the table."""
    g = G.load_graph(spark, sf, name)
    assert "testdata" not in plan_of(g.arcs) and "Aggregate" not in plan_of(g.arcs)


@pytest.mark.parametrize("name", ["roundtrip_dt", "roundtrip_td"])
def test_lists_are_not_encoded_while_others_are_decoded(spark, sf, name):
    """One kind of Python worker at a time: packed rows are read from storage, in whole shards."""
    plan = plan_of(registry.queries()[name](spark, sf))
    assert plan.count("MapInArrow") == 1 and "Exchange" not in plan


def test_grid_goldens(spark, sf):
    got = {(r["w"], r["r_max"]): (r["bits"], round(r["avg_chain"], 3)) for r in measures.grid({"ps": G.ps(spark, sf)}).collect()}
    assert [got[(w, r)][0] for w in (1, 3, 7) for r in (None, 3, 1)] == [3581, 4480, 5275, 2827, 3584, 4895, 2708, 3637, 4637]
    assert [got[(7, r)][1] for r in (None, 3, 1)] == [63.175, 2.37, 0.855]
    assert shards.grid(G.ps(spark, sf), (0,), (None,)).first()["bits"] == 6680


def test_repack_and_write(spark, sf, tmp_path):
    g = G.pages(spark, sf).transpose()
    p = packed.pack(g, P)
    assert rows(p.repack(P.but(w=1)).measures()) == rows(packed.pack(g, P.but(w=1)).measures())
    p.write(str(tmp_path / "g"))
    back = packed.PackedGraph.read(spark, str(tmp_path / "g"))
    assert rows(back.arcs()) == rows(g.arcs) and back.p == P


def test_chains_and_offsets(spark, sf):
    c = shards.choice(G.ps(spark, sf), P.but(r_max=None)).cache()
    assert rows(chains.lengths(c)) == rows(c, "node", "chain_len")
    bits = sorted((r["node"], r["bits"]) for r in c.collect())
    at, want = 0, []
    for x, b in bits:
        want.append((x, at))
        at += b
    assert rows(offsets.full(c)) == want
    assert rows(offsets.jump(c, 16)) == [(x // 16, x, o) for x, o in want if x % 16 == 0]
    assert offsets.capacity(32, "bit") == 512 << 20 and offsets.capacity(32, "byte") == 4 << 30


def test_symbols_sum_to_bits(spark, sf):
    g = G.ps(spark, sf)
    s = shards.symbols(g, P).groupBy("node").agg(F.sum("bits").alias("bits"))
    assert rows(s) == rows(shards.choice(g, P), "node", "bits")
    total = shards.component_bits(g, P).agg(F.sum("bits")).first()[0]
    assert total == shards.grid(g, (7,), (3,)).first()["bits"]


def test_duality_and_transpose(spark, sf):
    g = G.pages(spark, sf)
    r = stats.duality(g).first()
    assert (r["consecutive"], r["shared"], r["consecutive_t"], r["shared_t"]) == (122, 122, 1, 1)
    assert rows(g.transpose().transpose().arcs) == rows(g.arcs)


def test_verbs(spark):
    g = graph(spark, [[1, 2], [2, 0], [0, 3], []])
    assert rows(verbs.reciprocal(g)) == [(0, 1), (0, 2), (1, 0), (2, 0)]
    assert verbs.triangles(g).first()[0] == 1
    assert rows(verbs.dangling(g)) == [(3,)]
    assert rows(analytics.components(graph(spark, [[1], [], [3], [], []]))) == [(0, 0), (1, 0), (2, 2), (3, 2), (4, 4)]
    pr = {r["node"]: r["rank"] for r in analytics.pagerank(g, 3).collect()}
    assert abs(sum(pr.values()) - 1) < 1e-9
    assert rows(analytics.bfs(g, spark.createDataFrame([(1,)], "node long"))) == [(0, 1), (1, 0), (2, 1), (3, 2)]


def test_triangles_make_no_rows_of_paths(spark, monkeypatch):
    """Hubs, several blocks and shared slots: as counted from the matrix; a hub's pairs of neighbours aren't rows."""
    rng = np.random.default_rng(3)
    m = np.triu(rng.random((90, 90)) < 0.12, 1)
    m[0, 1:] = True  # a hub of the least number
    m[:80, 88] |= rng.random(80) < 0.6
    want = int(np.trace(np.linalg.matrix_power((m | m.T).astype(np.int64), 3))) // 6
    pairs = np.argwhere(m)
    arcs = [(int(a), int(b)) if (a + b) % 3 else (int(b), int(a)) for a, b in pairs] + [(5, 5), (0, 7), (7, 0)]
    g = Graph.from_arcs(spark.createDataFrame(arcs, "src long, dst long"))
    for block, slots in ((1 << 22, 1 << 22), (60, 1 << 22), (60, 16)):
        monkeypatch.setattr(verbs, "BLOCK", block), monkeypatch.setattr(verbs, "SLOTS", slots)
        assert verbs.triangles(g).first()[0] == want
    assert "Join" not in plan_of(verbs.triangles(g))
    assert verbs.triangles(Graph.from_arcs(spark.createDataFrame([], "src long, dst long"))).first()[0] == 0


def test_pairs_of_lists_are_dealt_anew(spark):
    """One shard's pairs are worked out in several tasks, each with the result of the pair alone."""
    g = G.synthetic(spark, 120)
    e = kernel.Encoded(kernel.Lists.of_arcs(*(np.array(c) for c in zip(*rows(g.arcs))), 0, 120), P)
    got = explore.redundant_intervals(g, P).withColumn("task", F.spark_partition_id()).collect()
    assert len({r["task"] for r in got}) > 1
    of = e.lists.of
    want = [(x, *explore.best_pair(x, of(x), of(x - int(r)), int(r), P)) for x, r in enumerate(e.r) if r]
    assert sorted((r["node"], r["full"], r["best"]) for r in got) == want


def test_synthetic_shapes(spark):
    g = G.synthetic(spark, 2000)
    r = {(x["graph"], x["w"], x["r_max"]): x["bits_per_link"] for x in measures.grid({"g": g, "t": g.transpose()}).collect()}
    for k in "gt":
        assert r[(k, 7, None)] <= r[(k, 3, None)] <= r[(k, 1, None)]
        for w in (1, 3, 7):
            assert r[(k, w, None)] <= min(r[(k, w, 3)], r[(k, w, 1)])


def test_touched_and_positions_by_definition(spark, sf):
    """What an eager reader handles, and the records before a node, worked out from the records; a lazy reader handles no more."""
    g = G.load_graph(spark, sf, "pages_t")
    p = P.but(j=16)
    rec = {r["node"]: r for r in shards.records(g, p, 1).collect()}
    head = lambda x: 1 + 2 * rec[x]["i"] + rec[x]["b"] if rec[x]["d"] else 0

    def chain(x):
        out = [x]
        while rec[out[-1]]["r"]:
            out.append(out[-1] - rec[out[-1]]["r"])
        return out

    t = packed.pack(g, p, 1)
    some = g.ids().where("node % 3 = 0")
    for k in (1, 5, None):
        for r in t.touched(some, k).collect():
            c = chain(r["node"])
            rest = sum(len(rec[y]["residuals"]) for y in c)
            assert r["eager"] == sum(map(head, c)) + rest + sum(rec[y - rec[y]["r"]]["d"] for y in c if rec[y]["r"])
            assert sum(map(head, c)) <= r["lazy"] <= sum(map(head, c)) + rest
            if k is None:
                assert r["lazy"] >= sum(map(head, c)) + len(rec[r["node"]]["residuals"])

    def before(x, seen):
        for y in range(x // 16 * 16, x):
            need(y, seen)
        return seen

    def need(y, seen):
        if y not in seen:
            seen.add(y)
            if rec[y]["r"]:
                z = y - rec[y]["r"]
                before(z, seen)
                need(z, seen)

    for r in t.positioning(some).collect():
        assert r["header"] == r["node"] % 16 and r["plain"] == len(before(r["node"], set()))


def test_quantiles_of_skewed_values(spark):
    import numpy as np

    rng = np.random.default_rng(2)
    for v in ([5], [1, 2], [7] * 1000 + [10**12], rng.integers(-1000, 10**6, 3000).tolist(), (2.0 ** (rng.random(3000) * 40)).astype(int).tolist()):
        df = spark.createDataFrame([(int(x),) for x in v] + [(None,)], "x long")
        got = stats.quantiles(df, "x", (0.0, 0.1, 0.5, 0.9, 1.0)).first()
        assert np.allclose(list(got), np.quantile(v, [0, 0.1, 0.5, 0.9, 1]), rtol=1e-12)
    assert stats.quantiles(spark.createDataFrame([], "x long"), "x", (0.5,)).first()["p50"] is None


def test_key_map_prunes(spark, sf, tmp_path):
    nodes = G.pages(spark, sf).nodes
    for name, key_order, rows_ in (("a", True, nodes), ("b", False, numbering.by(nodes.select("key"), numbering.random_order(F.col("key")), "key"))):
        m = numbering.KeyMap.write(rows_, str(tmp_path / name), key_order)
        all_ = {r["node"]: r["key"] for r in rows_.collect()}
        x, k = sorted(all_.items())[len(all_) // 3]
        assert [r["node"] for r in m.node_of(k).collect()] == [x] and [r["key"] for r in m.key_of(x).collect()] == [k]
        assert "PushedFilters: [IsNotNull(key), EqualTo(key" in plan_of(m.node_of(k)) and "EqualTo(node" in plan_of(m.key_of(x))
        assert rows(m.nodes_of(m.keys_of(spark.createDataFrame([(x,), (10**9,)], "node long")).select("key")), "node") == [(x,)]


def test_approximate_count(spark, sf):
    exact, about = (stats.node_count(G.cp(spark, sf), a).first()[0] for a in (False, True))
    assert abs(about - exact) <= 0.15 * exact


def test_short_passages(spark, tmp_path):
    docs = spark.createDataFrame([(0, "concatenate the words"), (1, "x cat"), (2, None), (3, "one two three four five six"), (4, "")], "doc_id long, text string")
    items = spark.createDataFrame([(0, "cat"), (1, "the words"), (2, "two three four five six"), (3, ""), (4, None), (5, "q")], "item_id long, text string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    items.write.parquet(str(tmp_path / "benchmark.parquet"))
    assert rows(G.db(spark, str(tmp_path)).arcs) == [(0, 0), (0, 1), (1, 0), (3, 2)]


def test_nearest_of_the_query_set(spark, sf):
    import numpy as np

    v = {r["vec_id"]: np.array(r["embedding"], float) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()}
    want = set()
    for a in v:
        if a % 100 == 0:
            s = sorted((-round(float(v[a] @ v[b] / np.linalg.norm(v[a]) / np.linalg.norm(v[b])), 9), b) for b in v if b != a)
            want |= {(a, b) for _, b in s[:8]}
    assert set(rows(G.nn(spark, sf).arcs)) == want and set(rows(G.nn(spark, sf, block=2).arcs)) == want


def test_repacking_costs_the_batch_alone(spark, tmp_path):
    """With and without a long history: the same lists, and shards that a batch doesn't touch keep their files."""
    import os

    from adjpack.streaming import arcs as streams

    make = lambda a, z, k: spark.range(a, z).select(F.col("id").alias("src"), F.explode(F.expr(f"sequence(id % {k}, 300, {k})")).alias("dst"))
    files = lambda at: {os.path.join(d, f): os.stat(os.path.join(d, f)).st_mtime_ns for d, _, fs in os.walk(f"{at}/lists") for f in fs if f.endswith(".parquet")}
    long = streams.RepackSink(str(tmp_path / "long"), P.but(j=16), 64)
    for e in range(3):
        long(make(0, 640, 31 + e), e)
    was = files(tmp_path / "long")
    batch = make(100, 110, 17)
    long(batch, 3)
    now = files(tmp_path / "long")
    touched = {f.split("shard=")[1].split("/")[0] for f in set(now) - set(was)}
    assert touched == {"64"} and len(set(now) & set(was)) == len(was) - 1
    long(batch, 3)  # again, as after a failure
    want = make(0, 640, 31).unionAll(make(0, 640, 32)).unionAll(make(0, 640, 33)).unionAll(batch).distinct()
    assert rows(long.read(spark).arcs()) == rows(want)
    short = streams.RepackSink(str(tmp_path / "short"), P.but(j=16), 64)
    short(batch, 0)
    assert rows(short.read(spark).arcs()) == rows(batch.distinct())


def test_baselines_order(spark, sf):
    g = G.ps(spark, sf)
    by = {r["variant"]: r["bits"] for r in baselines.variants(g, P.but(r_max=None)).collect()}
    assert set(by) == {"copylist", "deletions", "blocks", "intervals", "full"}
    assert by["full"] < by["intervals"] and by["full"] < baselines.naive_bits(g).first()["bits"]


def test_bad_params():
    for bad in ({"w": -1}, {"l_min": 0}, {"codes": {"d": "gamma"}}, {"j": 0}):
        with pytest.raises(ValueError):
            PackParams(**bad)


def test_largest_successors_need_no_order_of_arrival(spark, sf):
    """Each list's rows come from the list alone: no rank and no sort of the exploded values."""
    plan = plan_of(registry.queries()["op_lateral_topk"](spark, sf))
    assert "Window" not in plan and "Sort [v" not in plan and "Generate explode" in plan


@pytest.mark.parametrize("name, table", [("op_map_code_table", "pages"), ("synthetic_grid", "customer")])
def test_query_reads_its_table(spark, sf, tmp_path, name, table):
    """Other rows of the table, other results."""
    at = []
    for k in (1, 2):
        spark.read.parquet(f"{sf}/{table}.parquet").limit(40 * k).write.parquet(f"{tmp_path}/{k}/{table}.parquet")
        at.append(rows(registry.queries()[name](spark, f"{tmp_path}/{k}").fillna(-1)))
    assert at[0] and at[0] != at[1]


def norm(v):
    return repr(v) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_against_duckdb(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = registry.queries()[name](spark, sf)
    got = df.collect()
    cur = con.execute(registry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == sorted(df.columns)
    a = sorted(tuple(norm(r[c]) for c in sorted(cols)) for r in got)
    b = sorted(tuple(norm(r[cols.index(c)]) for c in sorted(cols)) for r in cur.fetchall())
    assert a == b


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - set(registry.oracle_sql())))
def test_query_without_sql_runs(spark, sf, name):
    assert registry.queries()[name](spark, sf).count() >= 0
