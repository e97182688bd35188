"""Graphs made of the given tables, and synthetic ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import numbering
from ..operators.graph import Graph
from . import web
from .tables import cut, load

#: The worked example's lists, by node.
EXAMPLE = {
    15: (13, 15, 16, 17, 18, 19, 23, 24, 203, 315, 1034),
    16: (15, 16, 17, 22, 23, 24, 315, 316, 317, 3041),
    17: (),
    18: (13, 15, 16, 17, 50),
}


def arcs_of(df: DataFrame, src, dst) -> DataFrame:
    return df.select(src.cast("long").alias("src"), dst.cast("long").alias("dst")).distinct()


def pages(spark: SparkSession, sf: str) -> Graph:
    return Graph.from_pages(load(spark, sf, "pages").select("url", "html"))


def pages_rect(spark: SparkSession, sf: str) -> Graph:
    """Pages and targets numbered apart."""
    p = load(spark, sf, "pages").select("url", "html")
    links = cut(web.extract_links(p), "links")
    a = numbering.lexicographic(web.page_keys(p))
    b = numbering.lexicographic(links.select(F.col("dst_key").alias("key")))
    arcs = links.join(a.select(F.col("key").alias("src_key"), F.col("node").alias("src")), "src_key").join(b.select(F.col("key").alias("dst_key"), F.col("node").alias("dst")), "dst_key")
    return Graph(arcs.select("src", "dst").distinct(), a.count(), b.count(), a)


def sized(arcs: DataFrame) -> Graph:
    """Ids of both sides from 0 to the largest that occurs. Arcs are written once: sizes, cuts and shards are passes over them, not over the tables."""
    arcs = cut(arcs, "arcs")
    a, b = arcs.agg(F.max("src"), F.max("dst")).first()
    return Graph(arcs, (-1 if a is None else a) + 1, (-1 if b is None else b) + 1)


def sp(spark, sf):
    """Supplier to part."""
    return sized(arcs_of(load(spark, sf, "lineitem"), F.col("l_suppkey"), F.col("l_partkey")))


def ps(spark, sf):
    return sp(spark, sf).transpose()


def cp(spark, sf):
    """Customer to part."""
    j = load(spark, sf, "orders").select("o_orderkey", "o_custkey").join(load(spark, sf, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    return sized(arcs_of(j, F.col("o_custkey"), F.col("l_partkey")))


def pc(spark, sf):
    return cp(spark, sf).transpose()


def op(spark, sf):
    return sized(arcs_of(load(spark, sf, "lineitem"), F.col("l_orderkey"), F.col("l_partkey")))


def co(spark, sf):
    return sized(arcs_of(load(spark, sf, "orders"), F.col("o_custkey"), F.col("o_orderkey")))


def oc(spark, sf):
    return co(spark, sf).transpose()


def day(spark, sf):
    """Ship day (from 1990-01-01) to order."""
    return sized(arcs_of(load(spark, sf, "lineitem"), F.date_diff(F.to_date("l_shipdate"), F.to_date(F.lit("1990-01-01"))), F.col("l_orderkey")))


def nc(spark, sf):
    return sized(arcs_of(load(spark, sf, "customer"), F.col("c_nationkey"), F.col("c_custkey")))


def pp(spark, sf):
    """Parts of one order, both ways. An order has few lines, so the self-join stays near the input."""
    li = load(spark, sf, "lineitem").select("l_orderkey", "l_partkey").where("l_orderkey is not null").repartition("l_orderkey").distinct()
    j = li.join(li.select("l_orderkey", F.col("l_partkey").alias("o")), "l_orderkey").where("l_partkey <> o")
    # the largest part of an order of two parts or more; one shuffle of lines and one of pairs, by part
    n = li.groupBy("l_orderkey").agg(F.max("l_partkey").alias("p"), F.count("l_partkey").alias("k")).where("k > 1").agg(F.max("p")).first()[0]
    n = (-1 if n is None else n) + 1
    arcs = j.select(F.col("l_partkey").cast("long").alias("src"), F.col("o").cast("long").alias("dst")).repartition("src").distinct()
    return Graph(arcs, n, n, symmetric=True)


def ue(spark, sf):
    return sized(arcs_of(load(spark, sf, "events"), F.col("user_id"), F.col("event_id")))


def dt(spark, sf, ordered: bool = False):
    """Document to rank of each distinct lower-cased token (letters a-z); ordered: documents numbered by language, source and text."""
    docs = load(spark, sf, "documents").select("doc_id", "lang", "source", "text")
    if ordered:
        docs = numbering.by(docs, "lang", "source", "text", "doc_id")
    else:
        docs = docs.withColumn("node", F.col("doc_id"))
    tok = docs.select("node", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0)))).alias("key"))
    ranks = numbering.lexicographic(tok.select("key")).withColumnRenamed("node", "rank")
    g = sized(tok.join(ranks, "key").select(F.col("node").alias("src"), F.col("rank").alias("dst")))
    return Graph(g.arcs, max(g.n_src, docs.count()), g.n_dst)


def td(spark, sf):
    return dt(spark, sf).transpose()


def db(spark, sf):
    """Document to benchmark item whose whole text it contains. Texts and items of five words or more meet by an equi-join on three of an item's inner words, which
    stand whole in the text; shorter items, whose words may be parts of a text's words, on their first characters at every position."""
    docs = load(spark, sf, "documents").select("doc_id", "text")
    items = load(spark, sf, "benchmark").select("item_id", F.col("text").alias("passage")).where("length(passage) > 0")
    words = lambda c: F.filter(F.split(c, r"\s+"), lambda w: w != "")
    key = lambda c, i: F.concat_ws(" ", F.slice(c, i, 3))
    items = items.withColumn("w", words("passage"))
    first = items.where("size(w) >= 5").withColumn("k", key(F.col("w"), 2))
    grams = docs.withColumn("w", words("text")).withColumn("k", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 2, F.lit(1))), lambda i: key(F.col("w"), i)))))
    met = grams.select("doc_id", "k", "text").join(first, "k").select("doc_id", "text", "item_id", "passage")
    short = items.where("size(w) < 5").select("item_id", "passage", F.substring("passage", 1, 4).alias("k"))
    if not short.isEmpty():
        starts = docs.where("length(text) > 0").withColumn("k", F.explode(F.expr("array_distinct(flatten(transform(sequence(1, length(text)), i -> transform(sequence(1, 4), n -> substring(text, i, n)))))")))
        met = met.unionAll(starts.join(short, "k").select("doc_id", "text", "item_id", "passage"))
    return sized(arcs_of(met.where(F.contains("text", "passage")), F.col("doc_id"), F.col("item_id")))


def nn(spark, sf, k: int = 8, every: int = 100, block: int = 4096):
    """Vector to its k nearest by cosine (ties by id), for a stated query set: the vectors whose id is divisible by `every`, against all. Queries are
    broadcast in blocks of about `block`, one pass over the vectors each; a task keeps the k best of each query and hands them on once."""
    import numpy as np
    import pyarrow as pa

    v = load(spark, sf, "embeddings").select("vec_id", "embedding").where("vec_id IS NOT NULL AND embedding IS NOT NULL")
    queries = v.where(F.col("vec_id") % every == 0)
    blocks = max(1, -(-queries.count() // block))
    found = None
    for b in range(blocks):
        own = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).orderBy("vec_id").collect()  # about `block` rows
        if not own:
            continue
        m = np.array([r["embedding"] for r in own], np.float64)
        shared = spark.sparkContext.broadcast((np.array([r["vec_id"] for r in own]), m / np.maximum(np.linalg.norm(m, axis=1), 1e-300)[:, None]))

        def run(batches, shared=shared):
            ids, q = shared.value
            best_id, best = np.zeros((len(ids), 0), np.int64), np.zeros((len(ids), 0))
            for x in batches:
                if not x.num_rows:
                    continue
                y = np.array(x.column(1).to_pylist(), np.float64)
                yi = x.column(0).to_numpy()
                s = np.round(q @ (y / np.maximum(np.linalg.norm(y, axis=1), 1e-300)[:, None]).T, 9)
                s[ids[:, None] == yi[None]] = -np.inf
                best, best_id = np.hstack([best, s]), np.hstack([best_id, np.broadcast_to(yi, s.shape)])
                top = np.lexsort((best_id, -best))[:, :k]
                best, best_id = np.take_along_axis(best, top, 1), np.take_along_axis(best_id, top, 1)
            ok = np.isfinite(best)
            yield pa.RecordBatch.from_arrays([pa.array(np.broadcast_to(ids[:, None], best.shape)[ok]), pa.array(best_id[ok]), pa.array(best[ok])], names=["src", "dst", "s"])

        one = v.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").mapInArrow(run, "src long, dst long, s double")
        found = one if found is None else found.unionAll(one)
    if found is None:
        return Graph(spark.createDataFrame([], "src long, dst long"), 0, 0)
    from pyspark.sql import Window

    w = Window.partitionBy("src").orderBy(F.desc("s"), "dst")
    arcs = found.withColumn("k", F.row_number().over(w)).where(F.col("k") <= k).select("src", "dst")
    n = v.agg(F.max("vec_id")).first()[0] + 1
    return Graph(arcs, n, n)


def conv(spark, sf):
    """A turn to the next of its conversation; keys are zero-padded, so that their order is that of turns."""
    t = load(spark, sf, "conversations").select("conv_id", "turn")
    key = lambda c: F.concat(F.lpad(F.col("conv_id").cast("string"), 12, "0"), F.lit("/"), F.lpad(c.cast("string"), 6, "0"))
    return Graph.from_keys(turns(t).select(key(F.col("turn")).alias("src_key"), key(F.col("next")).alias("dst_key")), t.select(key(F.col("turn")).alias("key")))


def turns(t: DataFrame) -> DataFrame:
    from pyspark.sql import Window

    return t.withColumn("next", F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))).where("next is not null")


def example(spark) -> Graph:
    """The worked example; other nodes have no successors."""
    rows = [(x, y) for x, s in EXAMPLE.items() for y in s]
    return Graph(spark.createDataFrame(rows, "src long, dst long"), 19, 3042)


def synthetic(spark: SparkSession, n: int, copy: float = 0.95, site: int = 200, folder: int = 40, seed: int = 7, ids: DataFrame | None = None) -> Graph:
    """A copying model of a crawl in order of its keys: sites of `site` consecutive nodes, folders of `folder` nodes in them. Each page links to a run of its
    site (navigation), to pages of a template that its folder shares and of one that pages of its kind in the folder share (each link
    kept with probability `copy`), to a page nearby and to one anywhere. Pages of a kind lie some places apart, so a larger window finds
    better references, with and without a limit of chains. All from hashes, so any part can be made anywhere. ids: the pages (column id, below n); without, all
    from 0 to n - 1."""

    def number(*parts) -> F.Column:
        """32 bits from the parts' texts."""
        text = F.concat_ws(":", *[(F.col(p) if isinstance(p, str) else p).cast("string") for p in (F.lit(seed), *parts)])
        return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")

    u = lambda *c: number(F.lit("u"), *c) / float(1 << 32)
    h = lambda m, *c: number(*c) % m
    node = lambda c: F.least(F.greatest(c, F.lit(0)), F.lit(n - 1)).cast("long").alias("dst")
    base = (spark.range(n) if ids is None else ids).select(F.col("id").alias("src"), F.expr(f"id div {site} * {site}").alias("s"), F.expr(f"id div {folder}").alias("f"), h(2, F.lit("kind"), "id").alias("kind"))
    nav = base.select("src", F.explode(F.expr(f"sequence(s, least(s + {min(4, site - 1)}, {n - 1}))")).alias("dst"))
    k = base.select("*", F.explode(F.sequence(F.lit(0), F.lit(14))).alias("k"))
    of = F.when(F.col("k") < 12, -1).otherwise(F.col("kind"))  # 12 links of the folder's template, 3 of the kind's
    shared = k.where(u("src", "k") < copy).select("src", node(F.col("s") - site + h(2 * site, F.lit("link"), "f", "k", of)))
    near = base.select("src", node(F.col("src") - site // 4 + h(site // 2, F.lit("near"), "src")))
    far = base.select("src", node(h(n, F.lit("far"), "src")))
    return Graph(nav.unionAll(shared).unionAll(near).unionAll(far).distinct(), n, n)


def customers(spark, sf):
    """The copying model with a page for each customer, whose key is its number; links are written once."""
    ids = load(spark, sf, "customer").select(F.col("c_custkey").cast("long").alias("id")).where("id is not null").distinct()
    n = (ids.agg(F.max("id")).first()[0] or 0) + 1 if not ids.isEmpty() else 0
    g = synthetic(spark, n, ids=ids)
    return Graph(cut(g.arcs, "arcs"), n, n)


ALL = {f.__name__: f for f in (pages, sp, ps, cp, pc, op, co, oc, day, nc, pp, ue, dt, td, db, nn, conv)} | {"pages_t": lambda s, d: pages(s, d).transpose()}


def load_graph(spark: SparkSession, sf: str, name: str) -> Graph:
    return ALL[name](spark, sf)
