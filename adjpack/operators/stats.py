"""Statistics of graphs: gaps and their power law, locality, similarity, consecutivity, duality, degrees."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import cut
from ..sources.web import key_host
from . import gaps, intervals, reference
from .graph import Graph


def gap_histogram(g: Graph) -> DataFrame:
    """gap, n over differences of neighbouring successors (1 and up)."""
    w = Window.partitionBy("src").orderBy("dst")
    diff = F.col("dst") - F.lag("dst").over(w)
    return g.arcs.distinct().select(diff.alias("gap")).where("gap is not null").groupBy("gap").agg(F.count("*").alias("n"))


def power_law(hist: DataFrame) -> DataFrame:
    """slope, intercept, r2 of ln n against ln gap, and excess: n at gap 1 over the fitted value there. All rounded to 6 digits."""
    fit = hist.agg(
        F.regr_slope(F.log("n"), F.log("gap")).alias("slope"), F.regr_intercept(F.log("n"), F.log("gap")).alias("intercept"), F.regr_r2(F.log("n"), F.log("gap")).alias("r2"),
        F.max(F.when(F.col("gap") == 1, F.col("n"))).alias("ones"),
    )
    return fit.select(F.round("slope", 6).alias("slope"), F.round("intercept", 6).alias("intercept"), F.round("r2", 6).alias("r2"), F.round(F.col("ones") / F.exp("intercept"), 6).alias("excess"))


def log_binned(hist: DataFrame) -> DataFrame:
    """bin (powers of two), gaps, density (count over the bin's width, rounded)."""
    b = hist.withColumn("bin", F.length(F.bin("gap")) - 1).groupBy("bin").agg(F.count("*").alias("gaps"), F.sum("n").alias("n"))
    return b.select(F.col("bin").cast("long").alias("bin"), "gaps", F.round(F.col("n") / F.pow(F.lit(2.0), "bin"), 6).alias("density"))


#: Ranges of values that quantiles() sums over first.
CELLS = 1 << 16


def quantiles(values: DataFrame, col: str, qs=(0.25, 0.5, 0.75)) -> DataFrame:
    """One row with p25 and so on: exact quantiles of a whole-number column, between two values in proportion. No task sees all values: they are
    counted, the counts summed over CELLS ranges of values at most, and only the ranges that hold the ranks asked for are ordered."""
    hist = cut(values.where(F.col(col).isNotNull()).groupBy(F.col(col).cast("long").alias("v")).agg(F.count("*").alias("n")), "histogram")
    total, low, high = hist.agg(F.sum("n"), F.min("v"), F.max("v")).first()
    if not total:
        return values.sparkSession.range(1).select(*[F.lit(None).cast("double").alias(f"p{int(q * 100)}") for q in qs])
    step = (high - low) // CELLS + 1
    cell = F.expr(f"(v - {low}) div {step}").alias("cell")
    sums = hist.groupBy(cell).agg(F.sum("n").alias("m"))  # CELLS rows and one at most
    sums = sums.withColumn("before", F.coalesce(F.sum("m").over(Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    at = {q: q * (total - 1) for q in qs}
    ranks = sorted({r for h in at.values() for r in (int(h), min(int(h) + 1, total - 1))})
    holds = lambda a, n, r: (F.col(a) <= r) & (F.col(a) + F.col(n) > r)
    some = F.lit(False)
    for r in ranks:
        some = some | holds("before", "m", r)
    rows = hist.withColumn("cell", cell).join(F.broadcast(sums.where(some)), "cell")
    first = F.col("before") + F.coalesce(F.sum("n").over(Window.partitionBy("cell").orderBy("v").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumn("first", first)
    one = rows.agg(*[F.max(F.when(holds("first", "n", r), F.col("v"))).cast("double").alias(f"r{r}") for r in ranks])
    lo, hi = (lambda h: F.col(f"r{int(h)}")), (lambda h: F.col(f"r{min(int(h) + 1, total - 1)}"))
    return one.select(*[(lo(h) + (hi(h) - lo(h)) * (h - int(h))).alias(f"p{int(q * 100)}") for q, h in at.items()])


def locality(g: Graph) -> DataFrame:
    """m, same_host, and exact percentiles 10, 50, 90 of |x - y|."""
    keys = g.nodes.select("node", key_host(F.col("key")).alias("host"))
    arcs = g.arcs.distinct()
    both = arcs.join(keys.select(F.col("node").alias("src"), F.col("host").alias("a")), "src").join(keys.select(F.col("node").alias("dst"), F.col("host").alias("b")), "dst")
    both = both.withColumn("far", F.abs(F.col("src") - F.col("dst")))
    one = both.agg(F.count("*").alias("m"), F.sum((F.col("a") == F.col("b")).cast("long")).alias("same_host"), F.max("far").alias("farthest"))
    return one.crossJoin(quantiles(both, "far", (0.1, 0.5, 0.9)))  # single rows


def similarity(g: Graph, w: int = 7) -> DataFrame:
    """r, pairs, shared: lists at each distance that share successors, and how many they share."""
    return reference.pairs(g.arcs.distinct(), w).groupBy("r").agg(F.count("*").alias("pairs"), F.sum("shared").alias("shared"))


def concentration(g: Graph, w: int = 7, bins: int = 4) -> DataFrame:
    """bucket (0: none of the list is in any reference within reach; 1 .. bins by the best share), lists."""
    arcs = g.arcs.distinct()
    d = arcs.groupBy("src").agg(F.count("*").alias("d"))
    best = reference.pairs(arcs, w).groupBy("x").agg(F.max("shared").alias("s"))
    share = d.join(best, F.col("x") == F.col("src"), "left").withColumn("s", F.coalesce("s", F.lit(0)))
    b = F.when(F.col("s") == 0, 0).otherwise(F.least(F.lit(bins), F.floor(F.col("s") * bins / F.col("d")) + 1))
    return share.groupBy(b.cast("long").alias("bucket")).agg(F.count("*").alias("lists"))


def consecutivity(g: Graph) -> DataFrame:
    """len, intervals: maximal runs by length; a run of len has len - 1 gaps of 1."""
    return intervals.islands(g.arcs.distinct().select(F.col("src").alias("node"), F.col("dst").alias("succ"))).groupBy("len").agg(F.count("*").alias("intervals"))


def consecutive_pairs(g: Graph) -> DataFrame:
    """One row: links whose next number is in the same list, too."""
    a = g.arcs.distinct()
    return a.join(a.select("src", (F.col("dst") - 1).alias("dst")), ["src", "dst"], "left_semi").agg(F.count("*").alias("consecutive"))


def shared_next(g: Graph) -> DataFrame:
    """One row: sum over x of the successors that x and x + 1 share."""
    a = g.arcs.distinct()
    return a.join(a.select((F.col("src") - 1).alias("src"), "dst"), ["src", "dst"], "left_semi").agg(F.count("*").alias("shared"))


def duality(g: Graph) -> DataFrame:
    """consecutive of g and shared of the transpose, which are equal, and the other way round."""
    t = g.transpose()
    return consecutive_pairs(g).crossJoin(shared_next(t)).crossJoin(consecutive_pairs(t).withColumnRenamed("consecutive", "consecutive_t")).crossJoin(shared_next(g).withColumnRenamed("shared", "shared_t"))  # single rows


def similar_pairs(g: Graph, k: int, w: int = 7) -> DataFrame:
    """x, y, shared: lists at most w apart with at least k successors in common."""
    return reference.pairs(g.arcs.distinct(), w).where(F.col("shared") >= k).select("x", "y", "shared")


def degree_diff(a: Graph, b: Graph) -> DataFrame:
    """node, d_a, d_b, diff where the out-degrees of two graphs differ."""
    d = lambda g, c: g.arcs.distinct().groupBy("src").agg(F.count("*").alias(c))
    j = d(a, "d_a").join(d(b, "d_b"), "src", "full_outer").select(F.col("src").alias("node"), F.coalesce("d_a", F.lit(0)).alias("d_a"), F.coalesce("d_b", F.lit(0)).alias("d_b"))
    return j.withColumn("diff", F.col("d_a") - F.col("d_b")).where("diff <> 0")


def node_count(g: Graph, approx: bool = False) -> DataFrame:
    ids = g.arcs.select(F.explode(F.array("src", "dst")).alias("node"))
    return ids.agg((F.approx_count_distinct("node") if approx else F.count_distinct("node")).alias("nodes"))


def hubs(g: Graph, k: int = 20) -> DataFrame:
    """node, d, rank, dense, quarter for the k nodes of most links out; the k are taken first, so windows see k rows."""
    top = g.arcs.distinct().groupBy("src").agg(F.count("*").alias("d")).orderBy(F.desc("d"), "src").limit(k)
    w = Window.orderBy(F.desc("d"))
    total = Window.orderBy(F.desc("d"), "src")
    return top.select(F.col("src").alias("node"), "d", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(total).alias("quarter"))


def gap_percentiles(g: Graph) -> DataFrame:
    rows = gaps.encode_long(g.arcs.distinct())
    return rows.agg(F.count("*").alias("m")).crossJoin(quantiles(rows, "gap", (0.25, 0.5, 0.75, 0.99)))  # single rows
