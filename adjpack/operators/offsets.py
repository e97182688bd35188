"""Positions of lists: full and sampled offset arrays, alignment, tiers, block layout."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

NODES_PER_PART = 1 << 20


def running(bits: DataFrame, col: str = "bits") -> DataFrame:
    """node, bits, at: the sum of col over all nodes before. Two levels: within ranges of nodes, and over the ranges' sums."""
    part = F.expr(f"node div {NODES_PER_PART}")
    rows = bits.select("node", F.col(col).cast("long").alias("bits"), part.alias("p"))
    before = lambda by, order: F.coalesce(F.sum("bits").over(Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sums = rows.groupBy("p").agg(F.sum("bits").alias("bits"))  # a row for each 2^20 nodes
    base = sums.select("p", before([], "p").alias("base"))
    return rows.withColumn("within", before(["p"], "node")).join(F.broadcast(base), "p").select("node", "bits", (F.col("base") + F.col("within")).alias("at"))


def full(bits: DataFrame) -> DataFrame:
    """node, bit_offset."""
    return running(bits).select("node", F.col("at").alias("bit_offset"))


def byte_aligned(bits: DataFrame) -> DataFrame:
    """node, byte_offset, if each list takes whole bytes."""
    return running(bits.select("node", F.ceil(F.col("bits") / 8).alias("bits"))).select("node", F.col("at").alias("byte_offset"))


def jump(bits: DataFrame, j: int) -> DataFrame:
    """block, first_node, bit_offset: every j-th offset."""
    return full(bits).where(F.col("node") % j == 0).select(F.expr(f"node div {j}").alias("block"), F.col("node").alias("first_node"), "bit_offset")


def sizes(n: int, total_bits: int, js=(1, 4, 16, 64)) -> list[tuple[int, int, int]]:
    """(j, entries, bits of the array) with entries of as many bits as the largest offset needs."""
    width = max(1, int(total_bits).bit_length())
    return [(j, -(-n // j), -(-n // j) * width) for j in js]


def capacity(bits: int, unit: str) -> int:
    """Bytes that offsets of so many bits reach, counting bits or bytes."""
    return (1 << bits) // (8 if unit == "bit" else 1)


def align_overhead(bits: DataFrame) -> DataFrame:
    """plain_bits, aligned_bits, overhead (aligned / plain - 1, rounded)."""
    s = bits.agg(F.sum("bits").alias("plain_bits"), F.sum(F.ceil(F.col("bits") / 8) * 8).cast("long").alias("aligned_bits"))
    return s.select("plain_bits", "aligned_bits", F.round(F.try_divide(F.col("aligned_bits") - F.col("plain_bits"), "plain_bits"), 6).alias("overhead"))


def block_layout(bits: DataFrame, j: int, degree_code: str) -> DataFrame:
    """bits: node, d, bits. block, first_node, header_bits, body_bits of blocks with the degrees first."""
    from ..functions.codes import length

    return bits.withColumn("h", length("d", degree_code)).groupBy(F.expr(f"node div {j}").alias("block")).agg(F.min("node").alias("first_node"), F.sum("h").alias("header_bits"), F.sum(F.col("bits") - F.col("h")).alias("body_bits"))


def locate(offsets: DataFrame, total: int, positions: DataFrame, span_bits: int = 4096) -> DataFrame:
    """As-of join: for each position (column pos) below total the node with the greatest offset <= pos. Offsets are spread over the cells of
    span_bits that their lists touch, so the join is by equality of cells."""
    nxt = F.lead("bit_offset").over(Window.partitionBy(F.expr(f"node div {NODES_PER_PART}")).orderBy("node"))
    first = offsets.where(F.col("node") % NODES_PER_PART == 0).select((F.expr(f"node div {NODES_PER_PART}") - 1).alias("p"), F.col("bit_offset").alias("after"))
    rows = offsets.withColumn("end", nxt).withColumn("p", F.expr(f"node div {NODES_PER_PART}")).join(F.broadcast(first), "p", "left")
    rows = rows.withColumn("end", F.coalesce("end", "after", F.lit(total).cast("long"))).where(F.col("end") > F.col("bit_offset"))
    cells = rows.select("node", "bit_offset", "end", F.explode(F.sequence(F.expr(f"bit_offset div {span_bits}"), F.expr(f"(end - 1) div {span_bits}"))).alias("cell"))
    want = positions.withColumn("cell", F.expr(f"pos div {span_bits}"))
    return want.join(cells, "cell").where("pos >= bit_offset AND pos < end").select("pos", "node", "bit_offset")


def block_of(ids: DataFrame, blocks: DataFrame, j: int) -> DataFrame:
    """Range join of ids (node) with blocks (first_node, ...), as an equality of node div j."""
    return ids.withColumn("block", F.expr(f"node div {j}")).join(blocks, "block")


def tiered(bits: DataFrame, total_bits: int, tiers=(4, 16)) -> DataFrame:
    """tier, nodes, width, size: a cost model in which nodes of low degree share sampled offsets. bits: node, d, bits. Tier 0 (degree below
    the first bound) keeps one offset for 16 nodes, tier 1 one for 4, the last one for each."""
    width = max(1, int(total_bits).bit_length())
    tier = F.when(F.col("d") < tiers[0], 0).when(F.col("d") < tiers[1], 1).otherwise(2)
    n = bits.groupBy(tier.cast("long").alias("tier")).agg(F.count("*").alias("nodes"))
    each = F.when(F.col("tier") == 0, 16).when(F.col("tier") == 1, 4).otherwise(1)
    return n.select("tier", "nodes", F.lit(width).cast("long").alias("width"), (F.ceil(F.col("nodes") / each) * width).cast("long").alias("size"))


def split_by_degree(bits: DataFrame, hot_degree: int) -> tuple[DataFrame, DataFrame]:
    """(offsets to keep in memory, offsets for disk): nodes of at least hot_degree, and the others. bits: node, d, bits."""
    off = full(bits).join(bits.select("node", "d"), "node")
    return off.where(F.col("d") >= hot_degree).select("node", "bit_offset"), off.where(F.col("d") < hot_degree).select("node", "bit_offset")
