"""Gap coding of lists, in array form (no shuffle) and in long form (a window by node), and its inverse."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.ints import fold, unfold


def encode(adj: DataFrame, col: str = "succ") -> DataFrame:
    """node, d, gaps: the first successor less the node, folded; then differences less one."""
    s = F.col(col)
    gap = lambda v, i: F.when(i == 0, fold(v - F.col("node"))).otherwise(v - F.element_at(s, F.greatest(i, F.lit(1)).cast("int")) - 1)
    return adj.select("node", "d", F.transform(s, gap).alias("gaps"))


def decode(gaps: DataFrame) -> DataFrame:
    """node, d, succ from node, d, gaps: running sums of the gaps, each kept next to the last one."""
    zero = F.array().cast("array<long>")
    step = lambda acc, g: F.concat(acc, F.array(F.when(F.size(acc) == 0, F.col("node") + unfold(g)).otherwise(F.element_at(F.concat(F.array(F.lit(0).cast("long")), acc), -1) + g + 1)))
    return gaps.select("node", "d", F.aggregate("gaps", zero, step).alias("succ"))


def encode_long(arcs: DataFrame) -> DataFrame:
    """node, succ, gap from distinct arcs."""
    w = Window.partitionBy("src").orderBy("dst")
    prev = F.lag("dst").over(w)
    gap = F.when(prev.isNull(), fold(F.col("dst") - F.col("src"))).otherwise(F.col("dst") - prev - 1)
    return arcs.select(F.col("src").alias("node"), F.col("dst").alias("succ"), gap.alias("gap"))


def decode_long(gaps: DataFrame) -> DataFrame:
    """node, succ from node, pos, gap: a running sum."""
    w = Window.partitionBy("node").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    step = F.when(F.col("pos") == 0, F.col("node") + unfold(F.col("gap"))).otherwise(F.col("gap") + 1)
    return gaps.select("node", "pos", F.sum(step).over(w).alias("succ"))
