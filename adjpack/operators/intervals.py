"""Intervals: maximal runs of consecutive nodes of at least l_min; the rest are residuals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.ints import fold


def islands(rows: DataFrame) -> DataFrame:
    """node, left, len of maximal runs in rows (node, succ)."""
    w = Window.partitionBy("node").orderBy("succ")
    return rows.withColumn("k", F.col("succ") - F.row_number().over(w)).groupBy("node", "k").agg(F.min("succ").alias("left"), F.count("*").alias("len")).drop("k")


def split(rows: DataFrame, l_min: int | None) -> tuple[DataFrame, DataFrame]:
    """(node, left, len) and (node, succ) of residuals."""
    runs = islands(rows)
    if l_min is None:
        return runs.where(F.lit(False)), rows.select("node", "succ")
    rest = runs.where(F.col("len") < l_min).select("node", F.explode(F.sequence("left", F.col("left") + F.col("len") - 1)).alias("succ"))
    return runs.where(F.col("len") >= l_min), rest


def encode(runs: DataFrame, l_min: int) -> DataFrame:
    """node, left, len, left_delta, len_delta."""
    w = Window.partitionBy("node").orderBy("left")
    prev = F.lag(F.col("left") + F.col("len")).over(w)
    delta = F.when(prev.isNull(), fold(F.col("left") - F.col("node"))).otherwise(F.col("left") - prev - 1)
    return runs.select("node", "left", "len", delta.alias("left_delta"), (F.col("len") - l_min).alias("len_delta"))


def residual_deltas(rows: DataFrame) -> DataFrame:
    """node, succ, delta."""
    w = Window.partitionBy("node").orderBy("succ")
    prev = F.lag("succ").over(w)
    return rows.select("node", "succ", F.when(prev.isNull(), fold(F.col("succ") - F.col("node"))).otherwise(F.col("succ") - prev - 1).alias("delta"))
