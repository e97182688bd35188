"""Adjacency lists: sets of successors in increasing order, empty ones included."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .graph import Graph


def build(g: Graph) -> DataFrame:
    """node, d, succ. One shuffle by src; repeated links collapse before it. A list lies in one row; lists too long for a row stay
    in long form (long_form) or go to the shard kernel."""
    lists = g.arcs.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("succ"))
    empty = F.array().cast("array<long>")
    return g.ids().join(lists, F.col("node") == F.col("src"), "left").select("node", F.coalesce(F.size("succ"), F.lit(0)).cast("long").alias("d"), F.coalesce("succ", empty).alias("succ"))


def long_form(g: Graph) -> DataFrame:
    """node, pos (from 0), succ; nothing for empty lists."""
    w = Window.partitionBy("src").orderBy("dst")
    return g.arcs.distinct().select(F.col("src").alias("node"), (F.row_number().over(w) - 1).alias("pos"), F.col("dst").alias("succ"))


def degrees(g: Graph, how: str = "left") -> DataFrame:
    """node, d for all nodes."""
    d = g.arcs.distinct().groupBy("src").agg(F.count("*").alias("d"))
    return g.ids().join(d, F.col("node") == F.col("src"), how).select("node", F.coalesce("d", F.lit(0)).alias("d"))
