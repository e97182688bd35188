"""Reference chains of a given choice."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import cut


def lengths(choice: DataFrame) -> DataFrame:
    """node, chain_len from node, r, by pointer doubling: as many rounds as the logarithm of the longest chain."""
    state = cut(choice.select("node", (F.col("node") - F.col("r")).alias("to"), (F.col("r") > 0).cast("long").alias("n")), "chain")
    while True:
        ahead = state.select(F.col("node").alias("to"), F.col("to").alias("to2"), F.col("n").alias("n2"))
        state = cut(state.join(ahead, "to").select("node", F.col("to2").alias("to"), (F.col("n") + F.col("n2")).alias("n"), (F.col("n2") > 0).alias("moved")), "chain")
        if state.where("moved").isEmpty():
            return state.select("node", F.col("n").cast("int").alias("chain_len"))
        state = state.drop("moved")


def path(choice: DataFrame, ids: DataFrame) -> DataFrame:
    """start, step, node along the chains of ids (column node), by a recursive query."""
    spark = choice.sparkSession
    return spark.sql(
        "WITH RECURSIVE p(start, step, node) AS (SELECT node, 0, node FROM {ids} UNION ALL "
        "SELECT p.start, p.step + 1, p.node - c.r FROM p JOIN {choice} c ON c.node = p.node WHERE c.r > 0) SELECT start, step, node FROM p",
        ids=ids.select("node"), choice=choice.select("node", "r"),
    )


def histogram(choice: DataFrame) -> DataFrame:
    """chain_len, nodes."""
    return choice.groupBy("chain_len").agg(F.count("*").alias("nodes"))
