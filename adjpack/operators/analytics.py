"""Iterative analytics over arcs. Each round is written to the shared folder, so plans stay short and lost executors don't matter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import cut
from .graph import Graph


def pagerank(g: Graph, rounds: int = 10, damping: float = 0.85) -> DataFrame:
    """node, rank. Rank of nodes without arcs is spread over all."""
    n = g.n_src
    arcs = cut(g.arcs.distinct(), "arcs")
    d = arcs.groupBy("src").agg(F.count("*").alias("d"))
    state = cut(g.ids().join(d, F.col("node") == F.col("src"), "left").select("node", "d", F.lit(1.0 / n).alias("rank")), "rank")
    for _ in range(rounds):
        loose = state.where("d is null").agg(F.coalesce(F.sum("rank"), F.lit(0.0)).alias("loose"))
        got = arcs.join(state.where("d is not null").select(F.col("node").alias("src"), (F.col("rank") / F.col("d")).alias("part")), "src").groupBy("dst").agg(F.sum("part").alias("got"))
        state = state.join(got, F.col("node") == F.col("dst"), "left").crossJoin(F.broadcast(loose)).select("node", "d", (F.lit((1 - damping) / n) + damping * (F.coalesce("got", F.lit(0.0)) + F.col("loose") / n)).alias("rank"))
        state = cut(state, "rank")
    return state.select("node", "rank")


def hub_authority(g: Graph, rounds: int = 10) -> DataFrame:
    """node, hub, authority, each scaled to a sum of 1 (sums, not squares, so that no root is taken)."""
    arcs = cut(g.arcs.distinct(), "arcs")
    hub = cut(g.ids().select("node", F.lit(1.0).alias("v")), "hub")
    auth = hub

    def step(values: DataFrame, by: str, to: str) -> DataFrame:
        s = arcs.join(values.select(F.col("node").alias(by), "v"), by).groupBy(F.col(to).alias("node")).agg(F.sum("v").alias("v"))
        total = s.agg(F.sum("v").alias("t"))
        return cut(s.crossJoin(F.broadcast(total)).select("node", F.try_divide("v", "t").alias("v")), "hits")

    for _ in range(rounds):
        auth = step(hub, "src", "dst")
        hub = step(auth, "dst", "src")
    return g.ids().join(hub.withColumnRenamed("v", "hub"), "node", "left").join(auth.withColumnRenamed("v", "authority"), "node", "left").na.fill(0.0)


def bfs(g: Graph, starts: DataFrame, most: int = 1000) -> DataFrame:
    """node, level from starts (column node)."""
    arcs = cut(g.arcs.distinct(), "arcs")
    seen = cut(starts.select("node", F.lit(0).alias("level")).distinct(), "bfs")
    front, level = seen, 0
    while level < most:
        level += 1
        new = front.join(arcs, F.col("node") == F.col("src")).select(F.col("dst").alias("node")).distinct().join(seen, "node", "left_anti").select("node", F.lit(level).alias("level"))
        front = cut(new, "front")
        if front.isEmpty():
            break
        seen = cut(seen.unionAll(front), "bfs")
    return seen


def components(g: Graph) -> DataFrame:
    """node, component (least node): labels go along arcs both ways and over labels' labels until nothing changes."""
    both = cut(g.symmetrize().arcs, "arcs")
    label = cut(g.ids().select("node", F.col("node").alias("c")), "label")
    while True:
        near = both.join(label.select(F.col("node").alias("src"), "c"), "src").groupBy(F.col("dst").alias("node")).agg(F.min("c").alias("m"))
        low = label.join(near, "node", "left").select("node", "c", F.least("c", F.coalesce("m", "c")).alias("l"))
        low = cut(low, "label")
        hop = low.select(F.col("node").alias("l"), F.col("l").alias("ll"))
        new = cut(low.join(hop, "l").select("node", F.col("ll").alias("c"), (F.col("ll") < F.col("c")).alias("moved")), "label")
        if new.where("moved").isEmpty():
            return new.select("node", F.col("c").alias("component"))
        label = new.select("node", "c")
