"""A graph: arcs between numbered nodes, kept lazily."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources import web
from ..sources.tables import cut
from . import numbering


@dataclass
class Graph:
    """arcs: src, dst (may repeat; lists are sets); n_src, n_dst: sizes of the two id spaces (equal unless rectangular); nodes: node, key,
    where keys are known; symmetric: known to have each arc both ways."""

    arcs: DataFrame
    n_src: int
    n_dst: int
    nodes: DataFrame | None = None
    symmetric: bool = False

    @classmethod
    def from_arcs(cls, arcs: DataFrame, n: int | None = None, n_dst: int | None = None, nodes: DataFrame | None = None) -> Graph:
        arcs = arcs.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
        if n is None:
            a, b = arcs.agg(F.max("src"), F.max("dst")).first()
            n = max(-1 if a is None else a, -1 if b is None or n_dst is not None else b) + 1
        return cls(arcs, n, n if n_dst is None else n_dst, nodes)

    @classmethod
    def from_keys(cls, links: DataFrame, universe: DataFrame) -> Graph:
        """links: src_key, dst_key; universe: key. Numbered in order of keys; dangling targets are nodes. Links and arcs are written once, so that pages
        are parsed once, whatever the graph is used for; arcs are distinct."""
        links = cut(links, "links")
        keys = universe.select("key").unionAll(links.select(F.col("src_key").alias("key"))).unionAll(links.select(F.col("dst_key").alias("key")))
        nodes = numbering.lexicographic(keys)
        n = nodes.count()  # from the written numbering
        return cls(cut(resolve(links, nodes).distinct(), "arcs"), n, n, nodes)

    @classmethod
    def from_pages(cls, pages: DataFrame) -> Graph:
        return cls.from_keys(web.extract_links(pages), web.page_keys(pages))

    @classmethod
    def from_packed(cls, spark, path: str) -> Graph:
        """The graph of a written packed graph; its arcs are decoded when they are read."""
        from .packed import PackedGraph

        p = PackedGraph.read(spark, path)
        return cls(p.arcs(), p.n, p.n)

    def distinct(self) -> Graph:
        return Graph(self.arcs.distinct(), self.n_src, self.n_dst, self.nodes)

    def transpose(self) -> Graph:
        return Graph(self.arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst")), self.n_dst, self.n_src, self.nodes)

    def symmetrize(self) -> Graph:
        n = max(self.n_src, self.n_dst)
        return Graph(self.arcs.union(self.transpose().arcs).distinct(), n, n, self.nodes)

    def renumber(self, order, nodes: DataFrame | None = None) -> Graph:
        """Ids by another order of the same nodes; order is a Column over key, or over the columns of nodes (node, key and more)."""
        new = numbering.by((nodes if nodes is not None else self.nodes).withColumnRenamed("node", "old"), order, "key")
        a = new.select(F.col("old").alias("src"), F.col("node").alias("s"))
        b = new.select(F.col("old").alias("dst"), F.col("node").alias("t"))
        arcs = self.arcs.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("t").alias("dst"))
        return Graph(arcs, self.n_src, self.n_dst, new.select("node", "key"))

    def induced(self, ids: DataFrame) -> Graph:
        """The subgraph of the nodes in ids (column node), with the same numbering."""
        keep = ids.select("node").distinct()
        arcs = self.arcs.join(keep.withColumnRenamed("node", "src"), "src", "left_semi").join(keep.withColumnRenamed("node", "dst"), "dst", "left_semi")
        return Graph(arcs, self.n_src, self.n_dst, self.nodes)

    def ids(self) -> DataFrame:
        return self.arcs.sparkSession.range(self.n_src).withColumnRenamed("id", "node")


def resolve(links: DataFrame, nodes: DataFrame, how: str | None = None) -> DataFrame:
    """Arcs of ids from links of keys. Two equi-joins; AQE broadcasts nodes only if they are measured to be small. how: a join hint."""
    n = nodes.hint(how) if how else nodes
    a = n.select(F.col("key").alias("src_key"), F.col("node").alias("src"))
    b = n.select(F.col("key").alias("dst_key"), F.col("node").alias("dst"))
    return links.join(a, "src_key").join(b, "dst_key").select("src", "dst")
