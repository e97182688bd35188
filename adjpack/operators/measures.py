"""Measures of packed graphs from totals of the grid."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import PackParams
from . import shards
from .graph import Graph


def rated(grid: DataFrame) -> DataFrame:
    """graph (if there), w, r_max and bits per node, bits per link, mean chain; rounded to 6 digits. Ratios of an empty graph are null."""
    keep = [c for c in ("graph",) if c in grid.columns]
    per = lambda a, b, n: F.round(F.try_divide(F.col(a).cast("double"), F.col(b)), 6).alias(n)
    return grid.select(*keep, "w", "r_max", "n", "m", "bits", per("bits", "n", "bits_per_node"), per("bits", "m", "bits_per_link"), per("chain_sum", "n", "avg_chain"), "chain_max", "n_ref")


def grid(graphs: dict[str, Graph], ws=(1, 3, 7), rs=(None, 3, 1), p: PackParams | None = None, n_shards: int | None = None) -> DataFrame:
    """The table of measures for several graphs."""
    out = None
    for name, g in graphs.items():
        one = shards.grid(g, ws, rs, p, n_shards).select(F.lit(name).alias("graph"), "*")
        out = one if out is None else out.unionByName(one)
    return rated(out)


def pivot(grid_rows: DataFrame, ws=(1, 3, 7)) -> DataFrame:
    """One row for each graph and chain limit, with bits per link by window."""
    return grid_rows.groupBy("graph", "r_max").pivot("w", list(ws)).agg(F.first("bits_per_link"))


def link_classes(grid_rows: DataFrame) -> DataFrame:
    """w, r_max and the links copied, in intervals and as residuals."""
    return grid_rows.select("w", "r_max", "m", "n_copied", "n_interval", "n_residual")
