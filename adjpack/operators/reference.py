"""Reference compression as DataFrame operations: copy lists, extra nodes, copy blocks and copied counts.

These are the declarative forms, for lists of any length; operators.shards costs whole graphs with the shard kernel.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def copy_list(sx: Column, sy: Column) -> Column:
    """One boolean for each successor of the reference: whether it is a successor of x."""
    return F.transform(sy, lambda v: F.array_contains(sx, v))


def extras(sx: Column, sy: Column) -> Column:
    return F.array_except(sx, sy)


def blocks(mask: Column) -> Column:
    """Stored runs of a copy list: as it is the first, less one the others, none for the last."""
    start = F.struct(F.lit(True).alias("bit"), F.lit(0).cast("long").alias("run"), F.array().cast("array<long>").alias("out"))

    def step(a, bit):
        same = a["bit"] == bit
        return F.struct(bit.alias("bit"), F.when(same, a["run"] + 1).otherwise(1).cast("long").alias("run"), F.when(same, a["out"]).otherwise(F.concat(a["out"], F.array(a["run"]))).alias("out"))

    runs = F.aggregate(mask, start, step, lambda a: a["out"])
    return F.transform(runs, lambda v, i: F.when(i == 0, v).otherwise(v - 1))


def expand_blocks(stored: Column, size: Column) -> Column:
    """The copy list of stored runs over a reference of `size` successors."""
    runs = F.transform(stored, lambda v, i: F.when(i == 0, v).otherwise(v + 1))
    full = F.concat(runs, F.array(size - F.aggregate(runs, F.lit(0).cast("long"), lambda a, v: a + v)))
    return F.flatten(F.transform(full, lambda v, i: F.array_repeat(i % 2 == 0, v.cast("int"))))


def copied(stored: Column, size: Column) -> Column:
    """How many links are copied: runs at even places, the last, unstored one included if it is at an even place."""
    runs = F.transform(stored, lambda v, i: F.when(i == 0, v).otherwise(v + 1))
    at = lambda par: F.aggregate(F.filter(F.transform(runs, lambda v, i: F.struct(v.alias("v"), (i % 2).alias("p"))), lambda s: s["p"] == par), F.lit(0).cast("long"), lambda a, s: a + s["v"])
    return F.when(F.size(stored) % 2 == 1, at(0)).otherwise(size - at(1))


def pairs(arcs: DataFrame, w: int) -> DataFrame:
    """x, y, r, shared for lists at distances 1 .. w that share successors: an equi-join on the successor and the node itself, with r
    spread over w values, instead of a range join. Hot successors don't square, since a row meets at most w others."""
    near = arcs.select(F.col("src").alias("y"), "dst", F.explode(F.array(*[F.lit(k) for k in range(1, w + 1)])).alias("r")).withColumn("x", F.col("y") + F.col("r"))
    return near.join(arcs.select(F.col("src").alias("x"), "dst"), ["x", "dst"]).groupBy("x", "y", "r").agg(F.count("*").alias("shared"))


def copy_list_long(arcs: DataFrame, r: int = 1) -> DataFrame:
    """node, pos, succ, bit for the list of node - r seen from each node that has a non-empty list."""
    has = arcs.select(F.col("src").alias("node")).distinct()
    ref = arcs.select((F.col("src") + r).alias("node"), F.col("dst").alias("succ")).join(has, "node", "left_semi")
    own = arcs.select(F.col("src").alias("node"), F.col("dst").alias("succ"), F.lit(1).alias("one"))
    w = Window.partitionBy("node").orderBy("succ")
    return ref.join(own, ["node", "succ"], "left").select("node", (F.row_number().over(w) - 1).alias("pos"), "succ", F.coalesce("one", F.lit(0)).alias("bit"))


def extras_long(arcs: DataFrame, r: int = 1) -> DataFrame:
    own = arcs.select(F.col("src").alias("node"), F.col("dst").alias("succ"))
    return own.join(arcs.select((F.col("src") + r).alias("node"), F.col("dst").alias("succ")), ["node", "succ"], "left_anti")


def blocks_long(mask: DataFrame) -> DataFrame:
    """node, k (from 0), run, stored for rows node, pos, bit; the last run has a null `stored`."""
    w = Window.partitionBy("node").orderBy("pos")
    change = F.when(F.lag("bit", 1, 1).over(w) != F.col("bit"), 1).otherwise(0)
    runs = mask.withColumn("c", change).withColumn("k", F.sum("c").over(w.rowsBetween(Window.unboundedPreceding, 0))).groupBy("node", "k").agg(F.count("*").alias("run"))
    zero = mask.where("pos = 0 and bit = 0").select("node", F.lit(0).cast("long").alias("k"), F.lit(0).cast("long").alias("run"))
    runs = runs.select("node", F.col("k").cast("long").alias("k"), "run").unionByName(zero)
    last = F.lead("k").over(Window.partitionBy("node").orderBy("k")).isNull()
    return runs.select("node", "k", "run", F.when(last, F.lit(None)).when(F.col("k") == 0, F.col("run")).otherwise(F.col("run") - 1).alias("stored"))


def copied_long(runs: DataFrame) -> DataFrame:
    """node, n_copied from runs (node, k, run): those at even places."""
    return runs.groupBy("node").agg(F.sum(F.when(F.col("k") % 2 == 0, F.col("run")).otherwise(0)).alias("n_copied"))
