"""Baselines: plain lists, gaps only, explicit copy lists, deletion lists, records without references or intervals, Parquet."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codes
from ..params import PackParams
from . import gaps, kernel, shards
from .graph import Graph


def naive_bits(g: Graph, width: int = 32) -> DataFrame:
    """n, m, bits: an out-degree and its successors as integers of `width` bits."""
    return g.arcs.distinct().agg(F.count("*").alias("m")).select(F.lit(g.n_src).cast("long").alias("n"), "m", ((F.lit(g.n_src) + F.col("m")) * width).cast("long").alias("bits"))


def gap_bits(g: Graph, code_names=("gamma",), degree_code: str | None = None) -> DataFrame:
    """code, m, bits: out-degrees and gaps, all in one code (out-degrees in degree_code, if given). One pass over the gaps for all codes."""
    arcs = g.arcs.distinct()
    got = gaps.encode_long(arcs).agg(F.count("*").alias("m"), *[F.coalesce(F.sum(codes.length("gap", c)), F.lit(0)).alias(c) for c in code_names])
    deg = arcs.groupBy("src").agg(F.count("*").alias("d"))
    # nodes without arcs have out-degree 0, which takes as many bits each
    low = deg.agg(F.count("*").alias("k"), *[F.coalesce(F.sum(codes.length("d", degree_code or c)), F.lit(0)).alias(f"d_{c}") for c in code_names])
    rows = [F.struct(F.lit(c).alias("code"), (F.col(c) + F.col(f"d_{c}") + (F.lit(g.n_src) - F.col("k")) * int(codes.lengths(np.zeros(1, np.int64), degree_code or c)[0])).cast("long").alias("bits")) for c in code_names]
    return got.crossJoin(low).select("m", F.explode(F.array(*rows)).alias("x")).select("x.code", "m", "x.bits")  # single rows


def explicit_costs(lists: kernel.Lists, p: PackParams, deletions: bool) -> np.ndarray:
    """(w + 1) x n bits: out-degree, distance, one bit for each successor of the reference (or the number and gaps of those not
    copied), gaps of extra nodes."""
    out = []
    for r, (bits, parts) in enumerate(kernel.costs(lists, p.but(l_min=None))):
        by = parts.bits_by_kind(p.but(l_min=None))
        cost = by["d"] + by["r"] + by["residual"]
        if r:
            size = np.bincount(parts.mask_owner, minlength=lists.n)
            if deletions:
                gone = ~parts.mask
                owner = parts.mask_owner[gone]
                pos = (np.arange(len(parts.mask)) - np.searchsorted(parts.mask_owner, parts.mask_owner))[gone]
                head = np.r_[True, owner[1:] != owner[:-1]] if len(owner) else np.zeros(0, bool)
                gap = np.where(head, pos, pos - np.r_[0, pos[:-1]] - 1)
                ref = parts.r > 0
                cost = cost + kernel.sums(owner, codes.lengths(gap, p.codes["block"]), lists.n) + np.where(ref, codes.lengths(np.bincount(owner, minlength=lists.n), p.codes["b"]), 0)
            else:
                cost = cost + size
            cost = np.where(bits < kernel.BIG, cost, kernel.BIG)
        out.append(cost)
    return np.stack(out)


def explicit_bits(g: Graph, p: PackParams, deletions: bool = False, n_shards: int | None = None) -> DataFrame:
    """n, m, bits with explicit copy lists, or deletion lists, references chosen by their own costs."""

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        c = explicit_costs(lists, p, deletions)
        r, _ = kernel.choose(c, p.r_max)
        return pa.table({"n": [lists.n], "m": [len(lists.succ)], "bits": [int(c[r, np.arange(lists.n)].sum())]})

    return shards.by_shard(g, shards.cuts(g, p, n_shards), run, "n long, m long, bits long").agg(*[F.sum(c).alias(c) for c in ("n", "m", "bits")])


def variants(g: Graph, p: PackParams, n_shards: int | None = None) -> DataFrame:
    """variant, n, m, bits: copy lists (B3), deletions (B3a), blocks without intervals (B4), intervals without references (B5), full record."""

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        def total(q: PackParams) -> int:
            return int(kernel.Encoded(lists, q).bits.sum())

        rows = {"blocks": total(p.but(l_min=None)), "intervals": total(p.but(w=0)), "full": total(p)}
        for name, deletions in (("copylist", False), ("deletions", True)):
            c = explicit_costs(lists, p, deletions)
            r, _ = kernel.choose(c, p.r_max)
            rows[name] = int(c[r, np.arange(lists.n)].sum())
        return pa.table({"variant": list(rows), "n": [lists.n] * len(rows), "m": [len(lists.succ)] * len(rows), "bits": list(rows.values())})

    return shards.by_shard(g, shards.cuts(g, p, n_shards), run, "variant string, n long, m long, bits long").groupBy("variant").agg(*[F.sum(c).alias(c) for c in ("n", "m", "bits")])


def parquet_bits(df: DataFrame, path: str, codec: str = "zstd") -> int:
    """Bits of df as Parquet files of this codec, written under path (a folder that Spark's file system can list)."""
    df.write.option("compression", codec).parquet(path)
    spark = df.sparkSession
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    at = jvm.org.apache.hadoop.fs.Path(path)
    return 8 * at.getFileSystem(conf).getContentSummary(at).getLength()
