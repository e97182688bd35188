"""Exact deduplication of a new batch against an immutable snapshot, screened by static binary-fuse filters.

A snapshot is a table of distinct digests (SHA-256 of the UTF-8 text), dealt into buckets, with one binary-fuse filter (three hashes,
8-bit fingerprints, about 9 bits a digest) for each bucket; both are written once and read again for each batch (Snapshot). Texts of the new batch are grouped by digest first, so that a hot text is one row from
there on. The distinct digests meet their bucket's filter; what it rejects is new, and what it passes is joined to the
snapshot's digests exactly, and the texts themselves are compared byte by byte before they count as equal.
Both sides' groups then give each row its group. Of equal texts the row with the largest doc_id stays.

Edge cases: null counts as empty text; an empty batch or snapshot is fine; repeated rows (same doc_id and text) all count in
group_size and all carry kept = true if theirs is the largest doc_id; very long texts are hashed whole; nothing but doc_id and text is read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

BUCKET_KEYS = 200_000


class FuseFilter:
    """Binary-fuse filter over 64-bit keys: 3 hashes, 8-bit fingerprints; false positives 1 in 256, no false negatives."""

    def __init__(self, seed: int, segment: int, count: int, prints: np.ndarray):
        self.seed, self.segment, self.count, self.prints = seed, segment, count, prints

    @staticmethod
    def places(keys: np.ndarray, seed: int, segment: int, count: int) -> tuple[np.ndarray, np.ndarray]:
        """Three slots of each key, in neighbouring segments, and its fingerprint."""
        h = C.mix64(keys.astype(np.uint64) + np.uint64(seed * 0x9E3779B97F4A7C15 % (1 << 64)))
        mask = np.uint64(segment - 1)
        a = ((h >> np.uint64(32)) * np.uint64(count * segment)) >> np.uint64(32)
        b = (a + np.uint64(segment)) ^ ((h >> np.uint64(18)) & mask)
        c = (a + np.uint64(2 * segment)) ^ (h & mask)
        return np.stack([a, b, c], 1).astype(np.int64), (C.mix64(h) & np.uint64(255)).astype(np.uint8)

    @classmethod
    def build(cls, keys: np.ndarray) -> FuseFilter:
        keys = np.unique(keys.astype(np.uint64))
        n = len(keys)
        segment = 4 if n < 2 else min(1 << 18, 1 << int(math.floor(math.log(n) / math.log(3.33) + 2.25)))
        factor = 1.125 if n < 2 else max(1.125, 0.875 + 0.25 * math.log(1e6) / math.log(n))
        count = max(1, -(-int(n * factor) // segment) - 2 + 1)
        for seed in range(1, 1000):
            slots, prints = cls.places(keys, seed, segment, count)
            size = (count + 2) * segment
            # peel in rounds: a slot with one key left fixes that key; all such slots of a round at once
            degree = np.bincount(slots.ravel(), minlength=size)
            who = np.zeros(size, np.int64)
            for j in range(3):
                np.bitwise_xor.at(who, slots[:, j], np.arange(n))
            rounds, left = [], n
            single = np.flatnonzero(degree == 1)
            while len(single):
                key, first = np.unique(who[single], return_index=True)
                at = single[first]
                rounds.append((key, at))
                left -= len(key)
                gone = slots[key]
                np.subtract.at(degree, gone.ravel(), 1)
                for j in range(3):
                    np.bitwise_xor.at(who, gone[:, j], key)
                touched = np.unique(gone)
                single = touched[degree[touched] == 1]
            if not left:
                table = np.zeros(size, np.uint8)
                for key, at in reversed(rounds):
                    s = slots[key]
                    table[at] = prints[key] ^ table[s[:, 0]] ^ table[s[:, 1]] ^ table[s[:, 2]] ^ table[at]
                return cls(seed, segment, count, table)
            if seed % 20 == 0:
                count += max(1, count // 10)
        raise ValueError("no seed peels these keys")

    def has(self, keys: np.ndarray) -> np.ndarray:
        slots, prints = self.places(keys, self.seed, self.segment, self.count)
        return (self.prints[slots[:, 0]] ^ self.prints[slots[:, 1]] ^ self.prints[slots[:, 2]]) == prints


def digests(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, digest (32 bytes)."""
    return docs.select("doc_id", F.unhex(F.sha2(F.coalesce(F.col(text), F.lit("")), 256)).alias("digest"))


def groups(rows: DataFrame) -> DataFrame:
    """One row for each digest: keep_id, n. Summed in the tasks before the shuffle."""
    return rows.groupBy("digest").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("n"))


_FILTERS = "bucket int, seed int, segment int, count int, prints binary"


def build_filters(snapshot: DataFrame) -> DataFrame:
    """snapshot: digest, key, bucket, ... A row for each bucket with its filter."""
    schema = pa.schema([("bucket", pa.int32()), ("seed", pa.int32()), ("segment", pa.int32()), ("count", pa.int32()), ("prints", pa.binary())])

    def build(t: pa.Table) -> pa.Table:
        f = FuseFilter.build(t["key"].to_numpy().view(np.uint64))
        return pa.table({"bucket": [t["bucket"][0].as_py()], "seed": [f.seed], "segment": [f.segment], "count": [f.count], "prints": [f.prints.tobytes()]}, schema)

    return snapshot.select("bucket", "key").groupBy("bucket").applyInArrow(build, _FILTERS)


def bucketed(df: DataFrame, buckets: int) -> DataFrame:
    return df.withColumn("key", F.xxhash64("digest")).withColumn("bucket", F.pmod(F.xxhash64("digest", F.lit(1)), F.lit(buckets)).cast("int"))


class Snapshot:
    """An immutable snapshot as it is kept: digests (digest, keep_id, n, key, bucket) and filters, a row for each bucket. The buckets depend
    on the snapshot alone, so a snapshot that was written once screens any number of batches."""

    def __init__(self, digests: DataFrame, filters: DataFrame, buckets: int):
        self.digests, self.filters, self.buckets = digests, filters, buckets

    @classmethod
    def build(cls, spark, groups: DataFrame, path: str | None = None) -> Snapshot:
        """From groups() of the snapshot's digests; written to path (by default a new folder under the shared one)."""
        path = path or C.new_folder(spark, "snapshot")
        own = C.cut(groups, "groups")
        buckets = max(1, -(-own.count() // BUCKET_KEYS))
        bucketed(own, buckets).write.parquet(f"{path}/digests")
        build_filters(spark.read.parquet(f"{path}/digests")).write.parquet(f"{path}/filters")
        spark.range(1).select(F.lit(buckets).cast("int").alias("buckets")).write.parquet(f"{path}/meta")
        return cls.read(spark, path)

    @classmethod
    def read(cls, spark, path: str) -> Snapshot:
        return cls(spark.read.parquet(f"{path}/digests"), spark.read.parquet(f"{path}/filters"), spark.read.parquet(f"{path}/meta").first()["buckets"])

    def screen(self, incoming: DataFrame) -> DataFrame:
        """incoming: digest, keep_id, n of distinct digests, written out. Adds maybe: whether the bucket's filter passes it. A bucket's part of a
        large batch is dealt to as many tasks as it takes, each with a copy of the filter."""
        out = pa.schema([("digest", pa.binary()), ("keep_id", pa.int64()), ("n", pa.int64()), ("maybe", pa.bool_())])

        def run(new: pa.Table, own: pa.Table) -> pa.Table:
            new = new.select(["digest", "keep_id", "n", "key"])
            if own.num_rows and new.num_rows:
                r = own.to_pylist()[0]
                got = FuseFilter(r["seed"], r["segment"], r["count"], np.frombuffer(r["prints"], np.uint8)).has(new["key"].to_numpy().view(np.uint64))
            else:
                got = np.zeros(new.num_rows, bool)
            return new.drop_columns(["key"]).append_column("maybe", pa.array(got)).cast(out)

        parts = max(1, -(-incoming.count() // (BUCKET_KEYS * self.buckets)))
        new = bucketed(incoming, self.buckets).withColumn("part", F.pmod(F.xxhash64("digest", F.lit(2)), F.lit(parts)).cast("int"))
        filters = self.filters.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
        return new.groupBy("bucket", "part").cogroup(filters.groupBy("bucket", "part")).applyInArrow(run, "digest binary, keep_id long, n long, maybe boolean")


def confirm(pairs: DataFrame, new_docs: DataFrame, old_docs: DataFrame, text: str = "text") -> DataFrame:
    """pairs: digest, new_id, old_id. The digests for which the two documents' texts are equal byte by byte."""
    t = F.coalesce(F.col(text), F.lit(""))
    own = lambda docs, c: C.narrowed(docs.select(F.col("doc_id").alias(c), t.alias("t")), c, pairs.select(c)).withColumnRenamed("t", c[0])
    a = pairs.join(own(new_docs, "new_id"), "new_id")
    b = a.join(own(old_docs, "old_id"), "old_id")
    return b.where(F.col("n") == F.col("o")).select("digest").distinct()


def dedup(new_docs: DataFrame, old_docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256, for all rows of both; old_docs is the snapshot."""
    old_docs, new_docs = (C.columns_only(x, "doc_id", "text") for x in (old_docs, new_docs))
    both = C.cut(digests(old_docs).withColumn("old", F.lit(True)).unionByName(digests(new_docs).withColumn("old", F.lit(False))), "digests")
    snapshot = Snapshot.build(both.sparkSession, groups(both.where("old")))
    snap = snapshot.digests.select("digest", "keep_id", "n")
    new = C.cut(groups(both.where("not old")), "batch")
    seen = C.cut(snapshot.screen(new), "screened")
    pairs = seen.where("maybe").select("digest", F.col("keep_id").alias("new_id"), F.col("n").alias("new_n")).join(snap.select("digest", F.col("keep_id").alias("old_id")), "digest")
    pairs = C.cut(pairs, "positives")
    equal = confirm(pairs.select("digest", "new_id", "old_id"), new_docs, old_docs)
    merged = C.cut(pairs.join(equal, "digest").select("digest", "new_id", "new_n"), "equal")
    joined = snap.join(merged, "digest", "left").select(
        "digest", F.greatest("keep_id", "new_id").alias("keep_id"), (F.col("n") + F.coalesce("new_n", F.lit(0))).alias("group_size"), F.lit(True).alias("of_old"), F.col("new_n").isNotNull().alias("of_new")
    )
    alone = seen.select("digest", "keep_id", F.col("n").alias("group_size")).join(merged.select("digest"), "digest", "left_anti").select("*", F.lit(False).alias("of_old"), F.lit(True).alias("of_new"))
    sides = joined.unionByName(alone)
    rows = both.join(sides, "digest").where("(old and of_old) or (not old and of_new)")
    return rows.select("doc_id", "keep_id", "group_size", (F.col("doc_id") == F.col("keep_id")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def op7_exact_dedup(spark, sf_dir: str) -> DataFrame:
    """The snapshot: documents whose crc32 of the id is even; the new batch: the others."""
    docs = C.columns_only(C.table(spark, sf_dir, "documents"), "doc_id", "text")
    return dedup(docs.where(C.crc_mod("doc_id", 2) == 1), docs.where(C.crc_mod("doc_id", 2) == 0))


def oracle() -> str:
    return """SELECT doc_id, max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id, count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
 doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept, sha256(coalesce(text, '')) AS text_sha256 FROM documents"""
