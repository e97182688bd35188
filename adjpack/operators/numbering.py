"""Numbering of keys: dense ids in the order of a key, without a window over all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import cut


def by(keys: DataFrame, *order: Column | str, id_col: str = "node") -> DataFrame:
    """keys plus id_col: 0-based dense ranks in the order of `order`, which must be total. Rows are dealt over range partitions and
    sorted there; a partition's ids start at the number of rows in the partitions before it (one small row per partition)."""
    parts = max(1, int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    cols = [F.col(o) if isinstance(o, str) else o for o in order]
    tmp = keys.select("*", *[c.alias(f"__o{i}") for i, c in enumerate(cols)])
    names = [f"__o{i}" for i in range(len(cols))]
    sorted_ = tmp.repartitionByRange(parts, *names).sortWithinPartitions(*names).drop(*names)
    local = cut(sorted_.withColumn("__part", F.spark_partition_id()).withColumn("__row", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)), "numbering")
    sizes = local.groupBy("__part").agg(F.count("*").alias("size"))
    before = F.coalesce(F.sum("size").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before")
    starts = F.broadcast(sizes.select("__part", before))  # as many rows as partitions
    return local.join(starts, "__part").select((F.col("__before") + F.col("__row")).alias(id_col), *keys.columns)


def lexicographic(keys: DataFrame) -> DataFrame:
    """node, key for the distinct keys, in binary order."""
    return by(keys.select("key").where("key is not null").distinct(), "key")


def host_reversed(key: Column) -> Column:
    """The key with its host's labels in reverse, so that a domain's hosts stand together."""
    h = F.substring_index(key, "/", 1)
    return F.concat(F.array_join(F.reverse(F.split(h, r"\.")), "."), F.substring(key, F.length(h) + 1, 1_000_000))


def path_first(key: Column) -> Column:
    """The key's path, then its host, so that the same path of several hosts stands together."""
    return F.concat(F.substring(key, F.length(F.substring_index(key, "/", 1)) + 1, 1_000_000), F.lit(" "), F.substring_index(key, "/", 1))


def random_order(key: Column) -> Column:
    return F.md5(key)


def lookup_key(nodes: DataFrame, keys: DataFrame) -> DataFrame:
    """node for each of keys that has one."""
    return keys.join(nodes, "key")


def lookup_node(nodes: DataFrame, ids: DataFrame) -> DataFrame:
    return ids.join(nodes, "node")


def front_coded_bits(nodes: DataFrame, block: int = 64) -> DataFrame:
    """node, shared (leading characters in common with the key before it in its block of nodes), bits (8 for the shared length, 8 for
    that of the rest, 8 for each byte of the rest)."""
    w = Window.partitionBy(F.floor(F.col("node") / block)).orderBy("node")
    prev = F.coalesce(F.lag("key").over(w), F.lit(""))
    both = nodes.select("node", "key", prev.alias("prev"))
    n = F.least(F.length("key"), F.length("prev"), F.lit(255))
    # the first position where the keys differ: built-in functions only
    differ = F.expr("array_position(transform(sequence(1, least(length(key), length(prev), 255) + 1), i -> substring(key, i, 1) <> substring(prev, i, 1) OR i > least(length(key), length(prev), 255)), true)")
    shared = F.when(n == 0, 0).otherwise(differ - 1)
    return both.select("node", shared.cast("long").alias("shared"), F.octet_length("key").alias("size"), "key").select(
        "node", "shared", (16 + 8 * F.octet_length(F.expr("substring(key, cast(shared as int) + 1)"))).cast("long").alias("bits")
    )


class KeyMap:
    """Keys and nodes, stored to be asked both ways: rows sorted by node, and, unless the numbering is that of the keys' order, once more by key. A
    single key or node is looked for by a filter that prunes files and row groups by their least and greatest values; many by a join."""

    def __init__(self, by_node: DataFrame, by_key: DataFrame):
        self.by_node, self.by_key = by_node, by_key

    @classmethod
    def write(cls, nodes: DataFrame, path: str, key_order: bool = False) -> KeyMap:
        for c in ("node",) if key_order else ("node", "key"):
            nodes.select("node", "key").repartitionByRange(c).sortWithinPartitions(c).write.parquet(f"{path}/by_{c}")
        return cls.read(nodes.sparkSession, path, key_order)

    @classmethod
    def read(cls, spark, path: str, key_order: bool = False) -> KeyMap:
        rows = lambda c: spark.read.schema("node long, key string").parquet(f"{path}/by_{c}")
        return cls(rows("node"), rows("node" if key_order else "key"))

    def node_of(self, key: str) -> DataFrame:
        return self.by_key.where(F.col("key") == key)

    def key_of(self, node: int) -> DataFrame:
        return self.by_node.where(F.col("node") == node)

    def nodes_of(self, keys: DataFrame) -> DataFrame:
        return lookup_key(self.by_key, keys)

    def keys_of(self, ids: DataFrame) -> DataFrame:
        return lookup_node(self.by_node, ids)
