"""Edge lists and adjacency lists as text, CSV, JSON, ORC or Parquet."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..params import ADJ, ARCS


def write_edges(arcs: DataFrame, path: str, kind: str = "csv") -> None:
    getattr(arcs.select("src", "dst").write.mode("overwrite"), kind)(path)


def read_edges(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    return spark.read.schema(ARCS).format(kind).load(path)


def write_adjacency(adj: DataFrame, path: str) -> None:
    """A line for each node: node, out-degree, successors, with spaces between."""
    line = F.concat_ws(" ", F.col("node").cast("string"), F.col("d").cast("string"), F.when(F.size("succ") > 0, F.array_join(F.transform("succ", lambda v: v.cast("string")), " ")))
    adj.select(line.alias("value")).write.mode("overwrite").text(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    n = F.transform(F.split("value", " "), lambda v: v.cast("long"))
    return spark.read.text(path).select(n.alias("n")).select(F.element_at("n", 1).alias("node"), F.element_at("n", 2).alias("d"), F.slice("n", 3, F.greatest(F.size("n") - 2, F.lit(0))).alias("succ")).to(_schema(ADJ))


def _schema(ddl: str):
    from pyspark.sql.types import StructType

    return StructType.fromDDL(ddl) if hasattr(StructType, "fromDDL") else ddl
