"""A corpus pipeline in five stages: language ID, exact dedup, near dedup, benchmark decontamination, source mixing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each result as Parquet in the shared folder and gives
it to the next. All but the last return the columns of documents. Edge cases are those of the stages' operators: null and empty texts
go in the first stage (they have no letters) unless no language could be learnt; rows that repeat doc_id and text leave one row after exact dedup.

SQL can't express the first stage (suffix automata), so the run has no SQL; tests hold it against a brute-force version.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from adjpack.llm import common, decontaminate, exactdup, language, mixing, neardup


COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def own(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """The columns of documents; extra ones, whatever their names, go."""
    return common.columns_only(docs, *COLUMNS)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents without letters, and those that even the best language's automaton explains hardly better than unknown symbols (see
    language.accepts). Learns from labelled rows with crc32(doc_id) mod 4 <> 2; where there are none, nothing is rejected."""
    docs = own(common.ship(spark), docs)
    model = language.fit(docs.where(common.crc_mod("doc_id", 4) != 2))
    return language.accepts(docs, model).select(*docs.columns)


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the largest doc_id stays; of rows that repeat it, one."""
    docs = own(common.ship(spark), docs)
    slim = docs.select("doc_id", "text")
    odd = common.crc_mod("doc_id", 2)
    rows = common.cut(exactdup.dedup(slim.where(odd == 1), slim.where(odd == 0)).where("kept").select("doc_id", "text_sha256"), "kept")
    left = docs.join(rows.select("doc_id").distinct(), "doc_id", "left_semi")
    if not rows.groupBy("doc_id", "text_sha256").count().where("count > 1").isEmpty():
        left = left.dropDuplicates(["doc_id", "text"])
    return left.select(*docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: that of least doc_id. Five words, similarity 0.8."""
    docs = own(common.ship(spark), docs)
    kept = neardup.clusters(docs.select("doc_id", "text")).where("doc_id = component_id").select("doc_id")
    return docs.join(kept.distinct(), "doc_id", "left_semi").select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a window of a benchmark item."""
    docs = own(common.ship(spark), docs)
    found = decontaminate.contamination(docs, common.table(spark, sf_dir, "benchmark"))
    return found.where("n_hit = 0").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixed stream: one row for each emitted copy (see adjpack.llm.mixing)."""
    return mixing.mix(own(common.ship(spark), docs))


STAGES = [("language_id", language_id), ("exact_dedup", exact_dedup), ("near_dedup", near_dedup), ("decontamination", decontamination), ("mixing", mix_sources)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.cut(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
