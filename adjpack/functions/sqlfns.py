"""SQL functions: scalar ones in SQL itself, table functions over packed rows, and an aggregate that packs a list."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..params import PackParams
from . import codes
from .ints import fold_sql


def register(spark: SparkSession) -> None:
    """adj_fold, adj_unfold, adj_lg and adj_len_<code> as SQL-defined functions, which Catalyst inlines."""
    make = lambda name, body: spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(n BIGINT) RETURNS BIGINT RETURN {body}")
    make("adj_fold", fold_sql("n"))
    make("adj_unfold", "CASE WHEN n % 2 = 0 THEN shiftright(n, 1) ELSE -shiftright(n + 1, 1) END")
    make("adj_lg", codes.lg_sql("n"))
    for c in codes.ALL:
        make(f"adj_len_{c}", codes.length_sql("n", c))


@udtf(returnType="pos: int, value: bigint")
class DecodeNumbers:
    """Numbers of one code from bytes: decode_numbers(payload, n_bits, count, code)."""

    def eval(self, payload: bytes, n_bits: int, count: int, code: str):
        read = codes.BitReader(payload, n_bits).reader(code)
        for i in range(count):
            yield i, read()


def register_udtf(spark: SparkSession) -> None:
    spark.udtf.register("decode_numbers", DecodeNumbers)


def pack_list(rows: DataFrame, code: str) -> DataFrame:
    """rows: key, pos, value. key, n, n_bits, payload: each key's numbers in order, in one code; a grouped Arrow aggregate."""
    import pyarrow as pa

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("pos")
        word, bits = codes.words(t["value"].to_numpy(), code)
        return pa.table({"key": [t["key"][0].as_py()], "n": pa.array([t.num_rows], pa.int32()), "n_bits": pa.array([int(bits.sum())], pa.int32()), "payload": [codes.write(word, bits)]})

    return rows.select("key", "pos", "value").groupBy("key").applyInArrow(run, "key long, n int, n_bits int, payload binary")


def unpack_lists(spark: SparkSession, packed: DataFrame, code: str) -> DataFrame:
    """key, pos, value from pack_list's rows, by a lateral call of the table function."""
    register_udtf(spark)
    packed.createOrReplaceTempView("adjpack_packed_lists")
    return spark.sql(f"SELECT p.key, d.pos, d.value FROM adjpack_packed_lists p, LATERAL decode_numbers(p.payload, p.n_bits, p.n, '{code}') d")
