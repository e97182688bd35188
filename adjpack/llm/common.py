"""Shared helpers: table access, samples of labelled rows, and vectorised words of Arrow text columns. cut(), new_folder(), clean() and ship() are those
of the library's tables module."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import clean, cut, new_folder, ship  # noqa: F401

PIECE_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def crc_mod(col, m: int):
    return F.crc32(F.col(col).cast("string")) % m


def columns_only(df: DataFrame, *cols: str) -> DataFrame:
    """df with just cols, by exact name: extra columns, also such that clash in upper and lower case, go first."""
    keep = [c for c in df.columns if c in cols]
    low = [c.lower() for c in df.columns]
    if all(low.count(c.lower()) == 1 for c in keep):
        return df.select(*cols)
    renamed = df.toDF(*[c if c in cols else f"__extra_{i}" for i, c in enumerate(df.columns)])
    return renamed.select(*cols)


def unclashed(df: DataFrame) -> DataFrame:
    """df with distinct names, also without regard to case: of clashing columns the first that is all lower-case (or else the first) keeps
    its name, the others get __2, __3 and so on."""
    low = [c.lower() for c in df.columns]
    if len(set(low)) == len(low):
        return df
    head = {v: next((i for i, c in enumerate(df.columns) if c == v), low.index(v)) for v in low}
    names, seen = [], {}
    for i, c in enumerate(df.columns):
        if head[low[i]] == i:
            names.append(c)
        else:
            seen[low[i]] = seen.get(low[i], 1) + 1
            names.append(f"{c}__{seen[low[i]]}")
    return df.toDF(*names)


def without(df: DataFrame, *cols: str) -> DataFrame:
    """unclashed df without the columns of these names in any case: operators that add columns start from it."""
    df, low = unclashed(df), {c.lower() for c in cols}
    return df.drop(*[c for c in df.columns if c.lower() in low])


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int, train) -> DataFrame:
    """Rows of docs (doc_id, text) with `label` (0 or 1) for at most per_class labelled ids of each class, those of least
    hash; train is a condition on doc_id. The ids, 2 * per_class at most, are broadcast, so docs isn't shuffled."""
    ids = labels.where(train & F.col(label).isin(0, 1)).select("doc_id", F.col(label).cast("int").alias("label")).distinct()
    one = lambda v: ids.where(F.col("label") == v).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
    chosen = one(0).unionAll(one(1))
    return columns_only(docs, "doc_id", "text").join(F.broadcast(chosen), "doc_id")


def labelled_rows(docs: DataFrame, labels: DataFrame, label: str, train) -> DataFrame:
    """Rows of docs (doc_id, text) with `label` (0 or 1) for all labelled ids that meet train, a condition on doc_id. Texts are
    shuffled for the join, but most of those without such a label are left out before."""
    ids = labels.where(train & F.col(label).isin(0, 1)).select("doc_id", F.col(label).cast("int").alias("label")).distinct()
    return narrowed(columns_only(docs, "doc_id", "text"), "doc_id", ids).join(ids, "doc_id")


def narrowed(df: DataFrame, col: str, ids: DataFrame, bits: int = 23) -> DataFrame:
    """df without most rows whose col isn't among ids' (first column), before a join on it: a bitmap of 2^bits hashed slots is summed
    from ids and broadcast as 2^bits / 64 rows at most, whatever the number of ids. No row with such an id goes."""
    slot = lambda c: F.pmod(F.xxhash64(F.col(c).cast("long")), F.lit(1 << bits))
    bit = lambda s: F.expr(f"shiftleft(1L, cast({s} % 64 as int))")
    words = ids.select(slot(ids.columns[0]).alias("__s")).groupBy(F.expr("__s div 64").alias("__w")).agg(F.bit_or(bit("__s")).alias("__b"))
    keep = df.withColumn("__s", slot(col)).withColumn("__w", F.expr("__s div 64")).join(F.broadcast(words), "__w").where(F.col("__b").bitwiseAND(bit("__s")) != 0)
    return keep.select(*df.columns)


# ---------------------------------------------------------------- byte tables

def byte_table(word_bytes: set[int], lower: bool = True) -> np.ndarray:
    """256 entries: A-Z lower-cased if asked, bytes outside word_bytes become a space."""
    t = np.full(256, 32, np.uint8)
    for b in range(256):
        c = b + 32 if lower and 65 <= b <= 90 else b
        if c in word_bytes:
            t[b] = c
    return t


SPACE_BYTES = {9, 10, 11, 12, 13, 32}
BY_SPACE = byte_table(set(range(256)) - SPACE_BYTES)
BY_ALNUM = byte_table({*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)})
BY_LETTER = byte_table({*range(0x61, 0x7B), *range(0x80, 0x100)})


def as_strings(col: pa.Array) -> pa.Array:
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if pa.types.is_large_string(col.type):
        col = col.cast(pa.string())
    return pc.fill_null(col, "")


def raw(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all values in a row, and the n + 1 offsets into them."""
    col = as_strings(col)
    bufs = col.buffers()
    offs = np.frombuffer(bufs[1], np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64) if len(col) else np.zeros(1, np.int64)
    data = np.frombuffer(bufs[2], np.uint8)[offs[0] : offs[-1]] if bufs[2] is not None else np.zeros(0, np.uint8)
    return data, offs - offs[0]


def raw_binary(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """raw() of a binary column."""
    if pa.types.is_large_binary(col.type):
        col = col.cast(pa.binary())
    bufs = col.buffers()
    offs = np.frombuffer(bufs[1], np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    return np.frombuffer(bufs[2], np.uint8)[offs[0] : offs[-1]], offs - offs[0]


class Words:
    """The words of a text column: uniq (distinct words), codes (index into uniq for each word), offs (n + 1 word
    offsets of the rows), and starts and ends (byte offsets in data for each word)."""

    def __init__(self, col: pa.Array, by: np.ndarray):
        data, offs = raw(col)
        self.data, self.row_bytes = data, offs
        mapped = by[data]
        inside = mapped != 32
        first = inside.copy()
        if len(data):
            first[1:] &= ~inside[:-1]
            edge = np.zeros(len(data) + 1, bool)
            edge[offs] = True
            first |= inside & edge[:-1]
            last = inside.copy()
            last[:-1] &= ~inside[1:]
            last |= inside & edge[1:]
            self.starts, self.ends = np.flatnonzero(first), np.flatnonzero(last) + 1
        else:
            self.starts = self.ends = np.zeros(0, np.int64)
        at = np.zeros(len(self.starts) + 1, np.int32)
        np.cumsum(self.ends - self.starts, out=at[1:])
        flat = pa.StringArray.from_buffers(len(self.starts), pa.py_buffer(at), pa.py_buffer(np.ascontiguousarray(mapped[inside])))
        d = flat.dictionary_encode() if len(flat) else None
        self.uniq = d.dictionary if d is not None else pa.array([], pa.string())
        self.codes = np.asarray(d.indices) if d is not None else np.zeros(0, np.int32)
        self.offs = np.searchsorted(self.starts, offs)

    def __len__(self) -> int:
        return len(self.offs) - 1


def pieces(batches: Iterator[pa.RecordBatch], text: str, limit: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """The same rows in batches whose texts take about limit bytes at most; a longer text comes alone."""
    for b in batches:
        if not b.num_rows:
            continue
        _, offs = raw(b.column(b.schema.get_field_index(text)))
        at = 0
        while at < b.num_rows:
            to = max(at + 1, int(np.searchsorted(offs, offs[at] + limit, "right")) - 1)
            yield b.slice(at, to - at)
            at = to


def field(b: pa.RecordBatch, name: str) -> pa.Array:
    return b.column(b.schema.get_field_index(name))


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (the public finaliser of splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def hash_words(uniq: pa.Array, seed: int = 0) -> np.ndarray:
    import xxhash

    h = xxhash.xxh3_64_intdigest
    return np.fromiter((h(w, seed) for w in uniq.to_pylist()), np.uint64, len(uniq))


def batch(schema: pa.Schema, **cols) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, schema.field(n).type) for n, c in ((n, cols[n]) for n in schema.names)], schema=schema)
