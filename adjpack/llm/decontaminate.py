"""Benchmark decontamination with one Aho-Corasick automaton.

Words are runs of digits, letters and bytes from 0x80 on, after A-Z are lower-cased. Each item gives its windows: WINDOW
consecutive words, or the whole item if it has fewer, but not none. The automaton runs over words (numbers of the
benchmark's vocabulary; other words are 0) and finds every window of every item in one pass over a text. Words keep
their byte offsets in the original, so hits map back to spans of it.

Items are dealt by hash into blocks of about MAX_WORDS words, as many as a count of all words asks for. A block has one automaton; it is collected,
broadcast, used in one pass and dropped before the next, so driver and workers hold one block at a time, whatever the benchmark's
size. A benchmark of one block, the usual case, means one automaton and one pass without a shuffle; with more, what the passes so far have found stays
with each document in written tables.

Edge cases: null and empty texts have no words and no hits; an empty benchmark hits nothing; items with equal windows all count;
null items have no windows; repeated rows are judged alike; very long texts are scanned whole.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

WINDOW, MAX_WORDS = 10, 500_000
#: The words of a text as a pattern over characters.
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


class Windows:
    """Windows of some items: an automaton over word numbers, built where it is used."""

    def __init__(self, items: list[tuple[str, list[bytes]]]):
        self.items, self.built = items, None

    def __getstate__(self):
        return {"items": self.items, "built": None}

    def build(self):
        if self.built is None:
            import ahocorasick

            vocab: dict[bytes, int] = {}
            at: dict[tuple[int, ...], list[int]] = {}
            for k, (_, words) in enumerate(self.items):
                ids = [vocab.setdefault(w, len(vocab) + 1) for w in words]
                n = min(WINDOW, len(ids))
                for i in range(len(ids) - n + 1):
                    own = at.setdefault(tuple(ids[i : i + n]), [])
                    if not own or own[-1] != k:
                        own.append(k)
            auto = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
            for w, own in at.items():
                auto.add_word(w, (len(w), own))
            auto.make_automaton()
            self.built = (vocab, auto, min(map(len, at), default=0))
        return self.built


def item_words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(C.BY_ALNUM.tobytes()).split()


def blocks_of(benchmark: DataFrame) -> tuple[DataFrame, int]:
    """name, text, block of all items with words, written out, and the number of blocks."""
    words = F.regexp_count("text", F.lit(WORD))
    items = C.columns_only(benchmark, "item_id", "text").select(F.col("item_id").cast("string").alias("name"), "text", words.alias("n")).where("n > 0")
    items = C.cut(items, "items")
    n = max(1, -(-(items.agg(F.sum("n")).first()[0] or 0) // MAX_WORDS))
    return items.select("name", "text", F.pmod(F.xxhash64("name", "text"), F.lit(n)).alias("block")), n


def find(texts: pa.Array, block: Windows):
    """For each text: number of words, which words are hit (as positions), names of the items found, and spans: (item, start, end) in
    bytes of the original."""
    w = C.Words(texts, C.BY_ALNUM)
    n = len(w)
    hit: list[set[int]] = [set() for _ in range(n)]
    names: list[set[str]] = [set() for _ in range(n)]
    spans: list[list[tuple[str, int, int]]] = [[] for _ in range(n)]
    vocab, auto, least = block.build()
    if least:
        uniq = w.uniq.cast(pa.binary()).to_pylist()
        ids = np.fromiter((vocab.get(x, 0) for x in uniq), np.int64, len(uniq))[w.codes]
        known = np.r_[0, np.cumsum(ids > 0)]
        lo, hi = w.offs[:-1], w.offs[1:]
        for i in np.flatnonzero(known[hi] - known[lo] >= least):
            for end, (size, own) in auto.iter(tuple(ids[lo[i] : hi[i]].tolist())):
                hit[i].update(range(end - size + 1, end + 1))
                a, z = w.starts[lo[i] + end - size + 1] - w.row_bytes[i], w.ends[lo[i] + end] - w.row_bytes[i]
                for k in own:
                    names[i].add(block.items[k][0])
                    spans[i].append((block.items[k][0], int(a), int(z)))
    return np.diff(w.offs), hit, names, spans


def runs(places: set[int]) -> list[int]:
    """First and last positions of runs of consecutive positions, one after the other."""
    out: list[int] = []
    for p in sorted(places):
        if out and out[-1] == p - 1:
            out[-1] = p
        else:
            out += [p, p]
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, text: str = "text", with_spans: bool = False) -> DataFrame:
    """docs' columns plus n_words, n_hit, items (names, sorted as strings) and, if asked, spans."""
    from pyspark.sql.types import ArrayType, LongType, StringType, StructField, StructType

    items, n_blocks = blocks_of(benchmark)
    docs = C.without(docs, "n_words", "n_hit", "items", "spans", "__hit")
    columns = docs.columns
    span = StructType([StructField("item", StringType()), StructField("start", LongType()), StructField("end", LongType())])
    span_type = pa.list_(pa.struct([("item", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
    new = [StructField("n_words", LongType()), StructField("n_hit", LongType()), StructField("items", ArrayType(StringType())), StructField("__hit", ArrayType(LongType()))]
    new += [StructField("spans", ArrayType(span))] * with_spans
    schema = StructType([*docs.schema.fields, *new])
    names = [f.name for f in schema.fields]
    for k in range(n_blocks):
        rows = [(r["name"], r["text"]) for r in items.where(F.col("block") == k).orderBy("name", "text").collect()]  # about MAX_WORDS words
        block = Windows([(name, item_words(t)) for name, t in rows])
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches, shared=shared, first=k == 0):
            for b in C.pieces(batches, text):
                n, hit, found, spans = find(C.field(b, text), shared.value)
                if not first:  # add what the blocks before have found
                    for i, (h, f) in enumerate(zip(C.field(b, "__hit").to_pylist(), C.field(b, "items").to_pylist())):
                        found[i].update(f)
                        for a, z in zip(h[::2], h[1::2]):
                            hit[i].update(range(a, z + 1))
                cols = [pa.array(n, pa.int64()), pa.array(map(len, hit), pa.int64()), pa.array([sorted(x) for x in found], pa.list_(pa.string())), pa.array([runs(x) for x in hit], pa.list_(pa.int64()))]
                if with_spans:
                    mine = [[{"item": k, "start": a, "end": z} for k, a, z in x] for x in spans]
                    before = C.field(b, "spans").to_pylist() if not first else [[]] * len(mine)
                    cols.append(pa.array([x + y for x, y in zip(before, mine)], span_type))
                yield pa.RecordBatch.from_arrays([*(C.field(b, c) for c in columns), *cols], names=names)

        docs = docs.mapInArrow(run, schema)
        if k < n_blocks - 1:
            docs = C.cut(docs, "hits")
            shared.unpersist()
    return docs.drop("__hit")


def op5_decontaminate(spark, sf_dir: str) -> DataFrame:
    docs, bench = C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "benchmark")
    out = contamination(C.columns_only(docs, "doc_id", "text"), bench)
    return out.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def oracle() -> str:
    words = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
    return f"""WITH d AS (SELECT doc_id, {words} AS w FROM documents), b AS (SELECT item_id, {words} AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least({WINDOW}, len(w)) AS n, array_to_string(w[i : i + least({WINDOW}, len(w)) - 1], ' ') AS g FROM (SELECT item_id, w, unnest(range(1, len(w) - least({WINDOW}, len(w)) + 2)) AS i FROM b WHERE len(w) > 0)),
ns AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS g FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, ns WHERE len(w) >= n)),
h AS (SELECT doc_id, dw.i, dw.n, item_id FROM dw JOIN bw ON bw.n = dw.n AND bw.g = dw.g),
c AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(i, i + n)) AS p FROM h) GROUP BY doc_id),
x AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS l FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(l, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c ON c.doc_id = d.doc_id LEFT JOIN x ON x.doc_id = d.doc_id"""
