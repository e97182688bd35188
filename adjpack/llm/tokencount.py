"""Token counts by a map-side two-tier lookup.

A byte-level BPE splits a text into pre-tokens first and merges within each, so a text has as many tokens as its
pre-tokens together. Texts are cut at single spaces, which are borders of pre-tokens (RISKY finds the runs of white space
where they aren't; such texts go to the tokenizer whole). First tier: a compact table of the pieces that were frequent in a bounded
sample, sent to all workers. Second tier: a worker encodes pieces that it misses, in batches, and keeps their counts in a bounded cache.
No piece is ever shuffled, and neither tier changes a count.

Special strings inside texts are handled as the library does by default: each is one token.
Edge cases: null and empty texts have 0 bytes and 0 tokens; repeated rows count alike; very long texts are counted whole.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

#: Bounds of the first tier's sample and table, and of the second tier's cache.
SAMPLE_ROWS, SAMPLE_CHARS, FREQUENT, CACHE = 2_000, 20_000, 50_000, 500_000
#: A space with white space before it and white space or the end after it: there the cut may fall inside a pre-token.
RISKY = re.compile(r"(?<=\s) (?=\s|\Z)")
#: Added to the count of a piece that has white space at an end, or is empty; a text with such pieces is searched for RISKY.
_EDGE = 1 << 40
VOCABULARY, LIMIT = "byte_bpe_50k.json", 1024


def vocabulary_path(name: str = VOCABULARY) -> str:
    from adjpack import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Counter:
    """Counts tokens with a table of frequent pieces and a cache; the tokenizer is loaded where it is used."""

    def __init__(self, path: str, frequent: dict[str, int] | None = None):
        self.path, self.frequent, self.cache, self.tok = path, frequent or {}, {}, None

    def __getstate__(self):
        return {"path": self.path, "frequent": self.frequent, "cache": {}, "tok": None}

    def tokenizer(self):
        if self.tok is None:
            from tokenizers import Tokenizer

            self.tok = Tokenizer.from_file(self.path)
            self.tok.no_truncation()
            self.tok.no_padding()
            self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        return self.tok

    def encode(self, texts: list[str]) -> list[int]:
        return [len(e.ids) for e in self.tokenizer().encode_batch_fast(texts, add_special_tokens=False)] if texts else []

    def counts(self, texts: list[str | None]) -> np.ndarray:
        self.tokenizer()
        if len(self.cache) > CACHE:
            self.cache.clear()
        if not self.cache:
            self.cache.update(self.frequent)
        out, cache = np.zeros(len(texts), np.int64), self.cache
        whole, cut, missing = [], [], {}
        for i, t in enumerate(texts):
            if not t:
                continue
            if any(s in t for s in self.special):
                whole.append(i)
                continue
            words = t.split(" ")
            words[0] = " " + words[0] if words[0] else " "  # marks the piece that no space precedes
            cut.append((i, words))
            missing.update(dict.fromkeys(w for w in words if w not in cache))
        cache[" "] = 0
        missing.pop(" ", None)
        keys = list(missing)
        for k, n in zip(keys, self.encode([k[1:] if k[:1] == " " else " " + k for k in keys])):
            cache[k] = n + _EDGE * (not k or k[0] != " " and k[0].isspace() or k[-1].isspace() or k[:1] == " " and k[1].isspace())
        for i, words in cut:
            n = sum(map(cache.__getitem__, words))
            if n >= _EDGE:
                n %= _EDGE
                if RISKY.search(texts[i]):
                    whole.append(i)
            out[i] = n
        for i, n in zip(whole, self.encode([texts[i] for i in whole])):
            out[i] = n
        return out


def frequent_pieces(docs: DataFrame, path: str, text: str = "text") -> dict[str, int]:
    """Counts of the FREQUENT pieces that occur most in SAMPLE_ROWS rows; it only saves time."""
    seen: dict[str, int] = {}
    for r in C.columns_only(docs, text).select(F.substring(text, 1, SAMPLE_CHARS).alias("t")).limit(SAMPLE_ROWS).collect():
        for w in (r["t"] or "").split(" ")[1:-1]:
            if w and not w[0].isspace() and not w[-1].isspace():
                seen[w] = seen.get(w, 0) + 1
    keys = sorted(seen, key=lambda w: (-seen[w], w))[:FREQUENT]
    return dict(zip(keys, Counter(path).encode([" " + k for k in keys])))


def count_tokens(docs: DataFrame, path: str | None = None, text: str = "text") -> DataFrame:
    """docs' columns plus n_tokens, one row for each; no shuffle. path: the vocabulary file, there on all workers."""
    from pyspark.sql.types import LongType, StructField, StructType

    path = path or vocabulary_path()
    docs = C.without(docs, "n_tokens")
    shared = docs.sparkSession.sparkContext.broadcast(Counter(path, frequent_pieces(docs, path, text)))
    names = [*docs.columns, "n_tokens"]

    def run(batches):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        for b in C.pieces(batches, text):
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(shared.value.counts(C.field(b, text).to_pylist()), pa.int64())], names=names)

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField("n_tokens", LongType())]))


def op9_token_counts(spark, sf_dir: str) -> DataFrame:
    docs = C.columns_only(C.table(spark, sf_dir, "documents"), "doc_id", "text")
    out = count_tokens(docs)
    return out.select("doc_id", F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_bytes"), "n_tokens", (F.col("n_tokens") > LIMIT).alias("over_limit"))
