"""Language identification by cross-parsing entropy.

For each language a suffix automaton is built over a bounded sample of labelled text. A text is parsed, left to
right, into the longest phrases that occur in that sample; a language whose automaton needs the fewest phrases per
symbol fits best (the number of phrases estimates the cross entropy).

The automaton's transitions, together with the restart after each phrase, are laid out as one dense table per
language, so that the parse is a table walk, done for thousands of text segments at a time with NumPy.
Segments are SEGMENT symbols long; a phrase doesn't cross a segment's end, for any language.

The sample has a piece, at a place chosen by hash, of up to SAMPLE_DOCS documents of each language; pieces share a language's symbols evenly. Every
language is learnt: with many of them each one's share of ALL_SYMBOLS is smaller. Frequent letters (of all languages, each weighted alike)
have symbols of their own, all others share the symbols 1 to SHARED by their code points, so texts of large scripts still differ.

accepts() says whether a text is in any learnt language at all: whether its phrases, less SLACK, are no more for each symbol than a limit halfway between
what labelled texts outside the sample need at most and 1, the rate of unknown symbols.

Edge cases: null texts and texts without a letter (in any plane of Unicode) get `und` and score 0; repeated rows and ties are judged alike (a tie goes
to the first language in binary order); an empty training table makes everything `und`, and accepts() everything; other columns are passed on
(of names that clash but for case, all but one get a suffix).
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

#: Bounds of the training sample: documents of a language, characters of each, symbols of a language, and of all languages together.
SAMPLE_DOCS, SAMPLE_CHARS, SAMPLE_SYMBOLS, ALL_SYMBOLS = 128, 4000, 48_000, 480_000
SEGMENT = 1024
UND = "und"
#: 0 is for what isn't a letter, 1 to SHARED for letters by their code points, the others for frequent letters.
SYMBOLS, SHARED = 64, 15
SLACK = 8
_SHIFT = 29


def training_sample(docs: DataFrame, text="text", lang="lang", doc_id="doc_id", salt: int = 17) -> DataFrame:
    """lang, bin, t: at most SAMPLE_DOCS documents of each language: in each of as many hash bins the one of least hash, a piece of each.
    Partial aggregation keeps a hot language from meeting in one task."""
    h = F.xxhash64(F.col(doc_id), F.lit(salt))
    start = F.pmod(F.xxhash64(F.col(doc_id), F.lit(salt + 1)), F.greatest(F.length(text) - SAMPLE_CHARS, F.lit(0)) + 1) + 1
    return (
        C.columns_only(docs, doc_id, text, lang).where(F.col(lang).isNotNull() & F.col(text).isNotNull())
        .select(F.col(lang).alias("lang"), F.pmod(h, F.lit(SAMPLE_DOCS)).alias("bin"), h.alias("h"), F.substring(text, start.cast("int"), F.lit(SAMPLE_CHARS)).alias("t"))
        .groupBy("lang", "bin").agg(F.min_by("t", F.struct("h", "t")).alias("t"))
    )


def even_shares(sizes: list[int], budget: int) -> list[int]:
    """How much of each piece is taken so that they share the budget evenly; what short ones leave goes to longer ones."""
    out, left = [0] * len(sizes), budget
    for k, i in enumerate(sorted(range(len(sizes)), key=lambda i: sizes[i])):
        out[i] = min(sizes[i], left // (len(sizes) - k))
        left -= out[i]
    return out


def suffix_automaton(s: np.ndarray, width: int) -> np.ndarray:
    """Transitions of the suffix automaton of s as states x width, -1 where there is none."""
    n = len(s)
    nxt = np.full((2 * n + 2, width), -1, np.int32)
    link, length = [-1] * (2 * n + 2), [0] * (2 * n + 2)
    size, last = 1, 0
    for c in s.tolist():
        cur = size
        size += 1
        length[cur] = length[last] + 1
        p = last
        while p != -1 and nxt[p, c] < 0:
            nxt[p, c] = cur
            p = link[p]
        if p == -1:
            link[cur] = 0
        else:
            q = int(nxt[p, c])
            if length[q] == length[p] + 1:
                link[cur] = q
            else:
                clone = size
                size += 1
                length[clone] = length[p] + 1
                nxt[clone] = nxt[q]
                link[clone] = link[q]
                while p != -1 and nxt[p, c] == q:
                    nxt[p, c] = clone
                    p = link[p]
                link[q] = link[cur] = clone
        last = cur
    return nxt[:size]


def walk_table(nxt: np.ndarray) -> np.ndarray:
    """Flat table of state * width + symbol -> next state's row start, and above bit _SHIFT how many phrases begin. A symbol that
    continues no phrase begins one; a symbol that the sample lacks is a phrase of its own, after which the walk is at the root and the
    next phrase is counted already."""
    width = nxt.shape[1]
    begin = np.where(nxt[0] < 0, 2 << _SHIFT, (1 << _SHIFT) | (np.maximum(nxt[0], 0) * width))
    out = np.where(nxt < 0, begin[None, :], nxt * width)
    out[0][nxt[0] < 0] = 1 << _SHIFT
    return out.astype(np.int32).ravel()


def symbols_of(text: str, table: np.ndarray) -> np.ndarray:
    """Symbols of the lower-cased text; runs of what isn't a letter become one symbol 0."""
    cp = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    s = table[np.minimum(cp, len(table) - 1)]
    keep = s != 0
    if len(s):
        keep[1:] |= s[:-1] != 0
        keep[0] = True
    return s[keep]


def _letters(limit: int) -> np.ndarray:
    return np.fromiter((chr(i).isalpha() if not 0xD800 <= i < 0xE000 else False for i in range(limit)), bool, limit)


CODE_LIMIT = 0x110000


class CrossParser:
    """The fitted model: languages in order, a symbol table and a walk table for each, and the limit of accepts()."""

    def __init__(self, samples: dict[str, list[str]]):
        weight: dict[str, float] = {}
        for texts in samples.values():
            counts: dict[str, int] = {}
            for t in texts:
                for ch in t.lower():
                    if ch.isalpha():
                        counts[ch] = counts.get(ch, 0) + 1
            for ch, n in counts.items():
                weight[ch] = weight.get(ch, 0.0) + n / sum(counts.values())
        top = sorted(weight, key=lambda ch: (-weight[ch], ch))[: SYMBOLS - SHARED - 1]
        letter = _letters(CODE_LIMIT)
        self.table = np.where(letter, 1 + C.mix64(np.arange(CODE_LIMIT)) % np.uint64(SHARED), 0).astype(np.uint8)
        for i, ch in enumerate(top):
            self.table[ord(ch)] = i + SHARED + 1
        self.langs, self.walks, self.limit = [], [], 1.0
        budget = min(SAMPLE_SYMBOLS, ALL_SYMBOLS // max(1, len(samples)))
        for lang in sorted(samples):
            own = [symbols_of(t, self.table) for t in samples[lang]]
            parts = []
            for s, n in zip(own, even_shares([len(s) for s in own], budget)):
                parts += [s[:n], np.zeros(1, np.uint8)]
            s = np.concatenate(parts) if parts else np.zeros(0, np.uint8)
            if (s > 0).any():
                self.langs.append(lang)
                self.walks.append(walk_table(suffix_automaton(s, SYMBOLS)))

    def __getstate__(self) -> dict:
        """Rows of a walk table mostly repeat the restart, so tables travel compressed, in a small part of their size."""
        return self.__dict__ | {"table": zlib.compress(self.table.tobytes(), 1), "walks": [zlib.compress(w.tobytes(), 1) for w in self.walks]}

    def __setstate__(self, state: dict) -> None:
        self.__dict__ = state | {"table": np.frombuffer(zlib.decompress(state["table"]), np.uint8), "walks": [np.frombuffer(zlib.decompress(w), np.int32) for w in state["walks"]]}

    def calibrate(self, texts: list[str]) -> CrossParser:
        """Set the limit from texts that are in learnt languages."""
        if self.langs and texts:
            self.limit = (float(self.predict(texts)[2].max()) + 1) / 2
        return self

    def phrases(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each text: phrases by language, symbols, letters."""
        n, k = len(texts), len(self.langs)
        counts, size, letters = np.zeros((n, k), np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64)
        segs, owner, flat, at = [], [], [], 0
        for i, t in enumerate(texts):
            s = symbols_of(t or "", self.table)
            size[i], letters[i] = len(s), int(np.count_nonzero(s))
            if letters[i]:
                flat.append(s)
                for j in range(0, len(s), SEGMENT):
                    segs.append((at + j, min(SEGMENT, len(s) - j)))
                    owner.append(i)
                at += len(s)
        if not segs or not k:
            return counts, size, letters
        flat = np.concatenate(flat).astype(np.int32)
        seg, owner = np.array(segs, np.int64), np.array(owner)
        order = np.argsort(-seg[:, 1], kind="stable")
        start, length, owner = seg[order, 0], seg[order, 1], owner[order]
        active = np.searchsorted(-length, -np.arange(length[0]), "left")  # lanes longer than each step
        m = len(start)
        states, news = [np.zeros(m, np.int32) for _ in range(k)], [np.ones(m, np.int32) for _ in range(k)]
        for step, a in enumerate(active):
            c = flat[start[:a] + step]
            for state, new, walk in zip(states, news, self.walks):
                got = walk[state[:a] + c]
                new[:a] += got >> _SHIFT
                np.bitwise_and(got, (1 << _SHIFT) - 1, out=state[:a])
        for j in range(k):
            counts[:, j] = np.bincount(owner, weights=news[j] - (states[j] == 0), minlength=n)  # at the root no next phrase began
        return counts, size, letters

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, score and rate; score is how sure the two best make us: 1 - phrases of the best / of the second. rate: phrases of the best, less
        SLACK, for each symbol."""
        counts, size, letters = self.phrases(texts)
        if not self.langs:
            return [UND] * len(texts), np.zeros(len(texts)), np.zeros(len(texts))
        best = counts.argmin(1)
        low = np.sort(counts, 1)
        score = 1 - low[:, 0] / np.maximum(low[:, 1], 1) if len(self.langs) > 1 else np.ones(len(texts))
        none = letters == 0
        return [UND if none[i] else self.langs[b] for i, b in enumerate(best)], np.where(none, 0.0, score), np.maximum(low[:, 0] - SLACK, 0) / np.maximum(size, 1)


def fit(docs: DataFrame, text="text", lang="lang", doc_id="doc_id") -> CrossParser:
    """Learn from a bounded sample of docs' labelled rows; the limit is from another sample of them."""
    both = [training_sample(docs, text, lang, doc_id, salt).withColumn("salt", F.lit(salt)) for salt in (17, 29)]
    rows = C.cut(both[0].unionAll(both[1]), "samples")
    n = rows.select("lang").distinct().count()
    size = max(64, min(SAMPLE_CHARS, 16 * ALL_SYMBOLS // (SAMPLE_DOCS * max(1, n))))  # so that the driver gets a bounded number of characters
    samples: dict[str, list[str]] = {}
    others = []
    for r in rows.select("salt", "lang", "bin", F.substring("t", 1, size).alias("t")).orderBy("salt", "lang", "bin").collect():
        if r["salt"] == 17:
            samples.setdefault(r["lang"], []).append(r["t"])
        else:
            others.append(r["t"])
    return CrossParser(samples).calibrate(others)


def identify(docs: DataFrame, model: CrossParser, text="text", with_rate: bool = False) -> DataFrame:
    """docs' columns plus lang_pred, score and, if asked, rate (which replace such columns of docs); one row for each row, no shuffle."""
    from pyspark.sql.types import DoubleType, StringType, StructField, StructType

    shared = docs.sparkSession.sparkContext.broadcast(model)
    new = [StructField("lang_pred", StringType()), StructField("score", DoubleType())] + [StructField("rate", DoubleType())] * with_rate
    docs = C.without(docs, *(f.name for f in new))
    names = [*docs.columns, *(f.name for f in new)]

    def run(batches):
        m = shared.value
        for b in C.pieces(batches, text):
            lang, score, rate = m.predict(C.field(b, text).to_pylist())
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(lang, pa.string()), pa.array(score, pa.float64()), *[pa.array(rate, pa.float64())] * with_rate], names=names)

    return docs.mapInArrow(run, StructType([*docs.schema.fields, *new]))


def accepts(docs: DataFrame, model: CrossParser, text="text") -> DataFrame:
    """The rows of docs that are in a learnt language; all of them if none was learnt."""
    if not model.langs:
        return docs
    return identify(docs, model, text, with_rate=True).where((F.col("lang_pred") != UND) & (F.col("rate") <= model.limit)).drop("lang_pred", "score", "rate")


def op1_language_id(spark, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    held = C.crc_mod("doc_id", 4) == 2
    model = fit(C.columns_only(docs, "doc_id", "text", "lang").where(~held))
    out = identify(C.columns_only(docs, "doc_id", "text"), model)
    return out.select("doc_id", held.alias("held_out"), "lang_pred", "score")
