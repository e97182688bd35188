"""Quality scores by Bradley-Terry pairwise ranking.

Each document has a vector of measures of its text: its form (shares of byte kinds, lengths, repetition) and its content (shares of words and of byte
trigrams, each hashed to HASHED slots, which a stronger ridge holds back). Preference pairs (a document labelled 1 over one labelled 0) are
made of all training rows: rows are dealt by a hash of their ids into groups of about GROUP, and each good row of a group is set against each bad one of it. Weights are learnt by logistic loss on the differences of their measures, so
that a document's score is its strength in the sense of Bradley and Terry. The threshold is a quantile of the training scores: the
share of label 0 among the labelled training rows. Scores are mapped to 0..1 so that the threshold lies at CUT.

The loss is summed over pairs without a row for each: its gradient only needs, for each document, how much its pairs pull at it. Measures of all labelled training
rows are written once, a row for each group; means, each of Newton's steps and the threshold are passes over them, whose sums alone come to the driver. A group is
larger where a class is rare, so that it has rows of both; one that hasn't takes part in means and threshold only. Edge cases: null and empty texts
have measures of 0 and the score that follows; repeated rows score alike; extra columns are passed on (of names that clash but for case, all but one get a suffix); with no labelled rows of either
class every score is CUT.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C
from .toxicity import score

PAIRS, STEPS, CUT = 60_000, 400, 0.3
GROUP, RARE, BINS, HELD, FEW = 1024, 16, 1 << 16, 100_000, 32
HASHED, RIDGE, HASHED_RIDGE = 256, 1e-4, 3e-2

_KINDS = (
    range(65, 91), range(97, 123), range(0x80, 0x100), range(48, 58), b" ", b"\n", b".", b",", b"!", b"?", b"|", b"%#*&$@^~", b"()[]{}<>", b"-_=+/\\:;'\"`",
)
_LOWER = C.byte_table(set(range(256)))
_OF = np.full(256, len(_KINDS), np.uint8)
for _i, _k in enumerate(_KINDS):
    _OF[list(_k)] = _i


def content(texts: pa.Array) -> np.ndarray:
    """Square roots of the shares of hashed words and of hashed byte trigrams (A-Z lower-cased), from whole texts."""
    w = C.Words(texts, C.BY_LETTER)
    n = len(w)
    slot = (C.hash_words(w.uniq) % np.uint64(HASHED)).astype(np.int64)
    words = np.bincount(np.repeat(np.arange(n), np.diff(w.offs)) * HASHED + slot[w.codes], minlength=n * HASHED).reshape(n, HASHED)
    b = _LOWER[w.data].astype(np.int64)
    row = np.repeat(np.arange(n), np.diff(w.row_bytes))
    own = row[:-2] == row[2:]
    three = ((b[:-2] << 16 | b[1:-1] << 8 | b[2:])[own] * 0x9E3779B1 >> 16) % HASHED
    grams = np.bincount(row[:-2][own] * HASHED + three, minlength=n * HASHED).reshape(n, HASHED)
    return np.hstack([np.sqrt(x / np.maximum(x.sum(1, keepdims=True), 1)) for x in (words, grams)])


def measures(texts: pa.Array) -> np.ndarray:
    """One row of measures for each text: those of its form, then those of its content."""
    return np.hstack([form(texts), content(texts)])


def form(texts: pa.Array) -> np.ndarray:
    """From whole texts: shares of byte kinds, lengths, repetition of words, line shape."""
    w = C.Words(texts, C.BY_SPACE)
    n, data, offs = len(w), w.data, w.row_bytes
    size = np.maximum(np.diff(offs), 1)
    kind = _OF[data]
    shares = np.zeros((n, len(_KINDS) + 1))
    row = np.repeat(np.arange(n), np.diff(offs))
    flat = np.bincount(row * (len(_KINDS) + 1) + kind, minlength=n * (len(_KINDS) + 1)).reshape(n, -1) if len(data) else shares
    shares = flat / size[:, None]
    nw = np.diff(w.offs)
    many = np.maximum(nw, 1)
    length = (w.ends - w.starts).astype(float)
    wrow = np.repeat(np.arange(n), nw)
    mean = np.bincount(wrow, length, n) / many
    var = np.bincount(wrow, length**2, n) / many - mean**2
    odd = ~np.isin(_OF[data[w.ends - 1]], [0, 1, 2, 3, 6, 7]) if len(w.codes) else np.zeros(0, bool)
    alone = length == 1
    caps = (_OF[data[w.starts]] == 0) if len(w.codes) else odd
    distinct = np.bincount(np.unique(wrow.astype(np.int64) << 32 | w.codes) >> 32, minlength=n) / many if len(w.codes) else np.zeros(n)
    by = lambda x: np.bincount(wrow, x, n) / many
    extra = np.stack([np.log1p(nw), mean, np.sqrt(np.maximum(var, 0)), by(odd), by(alone), by(caps), distinct, distinct * np.log1p(nw), flat[:, 5] / many, flat[:, 6] / many], 1)
    x = np.hstack([shares, np.sqrt(shares), extra])
    x[nw == 0] = 0
    return x


class Ranker:
    """Strength of a document: weights times standardised measures."""

    def __init__(self, mean, scale, weights, threshold: float, spread: float):
        self.mean, self.scale, self.weights, self.threshold, self.spread = mean, scale, weights, threshold, spread

    def strength(self, x: np.ndarray) -> np.ndarray:
        return (np.clip((x - self.mean) / self.scale, -8, 8)) @ self.weights

    def score(self, texts: pa.Array) -> np.ndarray:
        if self.weights is None:
            return np.full(len(texts), CUT)
        z = (self.strength(measures(texts)) - self.threshold) / self.spread
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)) * (1 - CUT) / CUT)


def draw(n_good: int, n_bad: int, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """PAIRS pairs: numbers of a good and a bad row."""
    rng = np.random.default_rng(seed)
    return rng.integers(0, n_good, PAIRS), rng.integers(0, n_bad, PAIRS)


def newton(sums, ridge: np.ndarray) -> np.ndarray:
    """Weights of least mean loss plus ridge / 2 times squared weights. sums(w): pairs, loss, gradient and curvature, summed over pairs. A step that makes it worse is halved."""
    w, step, best = np.zeros(len(ridge)), np.zeros(len(ridge)), np.inf
    for _ in range(STEPS):
        n, loss, g, h = sums(w)
        if not n:
            return w
        value = loss / n + (ridge * w * w).sum() / 2
        if value > best + 1e-12 and np.abs(step).max() > 1e-6:
            step = step / 2
            w = w - step
            continue
        best = value
        step = -np.linalg.solve(h / n + np.diag(ridge), g / n + ridge * w)
        if np.abs(step).max() < 1e-4:
            return w + step
        w = w + step
    return w


def bradley_terry(good: np.ndarray, bad: np.ndarray, ridge: np.ndarray, seed: int = 5) -> np.ndarray:
    """Weights for pairs that are drawn from rows at hand."""
    i, j = draw(len(good), len(bad), seed)
    d = good[i] - bad[j]

    def sums(w):
        m = d @ w
        p = 1 / (1 + np.exp(np.clip(m, -30, 30)))
        return len(d), np.logaddexp(0, -m).sum(), -(p @ d), (d * (p * (1 - p))[:, None]).T @ d

    return newton(sums, ridge)


def pair_sums(good: np.ndarray, bad: np.ndarray, w: np.ndarray) -> tuple:
    """newton()'s sums over all pairs of a good and a bad row."""
    m = (good @ w)[:, None] - (bad @ w)[None]
    p = 1 / (1 + np.exp(np.clip(m, -30, 30)))
    q = p * (1 - p)
    cross = good.T @ (q @ bad)
    h = (good * q.sum(1)[:, None]).T @ good + (bad * q.sum(0)[:, None]).T @ bad - cross - cross.T
    return m.size, np.logaddexp(0, -m).sum(), p.sum(0) @ bad - p.sum(1) @ good, h


def partials(blocks: DataFrame, f) -> DataFrame:
    """Rows v whose sum is that of f(y, x), a flat array, over all groups: one for each core at most, and of more than FEW their sums by a shuffle. Nothing else is
    shuffled, so that the passes leave no files behind."""

    def add(batches, of):
        total = None
        for b in batches:
            for v in of(b):
                total = v if total is None else total + v
        if total is not None:
            yield pa.RecordBatch.from_pydict({"v": [total.astype(np.float64).tobytes()]})

    def groups(b):
        for y, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            y = np.frombuffer(y, np.uint8)
            yield f(y, np.frombuffer(x, np.float32).reshape(len(y), -1).astype(float))

    cores = max(1, blocks.sparkSession.sparkContext.defaultParallelism)
    one = blocks.select("y", "x").coalesce(cores).mapInArrow(lambda it: add(it, groups), "v binary")
    if cores <= FEW:
        return one
    return one.repartition(FEW).mapInArrow(lambda it: add(it, lambda b: (np.frombuffer(v, np.float64) for v in b.column(0).to_pylist())), "v binary")


def summed(blocks: DataFrame, f) -> np.ndarray:
    """The sum of f(y, x), a flat array, over all groups; the driver gets FEW arrays at most."""
    got = [np.frombuffer(bytes(r["v"]), np.float64) for r in partials(blocks, f).collect()]
    return np.sum(got, 0) if got else np.zeros(0)


def middle(scores: DataFrame, weight: tuple[float, float], share: float) -> float:
    """Between the row of scores (y, s) at which the weights of rows in order reach share and the row before it. Counts over BINS ranges narrow it down until few rows are left."""
    of = F.when(F.col("y") == 0, weight[0]).otherwise(weight[1])
    below, some = 0.0, scores
    while True:
        x = some.agg(F.count("*").alias("n"), F.min("s").alias("a"), F.max("s").alias("z")).first()
        if x["n"] <= HELD or x["a"] == x["z"]:
            break
        k = F.least(F.floor((F.col("s") - x["a"]) / (x["z"] - x["a"]) * BINS), F.lit(BINS - 1))
        t = some.groupBy(k.alias("k")).agg(F.sum(of).alias("w"), F.min("s").alias("a"), F.max("s").alias("z")).toArrow().sort_by("k")
        c = below + np.cumsum(t["w"].to_numpy())
        i = min(int(np.searchsorted(c, share)), len(c) - 1)
        below = float(c[i - 1]) if i else below
        some = scores.where(F.col("s").between(t["a"][i].as_py(), t["z"][i].as_py()))
    a = x["a"]
    before = scores.where(F.col("s") < a).agg(F.max("s")).first()[0]
    if x["n"] > HELD:  # one value
        return a
    t = some.toArrow()
    s = t["s"].to_numpy()
    o = np.argsort(s, kind="stable")
    s, w = s[o], np.where(t["y"].to_numpy() == 0, *weight)[o]
    at = min(int(np.searchsorted(below + np.cumsum(w), share)), len(s) - 1)
    if at:
        return float((s[at - 1] + s[at]) / 2)
    after = s[min(1, len(s) - 1)]
    return float((before + s[0]) / 2) if before is not None else float((s[0] + after) / 2)


def labelled_measures(docs: DataFrame, ids: DataFrame, groups: int) -> DataFrame:
    """y, x: labels and measures of the rows of docs with an id of ids (doc_id, label), in one row for each group. One shuffle of those texts."""
    group = F.pmod(F.xxhash64("doc_id"), F.lit(groups)).alias("g")

    def run(t: pa.Table, l: pa.Table) -> pa.Table:
        t = t.select(["doc_id", "text"]).join(l.select(["doc_id", "label"]), "doc_id", join_type="inner").sort_by([("doc_id", "ascending"), ("label", "ascending")])
        x = [measures(C.field(b, "text")).astype(np.float32) for b in C.pieces(t.combine_chunks().to_batches(), "text")]
        if not x:
            return pa.table({"y": pa.array([], pa.binary()), "x": pa.array([], pa.binary())})
        return pa.table({"y": [t["label"].to_numpy().astype(np.uint8).tobytes()], "x": [np.vstack(x).tobytes()]})

    texts = C.narrowed(C.columns_only(docs, "doc_id", "text"), "doc_id", ids).select("doc_id", "text", group)
    return C.cut(texts.groupBy("g").cogroup(ids.select("doc_id", "label", group).groupBy("g")).applyInArrow(run, "y binary, x binary"), "measures")


def fit(docs: DataFrame, labels: DataFrame, train, label: str = "quality") -> Ranker:
    """Learn from all labelled rows that meet train (a condition on doc_id)."""
    ids = labels.where(train & F.col(label).isin(0, 1)).select("doc_id", F.col(label).cast("int").alias("label")).distinct()
    count = dict(ids.groupBy("label").count().collect())
    none = Ranker(None, None, None, 0.0, 1.0)
    if not count.get(0) or not count.get(1):
        return none
    blocks = labelled_measures(docs, ids, max(1, min(sum(count.values()) // GROUP, min(count.values()) // RARE)))
    kinds = len(measures(pa.array(["a b"]))[0])
    got = summed(blocks, lambda y, x: np.r_[(y == 0).sum(), (y == 1).sum(), x.sum(0), (x * x).sum(0)])
    if not len(got) or not got[0] or not got[1]:
        return none
    n, mean = got[0] + got[1], got[2 : 2 + kinds] / (got[0] + got[1])
    scale = np.maximum(np.sqrt(np.maximum(got[2 + kinds :] / n - mean**2, 0)), 1e-6)

    def sums(w):
        def one(y, x):
            z = np.clip((x - mean) / scale, -8, 8)
            m, loss, g, h = pair_sums(z[y == 1], z[y == 0], w)
            return np.r_[m, loss, g, h[np.triu_indices(kinds)]]  # h is symmetric

        v = summed(blocks, one)
        h = np.zeros((kinds, kinds))
        h[np.triu_indices(kinds)] = v[2 + kinds :]
        return v[0], v[1], v[2 : 2 + kinds], h + np.triu(h, 1).T

    w = newton(sums, np.where(np.arange(kinds) < kinds - 2 * HASHED, RIDGE, HASHED_RIDGE))
    share = labels.where(train & F.col(label).isin(0, 1)).agg(F.avg((F.col(label) == 0).cast("double"))).first()[0]

    def run(batches):
        for b in batches:
            for y, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                y = np.frombuffer(y, np.uint8)
                s = np.clip((np.frombuffer(x, np.float32).reshape(len(y), -1).astype(float) - mean) / scale, -8, 8) @ w
                yield pa.RecordBatch.from_pydict({"y": pa.array(y, pa.int32()), "s": s})

    scores = C.cut(blocks.select("y", "x").mapInArrow(run, "y int, s double"), "scores")
    # classes as frequent as among all labelled rows
    return Ranker(mean, scale, w, middle(scores, (share / got[0], (1 - share) / got[1]), share), 1.0)


def op10_quality(spark, sf_dir: str) -> DataFrame:
    docs, labels = C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "labels")
    held = C.crc_mod("doc_id", 5) == 0
    out = score(C.columns_only(docs, "doc_id", "text"), fit(docs, C.columns_only(labels, "doc_id", "quality"), ~held))
    return out.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= CUT, 1).otherwise(0).alias("predicted"))
