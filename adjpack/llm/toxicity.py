"""Toxicity scores from class-conditional Kneser-Ney models.

Two models give each word's spelling a probability, one learnt from toxic and one from ordinary documents. Their
highest order (ORDER letters) has counts of its own class: of documents, not of occurrences, since words come in bursts.
Below it both back off to continuation counts that they share, so that a rare expression isn't judged by the few
documents that have it. Words are parsed alone, from a start mark to an end mark, so each distinct word of a batch is scored once.
A word is a run of letters and of bytes beyond ASCII; all of it is scored and counted, however long (in blocks), so text without ASCII
separators is one long word. An n-gram counts once for each distinct word of a document.

A document is judged by log-likelihood ratios for each letter: of the whole text, of the word and of the three words where they are
highest (a few insults in a long text count), and of clipped words. A logistic curve turns these into a score;
it is fitted on training documents that the counts haven't seen.

The counts come from all labelled training rows and all of their n-grams, and are made, summed and joined in Spark. What scoring needs of them is
kept as a trie: n-grams of more than DISCOUNT documents of a class and their contexts. That is no cut: another n-gram loses its whole count to the
discount, so its ratio is that of its context's two backoff weights (the shared probability cancels), and a context without such n-grams has
weights of 1. Context totals and continuation counts include all n-grams. The trie takes 56 bytes an n-gram at most, and is broadcast.
Only the logistic curve is fitted on a bounded sample (PER_CLASS documents of each class).

Edge cases: null and empty texts, and texts without words, have ratios of 0 and the score that
follows; repeated rows score alike; extra columns are passed on (of names that clash but for case, all but one get a suffix); with no labelled rows of either class every score is 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

PER_CLASS, ORDER = 8_000, 5
#: Characters of distinct words that a counting task gathers before it hands on their n-grams; windows looked up at once.
GATHER, BLOCK = 4 << 20, 1 << 19
#: Discount of the highest order: n-grams of as few documents tell nothing by themselves; of the shared orders: the usual one.
DISCOUNT, SHARED_DISCOUNT, CLIP, BEST = 4.0, 0.75, 4.0, 3
_START, _END = "\x02", "\x03"


class KneserNey:
    """The model in plain form, for small counts and tests; Ratios has the same values.

    counts: n-gram of ORDER characters -> in how many (ordinary, toxic) documents it stands."""

    def __init__(self, counts: dict[str, tuple[int, int]]):
        self.top = counts
        self.ctx: dict[str, list[float]] = {}
        for g, (a, b) in counts.items():
            c = self.ctx.setdefault(g[:-1], [0.0] * 4)
            c[0] += a
            c[1] += b
            c[2] += min(a, DISCOUNT)
            c[3] += min(b, DISCOUNT)
        # shared orders below: how many longer n-grams end in each
        self.cont: list[dict[str, int]] = []
        self.cont_ctx: list[dict[str, list[int]]] = []
        level = counts.keys()
        for _ in range(ORDER - 1):
            n: dict[str, int] = {}
            for g in level:
                n[g[1:]] = n.get(g[1:], 0) + 1
            c: dict[str, list[int]] = {}
            for g, v in n.items():
                x = c.setdefault(g[:-1], [0, 0])
                x[0] += v
                x[1] += 1
            self.cont.append(n)
            self.cont_ctx.append(c)
            level = n.keys()
        self.floor = 1 / 256
        self.memo: dict[str, float] = {}

    def shared(self, g: str, level: int = 0) -> float:
        """Probability of g's last character after its others, from the shared counts."""
        if level == len(self.cont):
            return self.floor
        tot, low = self.cont_ctx[level].get(g[:-1]), self.shared(g[1:], level + 1)
        if not tot:
            return low
        return max(self.cont[level].get(g, 0) - SHARED_DISCOUNT, 0.0) / tot[0] + SHARED_DISCOUNT * tot[1] / tot[0] * low

    def prob(self, g: str, k: int) -> float:
        """Probability of g's last character after its others in class k (0 ordinary, 1 toxic)."""
        c, low = self.ctx.get(g[:-1]), self.shared(g[1:])
        return (max(self.top.get(g, (0, 0))[k] - DISCOUNT, 0.0) + c[2 + k] * low) / c[k] if c and c[k] else low

    def ratio(self, g: str) -> float:
        """log toxic - log ordinary probability of g's last character."""
        if (r := self.memo.get(g)) is not None:
            return r
        r = 0.0
        if g[:-1] in self.ctx:
            r = float(np.log(max(self.prob(g, 1), 1e-12)) - np.log(max(self.prob(g, 0), 1e-12)))
        if len(self.memo) < 1_000_000:
            self.memo[g] = r
        return r

    def word(self, w: str) -> float:
        return sum(self.ratio(g) for g in ngrams(w))


def marked(w: str) -> str:
    return _START * (ORDER - 1) + w.lower() + _END


def ngrams(w: str) -> Iterator[str]:
    s = marked(w)
    return (s[i : i + ORDER] for i in range(len(s) - ORDER + 1))


class Ratios:
    """Log-likelihood ratios of n-grams as a trie over code points: level k has sorted keys, the parent's place and a character."""

    def __init__(self, grams: list[str], ratio: np.ndarray, rest: np.ndarray):
        """ratio: of each n-gram (distinct ones); rest: of the n-grams of the same context that aren't listed."""
        chars = np.frombuffer("".join(grams).encode("utf-32-le"), np.uint32).reshape(-1, ORDER).astype(np.int64)
        at, self.keys = np.zeros(len(grams), np.int64), []
        for k in range(ORDER):
            keys, at = np.unique(at << 21 | chars[:, k], return_inverse=True)
            self.keys.append(keys)
            if k == ORDER - 2:
                self.rest = np.zeros(len(keys))
                self.rest[at] = rest
        self.val = np.zeros(len(grams))
        self.val[at] = ratio

    def of(self, chars: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """The ratio of the n-gram at each start."""
        out = np.zeros(len(starts))
        if not len(self.val):
            return out
        live, at = np.arange(len(starts)), np.zeros(len(starts), np.int64)
        for k, keys in enumerate(self.keys):
            key = at << 21 | chars[starts[live] + k]
            at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
            hit = keys[at] == key
            live, at = live[hit], at[hit]
            if k == ORDER - 2:
                out[live] = self.rest[at]
        out[live] = self.val[at]
        return out

    def words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The sum over each word's n-grams, and how many there are."""
        total, size = np.zeros(len(words)), np.zeros(len(words), np.int64)
        part, owner, n = [], [], 0
        for i, w in enumerate(words):
            s = marked(w)
            size[i] = len(s) - ORDER + 1
            for a in range(0, int(size[i]), BLOCK):
                part.append(s[a : a + BLOCK + ORDER - 1])
                owner.append(i)
                n += len(part[-1])
                if n >= BLOCK:
                    self.add(total, part, owner)
                    part, owner, n = [], [], 0
        self.add(total, part, owner)
        return total, size

    def add(self, total: np.ndarray, part: list[str], owner: list[int]) -> None:
        if not part:
            return
        chars = np.frombuffer("".join(part).encode("utf-32-le"), np.uint32).astype(np.int64)
        n = np.array([len(x) for x in part])
        first, many = np.cumsum(n) - n, n - ORDER + 1
        begin = np.cumsum(many) - many
        v = self.of(chars, np.arange(many.sum()) + np.repeat(first - begin, many))
        np.add.at(total, owner, np.add.reduceat(v, begin))


class Scorer:
    """A model with its logistic curve; words' ratios are kept, up to a bound, between batches."""

    def __init__(self, model: Ratios | None, weights: tuple = ()):
        self.model, self.weights, self.kept = model, weights, {}

    def features(self, texts: pa.Array) -> np.ndarray:
        w = C.Words(texts, C.BY_LETTER)
        if len(self.kept) > 400_000:
            self.kept.clear()
        uniq, kept = w.uniq.cast(pa.binary()).to_pylist(), self.kept
        new = [x for x in uniq if x not in kept]
        got = dict(zip(new, zip(*(v.tolist() for v in self.model.words([x.decode("utf-8", "replace") for x in new])))))
        val, size = (np.array(v, float) for v in zip(*(kept.get(x) or got[x] for x in uniq))) if uniq else (np.zeros(0), np.zeros(0))
        kept.update((x, v) for x, v in got.items() if len(x) <= 64)
        v, per = val[w.codes], (val / size)[w.codes]
        cv, cs, cc = (np.r_[0, np.cumsum(x)] for x in (v, size[w.codes], np.clip(v, -CLIP, CLIP)))
        lo, hi = w.offs[:-1], w.offs[1:]
        n = hi - lo
        out = np.zeros((len(w), 5))
        out[:, 0] = (cv[hi] - cv[lo]) / np.maximum(cs[hi] - cs[lo], 1)
        out[:, 3] = (cc[hi] - cc[lo]) / np.maximum(n, 1)
        for i in np.flatnonzero(n):
            p, q = per[lo[i] : hi[i]], v[lo[i] : hi[i]]
            if n[i] > BEST:
                p, q = np.partition(p, -BEST)[-BEST:], np.partition(q, -BEST)[-BEST:]
            out[i, 1], out[i, 2], out[i, 4] = p.max(), p.sum() / BEST, q.sum() / BEST
        return out

    def score(self, texts: pa.Array) -> np.ndarray:
        if self.model is None:
            return np.zeros(len(texts))
        w = np.array(self.weights)
        return 1 / (1 + np.exp(-np.clip(w[0] + self.features(texts) @ w[1:], -40, 40)))


def ngram_counts(rows: DataFrame) -> DataFrame:
    """g, ordinary, toxic: in how many documents of (text, label) rows each n-gram stands. Tasks sum before the shuffle."""
    schema = pa.schema([("g", pa.string()), ("a", pa.int64()), ("t", pa.int64())])

    def spread(words: dict[bytes, list[int]]) -> pa.RecordBatch:
        got: dict[str, list[int]] = {}
        for x, (a, t) in words.items():
            for g in set(ngrams(x.decode("utf-8", "replace"))):
                s = got.setdefault(g, [0, 0])
                s[0] += a
                s[1] += t
        return C.batch(schema, g=list(got), a=[v[0] for v in got.values()], t=[v[1] for v in got.values()])

    def run(batches):
        words: dict[bytes, list[int]] = {}
        held = 0
        for b in C.pieces(batches, "text"):
            label = C.field(b, "label").to_numpy()
            w = C.Words(C.field(b, "text"), C.BY_LETTER)
            row = np.repeat(np.arange(len(w)), np.diff(w.offs)).astype(np.int64)
            once = np.unique(row << 32 | w.codes)
            of, word = label[once >> 32], once & 0xFFFFFFFF
            n = [np.bincount(word[of == k], minlength=len(w.uniq)).tolist() for k in (0, 1)]
            for x, a, t in zip(w.uniq.cast(pa.binary()).to_pylist(), *n):
                s = words.get(x)
                if s is None:
                    s = words[x] = [0, 0]
                    held += len(x)
                s[0] += a
                s[1] += t
            if held > GATHER:
                yield spread(words)
                words, held = {}, 0
        if words:
            yield spread(words)

    return rows.select("text", "label").mapInArrow(run, "g string, a long, t long").groupBy("g").agg(F.sum("a").alias("ordinary"), F.sum("t").alias("toxic"))


def ratios(counts: DataFrame) -> DataFrame:
    """g, ratio, rest for n-grams of more than DISCOUNT documents of a class; the totals and shared orders are those of all of counts."""
    cut_off = lambda c: F.least(F.col(c).cast("double"), F.lit(DISCOUNT))
    most = F.greatest("ordinary", "toxic")
    s = lambda c, name: F.sum(c).alias(name)
    ctx = counts.groupBy(F.expr(f"substring(g, 1, {ORDER - 1})").alias("c")).agg(s("ordinary", "ca"), s("toxic", "ct"), s(cut_off("ordinary"), "da"), s(cut_off("toxic"), "dt"), F.max(most).alias("top"))
    weight = lambda d, c: F.when(F.col(c) > 0, F.col(d) / F.col(c)).otherwise(1.0)
    ctx = ctx.where(F.col("top") > DISCOUNT).select("c", "ca", "ct", weight("da", "ca").alias("wa"), weight("dt", "ct").alias("wt"))
    # shared orders: how many longer n-grams end in each
    n = [C.cut(counts.groupBy(F.expr(f"substring(g, 2, {ORDER - 1})").alias("h")).agg(F.count(F.lit(1)).alias("n")), "shared")]
    for k in range(ORDER - 2, 0, -1):
        n.append(n[-1].groupBy(F.expr(f"substring(h, 2, {k})").alias("h")).agg(F.count(F.lit(1)).alias("n")))
    totals = [s("n", "tot"), F.count(F.lit(1)).alias("types")]
    p = F.greatest(F.col("n") - SHARED_DISCOUNT, F.lit(0.0)) / F.col("tot") + SHARED_DISCOUNT * F.col("types") / F.col("tot") * F.col("low")
    shared = n[-1].crossJoin(n[-1].agg(*totals)).withColumn("low", F.lit(1 / 256)).select("h", p.alias("p"))
    for k in range(2, ORDER):
        of, before = n[ORDER - 1 - k], F.expr(f"substring(h, 1, {k - 1})")
        rows = of.withColumn("c", before).join(of.groupBy(before.alias("c")).agg(*totals), "c").withColumn("s", F.expr(f"substring(h, 2, {k - 1})"))
        shared = rows.join(shared.select(F.col("h").alias("s"), F.col("p").alias("low")), "s").select("h", p.alias("p"))
    hot = counts.where(most > DISCOUNT).withColumn("c", F.expr(f"substring(g, 1, {ORDER - 1})")).withColumn("h", F.expr(f"substring(g, 2, {ORDER - 1})"))
    own = lambda c, tot, w: F.when(F.col(tot) > 0, F.greatest(F.col(c) - DISCOUNT, F.lit(0.0)) / F.col(tot)).otherwise(0.0) + F.col(w) * F.col("p")
    ratio = F.log(own("toxic", "ct", "wt")) - F.log(own("ordinary", "ca", "wa"))
    return hot.join(shared, "h").join(ctx, "c").select("g", ratio.alias("ratio"), (F.log("wt") - F.log("wa")).alias("rest"))


def logistic(x: np.ndarray, y: np.ndarray, steps: int = 60, ridge: float = 1e-3) -> np.ndarray:
    """Weights (constant first) by Newton's steps."""
    x = np.hstack([np.ones((len(x), 1)), x])
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - y) + ridge * w
        h = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        d = np.linalg.solve(h, g)
        w -= d * min(1.0, 5 / max(1e-9, np.abs(d).max()))
        if np.abs(d).max() < 1e-7:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, train, label: str = "toxic") -> Scorer:
    """Learn from labelled rows that meet train (a condition on doc_id): counts from two thirds of them, the curve from a sample of the rest."""
    rest = F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(3)) == 0
    counts = C.cut(ngram_counts(C.labelled_rows(docs, labels, label, train & ~rest)), "counts")
    seen = counts.agg(F.sum("ordinary").alias("a"), F.sum("toxic").alias("t")).first()
    if not seen["a"] or not seen["t"]:
        return Scorer(None)
    top = ratios(counts).toArrow()
    model = Ratios(top["g"].to_pylist(), top["ratio"].to_numpy(), top["rest"].to_numpy())
    rows = C.labelled_sample(docs, labels, label, PER_CLASS, train & rest)
    shared = docs.sparkSession.sparkContext.broadcast(Scorer(model))

    def run(batches):
        for b in C.pieces(batches, "text"):
            x = shared.value.features(C.field(b, "text"))
            yield pa.RecordBatch.from_arrays([C.field(b, "label").cast(pa.int32()), *(pa.array(x[:, j]) for j in range(5))], names=["y", *"abcde"])

    f = rows.select("text", "label").mapInArrow(run, "y int, a double, b double, c double, d double, e double").toArrow().sort_by([(k, "ascending") for k in "yabcde"])
    return Scorer(model, tuple(logistic(np.stack([f[c].to_numpy() for c in "abcde"], 1), f["y"].to_numpy().astype(float)).tolist()))


def score(docs: DataFrame, scorer, text: str = "text") -> DataFrame:
    """docs' columns plus score (which replaces a column of that name), for each row; no shuffle. scorer has score(texts)."""
    from pyspark.sql.types import DoubleType, StructField, StructType

    docs = C.without(docs, "score")
    shared = docs.sparkSession.sparkContext.broadcast(scorer)
    names = [*docs.columns, "score"]

    def run(batches):
        for b in C.pieces(batches, text):
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(shared.value.score(C.field(b, text)), pa.float64())], names=names)

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField("score", DoubleType())]))


def op2_toxicity(spark, sf_dir: str) -> DataFrame:
    docs, labels = C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "labels")
    held = C.crc_mod("doc_id", 5) == 0
    out = score(C.columns_only(docs, "doc_id", "text"), fit(docs, C.columns_only(labels, "doc_id", "toxic"), ~held))
    return out.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))
