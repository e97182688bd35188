"""MinHash near-duplicate detection with sequential Bayesian verification.

1. A document's set: the distinct shingles of k words. Documents with equal sets form a class; from here on one
   document (of least doc_id) stands for its class, so exact copies cost nothing further.
2. Signatures of BANDS x ROWS min-hashes; documents that share a band are candidates.
3. A bucket is split into cells by set size: sets of similarity t differ in size by 1/t at most, so a pair meets in a cell of its
   own class or the next. In a cell members are compared with one leader, not with all others: the document with the
   most company over all its cells, which in a group of copies is the one that the others were made from.
4. Candidates meet in batches: first one bit of each of 128 min-hashes (inside the join), then the min-hashes in batches of
   BATCH; after each batch the pair is dropped if, given its matches and a uniform prior, the similarity reaches the threshold
   with a probability of less than MISS.
5. Survivors are verified exactly, on the full sets made anew from the texts.
6. Links join documents to components (alternating large-star and small-star steps). Cells that still hold several
   components are open, and are completed: sets that reach the threshold have ceil(t / (1 + t) * (m + n)) shingles in common, so if either
   has too many shingles that are rare among the open documents (in RARE of them at most), a pair can only reach it by
   sharing a rare one. Pairs that share a rare shingle are compared (its groups are of RARE documents at most), and so are
   pairs across components that have few rare ones, each once, in the first band that it shares. All other pairs are
   proven to be apart. So no link between different texts is skipped by the grouping, and groups don't square.

At the threshold a pair misses all bands with probability (1 - t^ROWS)^BANDS, and the verification adds at most MISS a batch.
Hot buckets are never gathered: leaders are sums over buckets, and pairs come from joins that AQE can split.

Edge cases: null and empty texts, and texts without words, have an empty set and are linked with nothing; a text of fewer than k words is one
shingle; repeated rows and rows that share a doc_id are one node; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

WORDS, THRESHOLD = 5, 80  # shingle length, similarity in percent
BANDS, ROWS, BATCH, MISS = 27, 5, 27, 1e-6
RARE, BITS = 8, 128
BATCH_ROWS = 1000
_SEED = 12345


def _multipliers() -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(_SEED)
    n = BANDS * ROWS
    return (r.integers(1, 1 << 62, n, dtype=np.uint64) << np.uint64(1)) | np.uint64(1), r.integers(0, 1 << 63, n, dtype=np.uint64)


def shingle_sets(texts: pa.Array, k: int) -> list[np.ndarray]:
    """For each text its distinct shingles, as sorted 64-bit hashes."""
    w = C.Words(texts, C.BY_SPACE)
    h = C.mix64(C.hash_words(w.uniq) + np.uint64(1))[w.codes] if len(w.codes) else np.zeros(0, np.uint64)
    n = len(h)
    step = np.uint64(0x9E3779B97F4A7C15)
    s = h.copy()
    for j in range(1, k):  # position matters: the hash so far is scrambled before the next word joins
        if n > j:
            s[: n - j] = C.mix64(s[: n - j] * step) + h[j:]
    out = []
    for a, b in zip(w.offs[:-1], w.offs[1:]):
        m = b - a
        if m >= k:
            out.append(np.unique(s[a : b - k + 1]))
        elif m:
            one = np.array([m], np.uint64)
            for v in h[a:b]:
                one = C.mix64(one * step) + v
            out.append(one)
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signature(s: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Min-hashes (high 32 bits of multiply-add) of a set, in blocks that bound memory."""
    out = np.full(len(a), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(s), 4096):
        np.minimum(out, (s[None, i : i + 4096] * a[:, None] + b[:, None]).min(1), out=out)
    return (out >> np.uint64(32)).astype(np.uint32)


def sketches(docs: DataFrame, k: int = WORDS, text: str = "text") -> DataFrame:
    """doc_id, n (set size), c1 and c2 (128-bit hash of the set), sig (BANDS * ROWS x 4 bytes; null for an empty set), w1 and w2 (the
    lowest bits of its first 128 min-hashes)."""
    import hashlib

    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("c1", pa.int64()), ("c2", pa.int64()), ("sig", pa.binary()), ("w1", pa.int64()), ("w2", pa.int64())])

    def run(batches):
        a, b = _multipliers()
        for x in C.pieces(batches, text):
            n, c, sig, low = [], [], [], []
            for s in shingle_sets(C.field(x, text), k):
                n.append(len(s))
                c.append(np.frombuffer(hashlib.blake2b(s.tobytes(), digest_size=16).digest(), np.int64) if len(s) else (0, 0))
                own = signature(s, a, b)
                sig.append(own.tobytes() if len(s) else None)
                low.append(np.packbits((own[:BITS] & 1).astype(np.uint8)).view(np.int64))
            c, low = np.array(c, np.int64).reshape(-1, 2), np.array(low, np.int64).reshape(-1, 2)
            yield C.batch(schema, doc_id=C.field(x, "doc_id").cast(pa.int64()), n=n, c1=c[:, 0], c2=c[:, 1], sig=pa.array(sig, pa.binary()), w1=low[:, 0], w2=low[:, 1])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text).mapInArrow(run, "doc_id long, n long, c1 long, c2 long, sig binary, w1 long, w2 long")


def buckets(reps: DataFrame) -> DataFrame:
    """bucket, band, id, n: BANDS rows for each (id, n, sig)."""
    schema = pa.schema([("bucket", pa.int64()), ("band", pa.int32()), ("id", pa.int64()), ("n", pa.int64())])

    def run(batches):
        for x in batches:
            if x.num_rows:
                k = x.num_rows
                h = band_hashes(C.raw_binary(C.field(x, "sig"))[0], k)
                rep = lambda c: np.repeat(C.field(x, c).to_numpy(), BANDS)
                yield C.batch(schema, bucket=h.view(np.int64).ravel(), band=np.tile(np.arange(BANDS, dtype=np.int32), k), id=rep("id"), n=rep("n"))

    return reps.select("id", "n", "sig").mapInArrow(run, "bucket long, band int, id long, n long")


def band_hashes(sigs: np.ndarray, k: int) -> np.ndarray:
    """k x BANDS hashes of the bands of k signatures (their bytes in a row)."""
    sig = sigs.view(np.uint32).reshape(k, BANDS, ROWS).astype(np.uint64)
    h = np.broadcast_to(C.mix64(np.arange(1, BANDS + 1, dtype=np.uint64)), (k, BANDS)).copy()
    for r in range(ROWS):
        h = C.mix64(h * np.uint64(0x9E3779B97F4A7C15) + sig[:, :, r])
    return h


def cells(member: DataFrame, threshold: int) -> DataFrame:
    """member (bucket, band, id, n) by cell: each row in the cell of its size class and of the next; cells of one row go. size: rows of the cell;
    mass: the sizes of all cells of the id; at: the class of the cell; own: that of the row."""
    own = F.floor(F.log(F.col("n").cast("double")) / F.lit(float(np.log(100 / threshold) * 1.001))).cast("int")
    rows = member.withColumn("own", own).withColumn("at", F.explode(F.array(F.col("own"), F.col("own") + 1))).withColumn("cell", F.xxhash64("bucket", "at"))
    size = rows.groupBy("cell").agg(F.count("*").alias("size")).where("size > 1")
    rows = C.cut(rows.select("cell", "band", "id", "own", "at").join(size, "cell"), "cells")
    return C.cut(rows.join(rows.groupBy("id").agg(F.sum("size").alias("mass")), "id"), "cells")


def least_matches(threshold: float, batch: int = BATCH, miss: float = MISS, total: int = BANDS * ROWS) -> list[tuple[int, int]]:
    """(min-hashes compared, least matches that keep a pair): with m of n matches the similarity's posterior is Beta(m + 1, n - m + 1);
    its tail above the threshold is a binomial sum: P(s >= t) = P(Binomial(n + 1, t) <= m)."""
    import math

    out = []
    for n in [*range(batch, total, batch), total]:
        tail, m = 0.0, 0
        for m in range(n + 1):
            tail += math.comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
            if tail >= miss:
                break
        out.append((n, m))
    return out


def most_differing_bits(threshold: float, bits: int = BITS, miss: float = MISS) -> int:
    """The most differing bits that keep a pair: bits of min-hashes agree with probability (1 + s) / 2, s uniform before; the
    posterior's tail is taken at the threshold, as the chance of more differing bits there."""
    import math

    p, tail, k = (1 - threshold) / 2, 0.0, bits
    while k > 0:
        tail += math.comb(bits, k) * p**k * (1 - p) ** (bits - k)
        if tail >= miss:
            return k
        k -= 1
    return k


def survivors(pairs: DataFrame, reps: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """pairs: a, b. Those that no batch of min-hashes rules out."""
    steps = least_matches(threshold / 100)
    side = lambda c: reps.select(F.col("id").alias(c), F.col("sig").alias(f"{c}_sig"), F.col("n").alias(f"{c}_n"))
    # sizes alone rule out pairs whose sets differ too much: the smaller must be threshold % of the larger at least
    both = pairs.join(side("a"), "a").join(side("b"), "b").where(F.least("a_n", "b_n") * 100 >= F.greatest("a_n", "b_n") * threshold)
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches):
        for x in batches:
            if not x.num_rows:
                continue
            p, q = (C.raw_binary(C.field(x, c))[0].view(np.uint32).reshape(x.num_rows, -1) for c in ("a_sig", "b_sig"))
            alive, hits, at = np.arange(x.num_rows), np.zeros(x.num_rows, np.int64), 0
            for n, least in steps:
                hits += (p[alive, at:n] == q[alive, at:n]).sum(1)
                ok = hits >= least
                alive, hits, at = alive[ok], hits[ok], n
            y = x.take(pa.array(alive))
            yield C.batch(schema, a=C.field(y, "a"), b=C.field(y, "b"))

    return both.select("a", "b", "a_sig", "b_sig").mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, docs: DataFrame, k: int = WORDS, threshold: int = THRESHOLD, text: str = "text") -> DataFrame:
    """The pairs whose full sets have 100 * intersection >= threshold * union."""
    side = lambda c: C.narrowed(docs.select(F.col("doc_id").cast("long").alias(c), F.col(text).alias(f"{c}_text")), c, pairs.select(c))
    both = pairs.join(side("a"), "a").join(side("b"), "b")
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches):
        for x in C.pieces(batches, "a_text"):
            for y in C.pieces([x], "b_text"):
                a, b = C.field(y, "a").to_pylist(), C.field(y, "b").to_pylist()
                first = [i for i, v in enumerate(a) if i == 0 or a[i - 1] != v]
                sets = shingle_sets(C.field(y, "a_text").take(pa.array(first)), k)
                other = shingle_sets(C.field(y, "b_text"), k)
                ok, j = [], -1
                for i in range(len(a)):
                    j += i == 0 or a[i - 1] != a[i]
                    p, q = sets[j], other[i]
                    both_n = len(np.intersect1d(p, q, assume_unique=True))
                    ok.append(len(p) > 0 and 100 * both_n >= threshold * (len(p) + len(q) - both_n))
                yield C.batch(schema, a=[v for v, o in zip(a, ok) if o], b=[v for v, o in zip(b, ok) if o])

    return both.select("a", "b", "a_text", "b_text").mapInArrow(run, "a long, b long").distinct()


def components(links: DataFrame) -> DataFrame:
    """links: a, b. id, comp (the least id that can be reached) for each id in a link, by alternating stars."""
    edges = C.cut(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges")
    state = None
    while True:
        # large star: each larger neighbour of a node is linked to the node's least neighbour (itself included)
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # small star: a node and its smaller neighbours are linked to the least of them
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        edges = C.cut(small, "edges")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    return edges.select(F.col("u").alias("id"), F.col("v").alias("comp")).unionAll(edges.select(F.col("v").alias("id"), F.col("v").alias("comp")).distinct())


def rare_shingles(docs: DataFrame, ids: DataFrame, k: int, text: str) -> DataFrame:
    """id, g, f: shingles of the documents in ids that at most RARE of them have, and how many do."""
    schema = pa.schema([("id", pa.int64()), ("g", pa.int64())])

    def run(batches):
        for x in C.pieces(batches, text):
            sets = shingle_sets(C.field(x, text), k)
            yield C.batch(schema, id=np.repeat(C.field(x, "id").to_numpy(), [len(v) for v in sets]), g=np.concatenate(sets).view(np.int64) if sets else np.zeros(0, np.int64))

    own = C.narrowed(docs.select(F.col("doc_id").cast("long").alias("id"), text), "id", ids).join(ids, "id", "left_semi")
    rows = C.cut(own.mapInArrow(run, "id long, g long").distinct(), "shingles")
    few = rows.groupBy("g").agg(F.count("*").alias("f")).where(F.col("f") <= RARE)
    return C.cut(rows.join(few, "g").select("id", "g", "f"), "rare")


def across(now: DataFrame, reps: DataFrame, rare: DataFrame, threshold: int) -> DataFrame:
    """now: cell, band, id, own, at, comp, big. a, b: pairs of different components that share a cell and may reach the threshold without a
    shared rare shingle, each from the first band that it shares and the cell of its larger size class, if their bits don't differ
    too much. A side of each pair lies outside the cell's largest component."""

    def bands(batches):
        for x in batches:
            if x.num_rows:
                h = band_hashes(C.raw_binary(C.field(x, "sig"))[0], x.num_rows).astype(np.uint32)
                yield pa.RecordBatch.from_arrays([C.field(x, "id"), pa.array([r.tobytes() for r in h], pa.binary()), C.field(x, "n"), C.field(x, "w1"), C.field(x, "w2")], names=["id", "bands", "n", "w1", "w2"])

    # rows with so many rare shingles that no partner of any size is left don't go in at all
    common = F.col("n") - F.coalesce("r", F.lit(0))
    own = reps.join(now.select("id").distinct(), "id", "left_semi").join(rare.groupBy("id").agg(F.count("*").alias("r")), "id", "left").withColumn("common", common)
    own = own.where(F.col("common") * 100 >= F.col("n") * threshold)
    own = own.select("id", "sig", "n", "w1", "w2").mapInArrow(bands, "id long, bands binary, n long, w1 long, w2 long").join(own.select("id", "common"), "id")
    rows = C.cut(now.join(own, "id"), "across")
    x, y = rows.where("comp <> big").alias("x"), rows.alias("y")
    first = F.expr("NOT exists(sequence(0, x.band), i -> i < x.band AND substring(x.bands, 4 * i + 1, 4) = substring(y.bands, 4 * i + 1, 4))")
    differ = F.bit_count(F.col("x.w1").bitwiseXOR(F.col("y.w1"))) + F.bit_count(F.col("x.w2").bitwiseXOR(F.col("y.w2")))
    needs = threshold * (F.col("x.n") + F.col("y.n"))
    ok = (
        (F.col("x.cell") == F.col("y.cell")) & (F.col("x.comp") != F.col("y.comp")) & ((F.col("y.comp") == F.col("y.big")) | (F.col("x.id") < F.col("y.id")))
        & (F.col("x.at") == F.greatest("x.own", "y.own")) & (F.least("x.common", "y.common") * (100 + threshold) >= needs)
        & (differ <= most_differing_bits(threshold / 100)) & first
    )
    return x.join(y, ok).select(F.least("x.id", "y.id").alias("a"), F.greatest("x.id", "y.id").alias("b")).distinct()


def clusters(docs: DataFrame, k: int = WORDS, threshold: int = THRESHOLD, text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs (doc_id, text). All Python steps run before this returns; meanwhile Arrow batches
    are of BATCH_ROWS rows at most, since rows of pairs carry two texts."""
    conf, name = docs.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    rows = conf.get(name)
    conf.set(name, str(min(BATCH_ROWS, int(rows)) if int(rows) > 0 else BATCH_ROWS))
    try:
        return _clusters(docs, k, threshold, text)
    finally:
        conf.set(name, rows)


def _clusters(docs: DataFrame, k: int, threshold: int, text: str) -> DataFrame:
    docs = C.columns_only(docs, "doc_id", text)
    sketch = C.cut(sketches(docs, k, text), "sketches")
    classes = C.cut(sketch.where("n > 0").groupBy("c1", "c2").agg(F.min("doc_id").alias("id")), "classes")
    reps = C.cut(
        sketch.where("n > 0").withColumnRenamed("doc_id", "id").join(classes, ["c1", "c2", "id"]).select("id", "c1", "c2", "n", "sig", "w1", "w2").dropDuplicates(["c1", "c2"]), "reps"
    )
    rows = buckets(reps)
    shared = rows.groupBy("bucket").agg(F.count("*").alias("k")).where("k > 1").select("bucket")
    cell = cells(rows.join(shared, "bucket"), threshold)
    lead = cell.groupBy("cell").agg(F.max(F.struct("mass", (-F.col("id")).alias("id"))).alias("m")).select("cell", (-F.col("m.id")).alias("lead"))
    met = C.cut(cell.join(lead, "cell").where("id <> lead").select(F.least("id", "lead").alias("a"), F.greatest("id", "lead").alias("b")).distinct(), "pairs")

    def linked(pairs: DataFrame) -> DataFrame:
        return C.cut(verified(C.cut(survivors(pairs, reps, threshold), "survivors"), docs, k, threshold, text), "links")

    links = linked(met)
    comp = C.cut(components(links), "components")
    now = C.cut(cell.select("cell", "band", "id", "own", "at").join(comp, "id", "left").withColumn("comp", F.coalesce("comp", "id")), "named")
    part = now.groupBy("cell", "comp").agg(F.count("*").alias("k"))
    split = part.groupBy("cell").agg(F.count("*").alias("comps"), F.max(F.struct("k", "comp")).alias("m")).where("comps > 1")
    now = C.cut(now.join(split.select("cell", F.col("m.comp").alias("big")), "cell"), "open")
    if not now.isEmpty():
        ids = C.cut(now.select("id", "comp").distinct(), "ids")
        rare = rare_shingles(docs, ids.select("id"), k, text)
        group = rare.where("f > 1").join(ids, "id")
        x, y = group.alias("x"), group.alias("y")
        sharing = x.join(y, (F.col("x.g") == F.col("y.g")) & (F.col("x.id") < F.col("y.id")) & (F.col("x.comp") != F.col("y.comp"))).select(F.col("x.id").alias("a"), F.col("y.id").alias("b"))
        more = sharing.distinct().unionAll(across(now, reps, rare, threshold)).distinct().join(met, ["a", "b"], "left_anti")
        found = linked(C.cut(more, "pairs"))
        if not found.isEmpty():
            comp = C.cut(components(links.unionAll(found)), "components")
    named = classes.join(comp, "id", "left").select("c1", "c2", F.coalesce("comp", "id").alias("component_id"))
    out = sketch.select("doc_id", "n", "c1", "c2")
    return out.where("n > 0").join(named, ["c1", "c2"]).select("doc_id", F.col("n").alias("n_shingles"), "component_id").unionAll(
        out.where("n = 0").select("doc_id", "n", F.col("doc_id").alias("component_id"))
    )


def op6_minhash(spark, sf_dir: str) -> DataFrame:
    out = clusters(C.table(spark, sf_dir, "documents"), k=4)
    return out.select("doc_id", "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))


def oracle(k: int = 4, threshold: int = THRESHOLD) -> str:
    return f"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, hash(array_to_string(w[i : i + {k} - 1], ' ')) AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {k} + 1, 1) + 1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS m FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * m >= {threshold} * (x.n + y.n - m)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r AS (SELECT doc_id, doc_id AS c FROM w UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.doc_id),
c AS (SELECT doc_id, min(c) AS c FROM r GROUP BY doc_id)
SELECT w.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, c.c AS component_id, w.doc_id = c.c AS kept FROM w JOIN c ON c.doc_id = w.doc_id LEFT JOIN n ON n.doc_id = w.doc_id"""
