"""Mixing sources to target weights by temperature; DataFrame functions only.

Source i with a share p_i of all tokens gets the weight p_i^a / sum p_j^a. The exponent a is found by bisection, several
halvings at a time (SECTIONS points a round): the largest a whose weights have the target entropy, or, where rarer
sources would be repeated more than max_repeats times, the smallest a that keeps to that limit. Only sums over sources are
taken in a round; the driver sees the bracket.

A source's budget is its weight times the total budget. Its documents lie in blocks by the hash of doc_id. Whole epochs repeat all
blocks; of the last epoch the blocks that fit are taken, and of the block on the edge the documents that fit, found by sums over its 4,096 parts
and then within one part, so that no task orders a whole block of a hot source. Blocks
are permuted anew in each epoch, and documents within blocks; sorting by order_key gives the mixed stream.

Tokens are counted as white-space-delimited words, whatever the white space between them. Edge cases: a null source is a source of its own, named
by null; null, empty and blank texts have no tokens and are not emitted; with no tokens at all the result is empty; repeated rows count and are emitted
as often; ties in the order of a block go by doc_id.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common as C

ENTROPY_SHARE, MAX_REPEATS, SEED = 0.97, 4.0, 11
A_MAX, SECTIONS, ROUNDS = 8.0, 16, 4
BLOCK_HEX = 3  # 4,096 blocks of a source


def tokens(text) -> F.Column:
    """Runs of anything but ASCII white space; 0 for null, empty and blank text."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^ \t-\r]+")), F.lit(0)).cast("long")


def exponent(totals: DataFrame, budget: float, entropy_share: float = ENTROPY_SHARE, max_repeats: float = MAX_REPEATS) -> float:
    """totals: one row for each source with its tokens t > 0, written out already."""
    n, total = totals.agg(F.count("*"), F.sum("t")).first()
    if not n:
        return 1.0
    target = entropy_share * math.log(n)
    logs = totals.select(F.log(F.col("t") / F.lit(float(total))).alias("l"))
    e, r = (0.0, A_MAX), (0.0, A_MAX)
    for _ in range(ROUNDS):
        points = {x: None for lo, hi in (e, r) for x in grid(lo, hi)}
        at = F.explode(F.array(*[F.lit(x) for x in points])).alias("a")
        z = F.sum(F.exp(F.col("a") * F.col("l")))
        u = F.sum(F.exp(F.col("a") * F.col("l")) * F.col("l"))
        top = F.max(F.exp((F.col("a") - 1) * F.col("l")))
        got = {x["a"]: (x["h"], x["m"]) for x in logs.select("l", at).groupBy("a").agg((F.log(z) - F.col("a") * u / z).alias("h"), (top / z * F.lit(budget / total)).alias("m")).collect()}
        e = narrowed(e, lambda a: got[a][0] >= target - 1e-12)
        r = narrowed(r, lambda a: got[a][1] > max_repeats)
    ae = e[0]
    ar = 0.0 if r == (0.0, 0.0) else r[1]
    return max(ae, ar)


def grid(lo: float, hi: float) -> list[float]:
    return [lo + (hi - lo) * i / SECTIONS for i in range(SECTIONS + 1)]


def narrowed(b: tuple[float, float], holds) -> tuple[float, float]:
    """The section of b at whose left end holds() is true and at whose right end it is false; it is true up to some point."""
    g = grid(*b)
    i = next((i for i, a in enumerate(g) if not holds(a)), None)
    return (g[-1], g[-1]) if i is None else (g[0], g[0]) if i == 0 else (g[i - 1], g[i])


def mix(docs: DataFrame, budget_share: float = 1.0, entropy_share: float = ENTROPY_SHARE, max_repeats: float = MAX_REPEATS, seed: int = SEED) -> DataFrame:
    """One row for each emitted copy of a document: doc_id, source, n_tokens, epoch, block, order_key.
    budget_share: tokens to emit, as a share of all tokens."""
    key = F.md5(F.concat(F.col("doc_id").cast("string"), F.lit(f":{seed}")))
    rows = C.cut(
        C.columns_only(docs, "doc_id", "text", "source").select("doc_id", "source", tokens(F.col("text")).alias("n_tokens"), key.alias("k")).where("n_tokens > 0"), "mix"
    ).withColumn("block", F.substring("k", 1, BLOCK_HEX))
    name = F.coalesce(F.concat(F.lit("="), "source"), F.lit("null"))  # null as a key of joins
    rows = rows.withColumn("s", name)
    blocks = C.cut(rows.groupBy("s", "block").agg(F.sum("n_tokens").alias("t")), "mix-blocks")
    totals = C.cut(blocks.groupBy("s").agg(F.sum("t").alias("t")), "mix-sources")
    total = totals.agg(F.sum("t")).first()[0] or 0
    budget = budget_share * total
    a = exponent(totals, budget, entropy_share, max_repeats)
    z = totals.agg(F.sum(F.exp(F.lit(a) * F.log(F.col("t") / F.lit(float(max(total, 1))))))).first()[0] or 1.0
    weight = F.exp(F.lit(a) * F.log(F.col("t") / F.lit(float(max(total, 1))))) / F.lit(z)
    plan = totals.select("s", F.floor(weight * F.lit(budget)).alias("b"), F.col("t").alias("all_t"))
    plan = plan.select("s", F.expr("b div all_t").alias("full"), F.expr("b % all_t").alias("rest"))
    before = F.coalesce(F.sum("t").over(Window.partitionBy("s").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    state = (
        blocks.join(plan, "s").withColumn("before", before)
        .select("s", "block", "full", (F.col("rest") - F.col("before")).alias("room"), "t")
        .select("s", "block", "full", "room", F.expr("CASE WHEN room >= t THEN 1 WHEN room > 0 THEN 2 ELSE 0 END").alias("state"))
    )
    dealt = rows.join(state, ["s", "block"])
    edge = dealt.where("state = 2").withColumn("part", F.substring("k", 1, 2 * BLOCK_HEX))
    parts = edge.groupBy("s", "block", "part").agg(F.sum("n_tokens").alias("t"))  # 4,096 rows a source at most
    parts = parts.select("s", "part", F.coalesce(F.sum("t").over(Window.partitionBy("s", "block").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    within = F.sum("n_tokens").over(Window.partitionBy("s", "part").orderBy("k", "doc_id").rowsBetween(Window.unboundedPreceding, 0))
    edge = edge.join(parts, ["s", "part"]).withColumn("cum", F.col("before") + within)
    edge = edge.withColumn("copies", F.col("full") + F.when(F.col("cum") <= F.col("room"), 1).otherwise(0)).drop("cum", "part", "before")
    sure = dealt.where("state <> 2").withColumn("copies", F.col("full") + F.col("state"))
    out = sure.unionByName(edge).where("copies > 0").withColumn("epoch", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))))
    of = lambda *c: F.substring(F.md5(F.concat_ws(":", *c)), 1, 8)
    e = F.col("epoch").cast("string")
    order = F.concat(F.lpad(e, 4, "0"), F.lit("-"), of(F.col("s"), F.col("block"), e), F.lit("-"), of(F.col("doc_id").cast("string"), e))
    return out.select("doc_id", "source", "n_tokens", "epoch", "block", order.alias("order_key"))


def op3_mixing(spark, sf_dir: str) -> DataFrame:
    return mix(C.table(spark, sf_dir, "documents"))


def oracle() -> str:
    """The same in DuckDB: rounds of sections as a chain of CTEs."""
    step = []
    for i in range(ROUNDS):
        for k, ok in (("e", "h >= (SELECT target FROM n) - 1e-12"), ("r", f"m <= {MAX_REPEATS}")):
            good = ok if k == "e" else f"NOT ({ok})"
            prev = f"{k}{i}"
            step.append(f"""{k}g{i} AS (SELECT i, lo + (hi - lo) * i / {SECTIONS} AS a FROM {prev}, range(0, {SECTIONS + 1}) x(i)),
{k}v{i} AS (SELECT i, a, ln(sum(exp(a * l))) - a * sum(exp(a * l) * l) / sum(exp(a * l)) AS h, max(exp((a - 1) * l)) / sum(exp(a * l)) AS m FROM {k}g{i}, logs GROUP BY i, a),
{k}f{i} AS (SELECT min(i) AS f FROM {k}v{i} WHERE NOT ({good})),
{k}{i + 1} AS (SELECT CASE WHEN f IS NULL THEN max(a) WHEN f = 0 THEN min(a) ELSE max(a) FILTER (i = f - 1) END AS lo,
 CASE WHEN f IS NULL THEN max(a) WHEN f = 0 THEN min(a) ELSE max(a) FILTER (i = f) END AS hi FROM {k}g{i}, {k}f{i} GROUP BY f)""")
    return f"""WITH rws AS (SELECT doc_id, source, s, n_tokens, k, substr(k, 1, {BLOCK_HEX}) AS block FROM (SELECT doc_id, source, coalesce('=' || source, 'null') AS s,
 len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS n_tokens,
 md5(CAST(doc_id AS VARCHAR) || ':{SEED}') AS k FROM documents) WHERE n_tokens > 0),
blocks AS (SELECT s, block, CAST(sum(n_tokens) AS BIGINT) AS t FROM rws GROUP BY s, block),
tot AS (SELECT s, CAST(sum(t) AS BIGINT) AS t FROM blocks GROUP BY s),
n AS (SELECT {ENTROPY_SHARE} * ln(count(*)) AS target, CAST(sum(t) AS DOUBLE) AS total FROM tot),
logs AS (SELECT ln(t / (SELECT total FROM n)) AS l FROM tot),
e0 AS (SELECT CAST(0 AS DOUBLE) AS lo, CAST({A_MAX} AS DOUBLE) AS hi), r0 AS (SELECT CAST(0 AS DOUBLE) AS lo, CAST({A_MAX} AS DOUBLE) AS hi),
{",".join(step)},
ex AS (SELECT greatest(e{ROUNDS}.lo, CASE WHEN r{ROUNDS}.lo = 0 AND r{ROUNDS}.hi = 0 THEN 0 ELSE r{ROUNDS}.hi END) AS a FROM e{ROUNDS}, r{ROUNDS}),
z AS (SELECT sum(exp((SELECT a FROM ex) * l)) AS z FROM logs),
pln AS (SELECT s, t AS all_t, CAST(floor(exp((SELECT a FROM ex) * ln(t / (SELECT total FROM n))) / (SELECT z FROM z) * (SELECT total FROM n)) AS BIGINT) AS b FROM tot),
st AS (SELECT blocks.s, block, b // all_t AS full_n, b % all_t - coalesce(sum(t) OVER (PARTITION BY blocks.s ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS room, t FROM blocks JOIN pln ON pln.s = blocks.s),
d AS (SELECT rws.*, full_n, room, t, sum(n_tokens) OVER (PARTITION BY rws.s, rws.block ORDER BY k, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS cum FROM rws JOIN st ON st.s = rws.s AND st.block = rws.block),
c AS (SELECT *, CAST(full_n + CASE WHEN room >= t THEN 1 WHEN room > 0 AND cum <= room THEN 1 ELSE 0 END AS BIGINT) AS copies FROM d),
o AS (SELECT *, unnest(range(1, copies + 1)) AS epoch FROM c WHERE copies > 0)
SELECT doc_id, source, CAST(n_tokens AS BIGINT) AS n_tokens, epoch, block,
 lpad(CAST(epoch AS VARCHAR), 4, '0') || '-' || substr(md5(s || ':' || block || ':' || CAST(epoch AS VARCHAR)), 1, 8) || '-' || substr(md5(CAST(doc_id AS VARCHAR) || ':' || CAST(epoch AS VARCHAR)), 1, 8) AS order_key FROM o"""
