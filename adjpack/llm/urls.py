"""URL filter by empirical-Bayes reputation of hosts, with explicit rules before it.

Labelled outcomes of pages (bad or not) are counted by host. The share of bad pages of a suffix is shrunk towards the share of all,
a registered domain's towards its suffix, a host's towards its domain: each level is a beta-binomial whose prior mean is
the posterior mean above it and whose strength comes from the spread between that level's units (an intra-class
correlation). A host is blocked if the lower bound of its posterior, the beta distribution's quantile at MISS, exceeds LIMIT: that is, if its
probability of a share up to LIMIT is below MISS. That probability is an integral over the log-odds, where the density is smooth for all
parameters: a sum over POINTS steps of 1/STEPS standard deviations on each side of its mode. A host without outcomes
gets the posterior of its domain or suffix if they have some, else the overall prior.

Edge cases: null urls and urls without `://` have an empty host and path, no rule, and are allowed unless outcomes of such
urls block them; hosts that are numbers are their own domain; repeated rows are judged alike; without outcomes everything is allowed
but for rules.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

#: The rules of the contract, as (verdict, host, path prefix).
RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
#: Suffixes of two labels that count as one; extend it with a full list where that is at hand.
DOUBLE_SUFFIXES = ("co.uk", "org.uk", "ac.uk", "gov.uk", "com.au", "net.au", "org.au", "co.nz", "co.jp", "com.br", "co.in", "co.za")
MISS, LIMIT, LEAST, MOST = 0.05, 0.35, 1.0, 1000.0
STEPS, POINTS = 16, 192
_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url) -> F.Column:
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), "://([^/?#]*)", 1), _UP, _LOW)


def path_of(url) -> F.Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), "://[^/?#]*([^?#]*)", 1)


def levels(df: DataFrame) -> DataFrame:
    """Adds domain and suffix for host."""
    bare = F.regexp_replace(F.regexp_replace("host", "^[^@]*@", ""), ":[0-9]*$", "")
    two, one, three = F.substring_index(bare, ".", -2), F.substring_index(bare, ".", -1), F.substring_index(bare, ".", -3)
    number = bare.rlike("^[0-9.]+$")
    double = two.isin(*DOUBLE_SUFFIXES)
    return df.withColumn("domain", F.when(number, bare).when(double, three).otherwise(two)).withColumn("suffix", F.when(number, bare).when(double, two).otherwise(one))


def rule_of(host, path, rules=RULES) -> tuple[F.Column, F.Column]:
    """Text and verdict of the longest rule that fits; the rules are literals in the plan."""
    text = verdict = F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):  # the longest is asked first
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        text, verdict = F.when(fits, F.lit(h + p)).otherwise(text), F.when(fits, F.lit(v)).otherwise(verdict)
    return text, verdict


def below_sql(m: str, w: str, dialect: str = "spark", limit: float = LIMIT) -> str:
    """Probability of a share up to limit under the beta distribution of mean m and weight w (both of its parameters together), as SQL."""
    a, b = f"(({m}) * ({w}))", f"((1 - ({m})) * ({w}))"
    sd = f"sqrt(1 / {a} + 1 / ({a} * {a}) + 1 / {b} + 1 / ({b} * {b}))"
    z = f"(ln({a} / {b}) + {sd} * i / {STEPS})"
    dense = lambda z: f"({a} * (least({z}, 0) - ln(1 + exp(-abs({z})))) - {b} * (greatest({z}, 0) + ln(1 + exp(-abs({z})))))"
    rel = f"exp({dense(z)} - {dense(f'ln({a} / {b})')})"
    part = f"least(1, greatest(0, 0.5 + ({math.log(limit / (1 - limit))!r} - {z}) * {STEPS} / {sd}))"
    if dialect == "spark":
        total = lambda x: f"aggregate(sequence(-{POINTS}, {POINTS}), 0D, (s, i) -> s + {x})"
    else:
        total = lambda x: f"list_sum(list_transform(range(-{POINTS}, {POINTS + 1}), lambda i: {x}))"
    return f"({total(f'{rel} * {part}')} / {total(rel)})"


def strength(units: DataFrame, prior: str) -> DataFrame:
    """One row, s: how many outcomes the prior is worth, from units with counts n and k and a prior mean each."""
    n, k, m = F.col("n"), F.col("k"), F.col(prior)
    g = units.where("n > 0").agg(
        F.count("*").alias("u"), F.sum(n).alias("N"), (F.sum(n) - F.sum(n * n) / F.sum(n)).alias("d"),
        F.sum(n * (k / n - m) * (k / n - m)).alias("b"), F.sum(k * (1 - k / n)).alias("w"),
    )
    msb, msw = F.col("b") / F.greatest(F.col("u") - 1, F.lit(1)), F.col("w") / F.greatest(F.col("N") - F.col("u"), F.lit(1))
    n0 = F.col("d") / F.greatest(F.col("u") - 1, F.lit(1))
    rho = (msb - msw) / F.nullif(msb + (n0 - 1) * msw, F.lit(0.0))
    return g.select(F.when(F.coalesce(rho, F.lit(0.0)) <= 0, MOST).otherwise(F.least(F.lit(MOST), F.greatest(F.lit(LEAST), (1 - rho) / rho))).alias("s"))


def reputation(outcomes: DataFrame) -> DataFrame:
    """outcomes: host, bad (0 or 1). level, name, n, mean, below for each host, domain and suffix; unseen hosts fall back to the latter.
    below: the probability that the share of bad pages is LIMIT at most. Counts are summed before the shuffle; levels are summed from hosts."""
    hosts = C.cut(levels(outcomes.groupBy("host").agg(F.count("*").cast("double").alias("n"), F.sum("bad").cast("double").alias("k"))), "hosts")
    up = lambda df, *by: df.groupBy(*by).agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    suffixes, domains = up(hosts, "suffix"), up(hosts, "suffix", "domain")
    # the means of all, of suffixes and of domains, each shrunk towards the one before; single rows are joined to all
    top = hosts.agg(((F.sum("k") + 0.5) / (F.sum("n") + 1)).alias("m0"))
    post = lambda m: (F.col("k") + F.col("s") * F.col(m)) / (F.col("n") + F.col("s"))
    a = suffixes.crossJoin(F.broadcast(top))
    a = a.crossJoin(F.broadcast(strength(a, "m0"))).withColumn("m1", post("m0"))
    b = domains.join(a.select("suffix", "m1"), "suffix")
    b = b.crossJoin(F.broadcast(strength(b, "m1"))).withColumn("m2", post("m1"))
    c = hosts.join(b.select("suffix", "domain", "m2"), ["suffix", "domain"])
    c = c.crossJoin(F.broadcast(strength(c, "m2"))).withColumn("m3", post("m2"))
    row = lambda df, level, m: df.select(F.lit(level).alias("level"), F.col(level).alias("name"), "n", F.col(m).alias("mean"), F.expr(below_sql(m, "n + s")).alias("below"))
    return row(c, "host", "m3").unionByName(row(b, "domain", "m2")).unionByName(row(a, "suffix", "m1"))


def judge(pages: DataFrame, outcomes: DataFrame, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict for each row of pages (page_id, url)."""
    rep = C.cut(reputation(outcomes), "reputation")
    p = levels(C.columns_only(pages, "page_id", "url").select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path")))
    # verdicts of hosts, in a table of hosts: pages are joined once, on host
    seen = p.groupBy("host", "domain", "suffix").agg(F.count("*").alias("pages"))
    for level in ("host", "domain", "suffix"):
        one = rep.where(F.col("level") == level).select(F.col("name").alias(level), F.col("below").alias(f"{level}_below"))
        seen = seen.join(one, level, "left")
    seen = seen.select("host", F.when(F.coalesce("host_below", "domain_below", "suffix_below", F.lit(1.0)) < MISS, "block").otherwise("allow").alias("by_method"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    return p.select("page_id", "host", "path").join(seen, "host").select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, F.col("by_method")).alias("verdict"))


def op4_url_filter(spark, sf_dir: str) -> DataFrame:
    """Outcomes: the label of the same id, bad if it is toxic or of low quality."""
    pages, labels = C.table(spark, sf_dir, "pages"), C.table(spark, sf_dir, "labels")
    bad = labels.select(F.col("doc_id").alias("page_id"), ((F.col("toxic") == 1) | (F.col("quality") == 0)).cast("int").alias("bad")).where("bad is not null")
    outcomes = pages.select("page_id", host_of(F.col("url")).alias("host")).join(bad, "page_id").select("host", "bad")
    return judge(pages, outcomes)


def oracle() -> str:
    cases = sorted(RULES, key=lambda r: -len(r[1] + r[2]))
    fits = lambda h, p: f"(p.host = '{h}' OR ends_with(p.host, '.{h}')) AND starts_with(path, '{p}')"
    rule = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN '{h}{p}'" for _, h, p in cases) + " END"
    verdict = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN '{v}'" for v, h, p in cases) + " END"
    doubles = ", ".join(f"'{x}'" for x in DOUBLE_SUFFIXES)

    def s(name: str, frm: str, m: str) -> str:
        return f"""{name}g AS (SELECT count(*) AS u, sum(n) AS big, sum(n) - sum(n * n) / sum(n) AS d, sum(n * (k / n - {m}) * (k / n - {m})) AS b, sum(k * (1 - k / n)) AS w FROM {frm} WHERE n > 0),
{name}r AS (SELECT (b / greatest(u - 1, 1) - w / greatest(big - u, 1)) / nullif(b / greatest(u - 1, 1) + (d / greatest(u - 1, 1) - 1) * (w / greatest(big - u, 1)), 0) AS rho FROM {name}g),
{name}_str AS (SELECT CASE WHEN coalesce(rho, 0) <= 0 THEN {MOST} ELSE least({MOST}, greatest({LEAST}, (1 - rho) / rho)) END AS s FROM {name}r)"""

    below = lambda m: below_sql(m, "n + s", "duckdb")
    return f"""WITH p0 AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '://([^/?#]*)', 1), '{_UP}', '{_LOW}') AS host, regexp_extract(coalesce(url, ''), '://[^/?#]*([^?#]*)', 1) AS path FROM pages),
p1 AS (SELECT *, regexp_replace(regexp_replace(host, '^[^@]*@', ''), ':[0-9]*$', '') AS bare FROM p0),
p2 AS (SELECT *, string_split(bare, '.') AS l FROM p1),
p3 AS (SELECT *, array_to_string(l[-1:], '.') AS one, array_to_string(l[-2:], '.') AS two, array_to_string(l[-3:], '.') AS three, regexp_matches(bare, '^[0-9.]+$') AS num FROM p2),
p AS (SELECT page_id, host, path, CASE WHEN num THEN bare WHEN two IN ({doubles}) THEN three ELSE two END AS domain, CASE WHEN num THEN bare WHEN two IN ({doubles}) THEN two ELSE one END AS suffix FROM p3),
o AS (SELECT host, domain, suffix, CAST((toxic = 1 OR quality = 0) AS INT) AS bad FROM p JOIN labels ON doc_id = page_id WHERE (toxic = 1 OR quality = 0) IS NOT NULL),
h AS (SELECT host, domain, suffix, CAST(count(*) AS DOUBLE) AS n, CAST(sum(bad) AS DOUBLE) AS k FROM o GROUP BY ALL),
t AS (SELECT (sum(k) + 0.5) / (sum(n) + 1) AS m0 FROM h),
a0 AS (SELECT suffix, sum(n) AS n, sum(k) AS k, any_value(m0) AS m0 FROM h, t GROUP BY suffix),
{s("a", "a0", "m0")},
a AS (SELECT *, (k + s * m0) / (n + s) AS m1 FROM a0, a_str),
b0 AS (SELECT suffix, domain, sum(h.n) AS n, sum(h.k) AS k, any_value(m1) AS m1 FROM h JOIN a USING (suffix) GROUP BY suffix, domain),
{s("b", "b0", "m1")},
b AS (SELECT *, (k + s * m1) / (n + s) AS m2 FROM b0, b_str),
c0 AS (SELECT h.*, m2 FROM h JOIN b USING (suffix, domain)),
{s("c", "c0", "m2")},
c AS (SELECT *, (k + s * m2) / (n + s) AS m3 FROM c0, c_str)
SELECT page_id, p.host, path, {rule} AS rule, coalesce({verdict}, CASE WHEN coalesce(c.bb, b.bb, a.bb, 1) < {MISS} THEN 'block' ELSE 'allow' END) AS verdict
FROM p LEFT JOIN (SELECT host, {below("m3")} AS bb FROM c) c ON c.host = p.host LEFT JOIN (SELECT domain, {below("m2")} AS bb FROM b) b ON b.domain = p.domain LEFT JOIN (SELECT suffix, {below("m1")} AS bb FROM a) a ON a.suffix = p.suffix"""
