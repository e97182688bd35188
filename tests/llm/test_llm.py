"""The text operators against brute force, round trips and edge cases; the pipeline stage by stage."""

import hashlib
import random
import re
from collections import defaultdict

import duckdb
import numpy as np
import pyarrow as pa
import pytest

from adjpack.llm import common as C
from adjpack.llm import decontaminate, exactdup, htmltext, language, mixing, neardup, quality, queries, tokencount, toxicity, urls

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def llm(spark):
    return C.ship(spark)


def docs_of(spark, texts, **more):
    rows = [(i, t, more.get("lang", ["en"] * len(texts))[i], more.get("source", ["s"] * len(texts))[i], len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def clashing(df):
    """The same rows with extra columns, some of whose names clash in other letters."""
    from pyspark.sql import functions as F

    return df.select("*", F.lit(1).alias("DOC_ID"), F.lit("x").alias("Text"), F.lit(0.5).alias("score"), F.lit("q").alias("Lang_Pred"))


def con(sf=SF):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return c


def norm(v):
    return repr(v) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_against_duckdb(llm, name):
    df = queries.queries()[name](llm, SF)
    got = df.collect()
    cur = con().execute(queries.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == sorted(df.columns)
    assert sorted(tuple(norm(r[c]) for c in sorted(cols)) for r in got) == sorted(tuple(norm(r[cols.index(c)]) for c in sorted(cols)) for r in cur.fetchall())


# ---------------------------------------------------------------- words

def test_words_and_pieces():
    texts = ["  Ab c\td", None, "", "é-Ü 1", "x" * 50]
    w = C.Words(pa.array(texts), C.BY_SPACE)
    got = [[w.uniq[c].as_py() for c in w.codes[a:b]] for a, b in zip(w.offs, w.offs[1:])]
    assert got == [["ab", "c", "d"], [], [], ["é-Ü", "1"], ["x" * 50]]
    b = pa.RecordBatch.from_pydict({"t": pa.array(texts)})
    assert [r for p in C.pieces([b], "t", 4) for r in p.to_pydict()["t"]] == texts
    assert [p.num_rows for p in C.pieces([b], "t", 10_000)] == [5]


# ---------------------------------------------------------------- 1 language

def naive_phrases(sample: str, text: str, segment: int) -> int:
    n = 0
    for a in range(0, len(text), segment):
        part, i = text[a : a + segment], 0
        while i < len(part):
            j = i + 1
            while j <= len(part) and part[i:j] in sample:
                j += 1
            i = max(i + 1, j - 1)
            n += 1
    return n


def test_cross_parsing_equals_naive(monkeypatch):
    rng = random.Random(3)
    monkeypatch.setattr(language, "SEGMENT", 37)
    samples = {k: ["".join(rng.choice(a) for _ in range(300)) for _ in range(3)] for k, a in (("x", "abcd e"), ("y", "bcde f"))}
    m = language.CrossParser(samples)
    texts = ["".join(rng.choice("abcdefg! ") for _ in range(rng.randint(0, 200))) for _ in range(60)]
    counts, size, _ = m.phrases(texts)
    for j, k in enumerate(m.langs):
        parts = []
        for t in samples[k]:
            parts += [*language.symbols_of(t, m.table).tolist(), 0]
        sample = "".join(map(chr, parts))
        for i, t in enumerate(texts):
            s = "".join(map(chr, language.symbols_of(t, m.table).tolist()))
            if any(ch != "\0" for ch in s):
                assert counts[i, j] == naive_phrases(sample, s, 37)


def test_language_held_out(llm):
    sf = "/root/testdata/sf0.01"
    got = language.op1_language_id(llm, sf).join(llm.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) > 0.97 * len(got)
    assert all(0 <= r["score"] <= 1 for r in got)


def test_language_edges(llm):
    texts = ["the cat and the hat", None, "", "123 !!", "der hund und die katze", "the " * 40_000, "the cat and the hat"]
    d = docs_of(llm, texts, lang=["en", "en", "de", "en", "de", "en", None])
    m = language.fit(d)
    out = {r["doc_id"]: r for r in language.identify(clashing(d), m).collect()}
    assert [out[i]["lang_pred"] for i in range(7)] == ["en", "und", "und", "und", "de", "en", "en"]
    assert out[0]["score"] == out[6]["score"] and out[1]["score"] == 0
    assert sorted(r["doc_id"] for r in language.accepts(d, m).collect()) == [0, 4, 5, 6]
    empty = language.fit(d.where("false"))
    assert language.accepts(d, empty).count() == 7  # nothing learnt, nothing rejected
    assert {r["lang_pred"] for r in language.identify(d, empty).collect()} == {"und"}
    assert language.identify(d.where("false"), m).count() == 0


def test_many_languages_and_large_scripts(llm):
    """Each language of hundreds is learnt, and texts of scripts with thousands of letters, also beyond U+20000, differ."""
    rng = random.Random(8)
    scripts = {"zh": (0x4E00, 3000), "ko": (0xAC00, 3000), "ext": (0x20000, 3000), "el": (0x3B1, 24)}
    word = {k: ["".join(chr(a + rng.randrange(n)) for _ in range(3)) for _ in range(80)] for k, (a, n) in scripts.items()}
    texts, lang = [], []
    for k in scripts:
        for _ in range(12):
            texts.append("".join(rng.choice(word[k]) for _ in range(60)))
            lang.append(k)
    for i in range(300):  # as many more, each with an own word
        texts.append(f"{'xyzuvw'[i % 6]}{'abcdefghij'[i // 10 % 10]}{'klmnopqrst'[i // 100]}q{'abcdefghij'[i % 10]} " * 30)
        lang.append(f"x{i:03}")
    d = docs_of(llm, texts, lang=lang)
    m = language.fit(d)
    assert len(m.langs) == 304 and len(set(m.langs)) == 304
    got = [r["lang_pred"] for r in language.identify(d, m).orderBy("doc_id").collect()]
    assert got[:48] == lang[:48] and sum(a == b for a, b in zip(got, lang)) > 0.95 * len(lang)
    assert language.even_shares([5, 100, 40, 100], 150) == [5, 52, 40, 53] and sum(language.even_shares([3, 3], 100)) == 6
    # what no learnt language explains isn't accepted
    few = language.fit(d.where("lang = 'el'"))
    assert [r["doc_id"] for r in language.accepts(d.where("doc_id < 48"), few).orderBy("doc_id").collect()] == list(range(36, 48))


# ---------------------------------------------------------------- 2 toxicity, 10 quality

@pytest.mark.parametrize("op, label, least", [(toxicity.op2_toxicity, "toxic", 0.85), (quality.op10_quality, "quality", 0.97)])
def test_classifiers_held_out(llm, op, label, least):
    sf = "/root/testdata/sf0.1"
    got = op(llm, sf).join(llm.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").toPandas()
    rank, n1 = got["score"].rank(), (got[label] == 1).sum()
    auc = (rank[got[label] == 1].sum() - n1 * (n1 + 1) / 2) / (n1 * (len(got) - n1))
    assert auc > least
    assert (got["predicted"] == got[label]).mean() > 0.95
    assert got["score"].between(0, 1).all()


def test_classifier_edges(llm):
    from pyspark.sql import functions as F

    texts = ["nice words here indeed", "BAD!! BAD!! stupid words", None, "", "nice words here indeed", "word " * 50_000, "…"]
    d = docs_of(llm, texts)
    labels = llm.createDataFrame([(0, 1, 0), (1, 0, 1), (2, None, None)], "doc_id long, quality int, toxic int")
    for fit in (toxicity.fit, quality.fit):
        for lab in (labels, labels.where("false")):
            s = {r["doc_id"]: r["score"] for r in toxicity.score(clashing(d), fit(d, lab, F.lit(True))).collect()}
            assert len(s) == 7 and all(0 <= v <= 1 for v in s.values()) and s[0] == s[4] and s[2] == s[3]
        assert toxicity.score(d.where("false"), fit(d, labels, F.lit(True))).count() == 0


def test_bradley_terry_against_a_plain_optimiser(monkeypatch):
    """The same weights as Newton's steps on the written-out loss of all drawn pairs."""
    monkeypatch.setattr(quality, "PAIRS", 3000)
    monkeypatch.setattr(quality, "STEPS", 3000)
    rng = np.random.default_rng(1)
    good, bad = rng.normal(0.4, 1, (50, 4)), rng.normal(0, 1, (70, 4))
    ridge = np.array([1e-3, 1e-3, 0.1, 0.1])
    i, j = quality.draw(50, 70)
    d, w = good[i] - bad[j], np.zeros(4)
    for _ in range(50):
        p = 1 / (1 + np.exp(d @ w))
        w -= np.linalg.solve((d * (p * (1 - p))[:, None]).T @ d / 3000 + np.diag(ridge), -(d * p[:, None]).mean(0) + ridge * w)
    assert np.allclose(quality.bradley_terry(good, bad, ridge), w, atol=2e-3) and np.abs(w).max() > 0.1


def test_quality_learns_from_all_rows(llm, monkeypatch):
    """All labelled rows are measured, pair sums are those of written-out pairs, and the threshold is the quantile of all scores."""
    from pyspark.sql import functions as F

    monkeypatch.setattr(quality, "GROUP", 50), monkeypatch.setattr(quality, "HELD", 5), monkeypatch.setattr(quality, "BINS", 4)
    texts = ["fine plain words number %d" % i if i % 3 else "BAD!!! %d ## ##" % i for i in range(300)]
    labels = llm.createDataFrame([(i, int(i % 3 > 0)) for i in range(300)], "doc_id long, quality int")
    ids = labels.select("doc_id", F.col("quality").alias("label"))
    got = quality.labelled_measures(docs_of(llm, texts), ids, 6).collect()
    assert len(got) == 6 and sum(len(r["y"]) for r in got) == 300 and sum(sum(r["y"]) for r in got) == 200
    r = quality.fit(docs_of(llm, texts), labels, F.lit(True))
    s = np.sort(r.strength(quality.measures(pa.array(texts)).astype(np.float32).astype(float)))
    assert abs(r.threshold - (s[98] + s[99]) / 2) < 1e-6 or abs(r.threshold - (s[99] + s[100]) / 2) < 1e-6
    rng = np.random.default_rng(2)
    good, bad, w = rng.normal(size=(7, 3)), rng.normal(size=(5, 3)), rng.normal(size=3)
    d = (good[:, None] - bad[None]).reshape(-1, 3)
    p = 1 / (1 + np.exp(d @ w))
    for a, b in zip(quality.pair_sums(good, bad, w), (35, np.log1p(np.exp(-d @ w)).sum(), -(p @ d), (d * (p * (1 - p))[:, None]).T @ d)):
        assert np.allclose(a, b)


@pytest.mark.parametrize("few", [32, 1])
def test_quality_sums_leave_no_shuffle_files(llm, monkeypatch, few):
    """A pass gives a row for each core, whatever the number of partitions; only sums of more rows than FEW are shuffled."""
    monkeypatch.setattr(quality, "FEW", few)
    of = [(np.array([k % 2], np.uint8), np.array([[k, 1]], np.float32)) for k in range(40)]
    blocks = llm.createDataFrame([(y.tobytes(), x.tobytes()) for y, x in of], "y binary, x binary").repartition(40)
    blocks = C.cut(blocks, "blocks")
    f = lambda y, x: np.r_[y.sum(), x.sum(0)]
    got = quality.partials(blocks, f)
    many = llm.sparkContext.defaultParallelism > few
    assert got.count() <= min(few, llm.sparkContext.defaultParallelism)
    assert ("Exchange" in got._jdf.queryExecution().executedPlan().toString()) == many
    assert quality.summed(blocks, f).tolist() == [20, sum(range(40)), 40]


def test_quality_measures_equal_naive():
    texts = ["The cat, THE hat!", "", None, "äb ab", "x" * 500 + " end"]
    got = quality.content(pa.array(texts))
    for t, row in zip(texts, got):
        words = re.findall(r"[a-z\x80-\U0010ffff]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        want = np.zeros(quality.HASHED)
        for w in words:
            want[int(C.hash_words(pa.array([w]))[0]) % quality.HASHED] += 1
        assert np.allclose(row[: quality.HASHED] ** 2, want / max(1, len(words)))
        assert abs((row[quality.HASHED :] ** 2).sum() - (len((t or "").encode()) >= 3)) < 1e-9


def direct_kneser_ney(counts, history, ch, k):
    """The probability of ch after history (4 characters) in class k, from counts of 5-grams, by the definition alone."""
    d, n = toxicity.DISCOUNT, len(history)
    own = {g[-1]: v[k] for g, v in counts.items() if g[:-1] == history and v[k]}

    def low(h):
        """Over the whole alphabet; by how many different longer n-grams continue h with ch."""
        if h is None:
            return 1 / 256
        level = set(counts)
        while len(next(iter(level))) > len(h) + 1:
            prev, level = level, {g[1:] for g in level}
            grown = {g: sum(x[1:] == g for x in prev) for g in level}
        after = {g[-1]: c for g, c in grown.items() if g[:-1] == h}
        shorter = low(h[1:]) if h else low(None)
        if not after:
            return shorter
        s = toxicity.SHARED_DISCOUNT
        return max(after.get(ch, 0) - s, 0) / sum(after.values()) + s * len(after) / sum(after.values()) * shorter

    below = low(history[1:])
    if not own:
        return below
    return max(own.get(ch, 0) - d, 0) / sum(own.values()) + sum(min(v, d) for v in own.values()) / sum(own.values()) * below


def test_kneser_ney_is_a_distribution():
    rng = random.Random(2)
    words = ["".join(rng.choice("abcd") for _ in range(rng.randint(1, 6))) for _ in range(60)]
    counts = defaultdict(lambda: [0, 0])
    for w in words:
        for g in toxicity.ngrams(w):
            counts[g][rng.random() < 0.5] += rng.randint(1, 9)
    m = toxicity.KneserNey({g: tuple(v) for g, v in counts.items()})
    alphabet = [*"abcd", toxicity._END, *(chr(0x4E00 + i) for i in range(251))]
    for history in sorted({g[:-1] for g in counts})[::7] + ["zzzz", "xabc"]:
        for k in (0, 1):
            assert abs(sum(m.prob(history + ch, k) for ch in alphabet) - 1) < 1e-9
            for ch in "abd" + toxicity._END:
                assert abs(m.prob(history + ch, k) - direct_kneser_ney(counts, history, ch, k)) < 1e-12
    for g in sorted(counts)[::5]:
        assert abs(m.ratio(g) - np.log(direct_kneser_ney(counts, g[:-1], g[-1], 1) / direct_kneser_ney(counts, g[:-1], g[-1], 0))) < 1e-9
    c = {g: (a, b) for g, a, b in (("abcde", 9, 0), ("abcdf", 3, 30), ("bcdea", 7, 5), ("cdeab", 1, 0))}
    m = toxicity.KneserNey(c)
    assert m.ratio("abcdf") > 0 > m.ratio("abcde") and m.ratio("zzzzz") == 0


def test_toxicity_counts_all_labelled_rows(llm, monkeypatch):
    """Every n-gram of every labelled row counts, whatever the bound of the curve's sample; the trie gives the plain model's ratios."""
    from pyspark.sql import functions as F

    rng = random.Random(5)
    word = lambda k: "".join(rng.choice("abcdé世" if k else "abcxyz") for _ in range(rng.randint(1, 6)))
    texts = [" ".join(word(i % 2) for _ in range(12)) for i in range(300)]
    d = docs_of(llm, texts)
    labels = llm.createDataFrame([(i, None, i % 2) for i in range(280)], "doc_id long, quality int, toxic int")
    monkeypatch.setattr(toxicity, "PER_CLASS", 3)
    rest = F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(3)) == 0
    used = {r["doc_id"] for r in labels.where(~rest).collect()}
    want = defaultdict(lambda: [0, 0])
    for i in used:
        for w in set(texts[i].split()):
            for g in toxicity.ngrams(w):
                want[g][i % 2] += 1
    plain = toxicity.KneserNey({g: tuple(v) for g, v in want.items()})
    model = toxicity.fit(d, labels, F.lit(True)).model
    words = sorted({w for t in texts for w in t.split()} | {"zzz", "abzé", "世世世世世世"})
    got, size = model.words(words)
    assert np.allclose(got, [plain.word(w) for w in words]) and np.abs(got).max() > 0.1
    assert size.tolist() == [len(w) + 1 for w in words]


def test_toxicity_scores_whole_words(llm, monkeypatch):
    """What stands late in a long run without separators is counted and scored like the rest; blocks change nothing."""
    from pyspark.sql import functions as F

    rng = random.Random(6)
    run = lambda n: "".join(rng.choice("天地人山水火") for _ in range(n))
    texts = [run(60) + ("愚蠢的東西" if i % 2 else "") + run(5) for i in range(120)] + ["hi" * 500]
    labels = llm.createDataFrame([(i, None, i % 2) for i in range(121)], "doc_id long, quality int, toxic int")
    rows = docs_of(llm, texts).join(labels, "doc_id").withColumn("label", F.col("toxic"))
    n = {r["g"]: (r["ordinary"], r["toxic"]) for r in toxicity.ngram_counts(rows).collect()}
    assert n["愚蠢的東西"] == (0, 60) and n["hihih"] == (1, 0)
    plain, hot = toxicity.KneserNey(n), toxicity.ratios(toxicity.ngram_counts(rows)).toArrow()
    model = toxicity.Ratios(hot["g"].to_pylist(), hot["ratio"].to_numpy(), hot["rest"].to_numpy())
    base = run(70)
    words = [base, base[:60] + "愚蠢的東西" + base[60:], "hi" * 500]
    got, size = model.words(words)
    assert abs(got[1] - got[0]) > 0.01 and size.tolist() == [71, 76, 1001] and np.allclose(got, [plain.word(w) for w in words])
    monkeypatch.setattr(toxicity, "BLOCK", 7)
    assert np.allclose(model.words(words)[0], got)


# ---------------------------------------------------------------- 3 mixing

def test_mixing_limits_and_budget(llm):
    rng = random.Random(1)
    texts = [" ".join("w" for _ in range(rng.randint(1, 30))) for _ in range(900)]
    source = [rng.choice(["hot"] * 30 + ["mid"] * 8 + ["low"]) for _ in texts]
    d = docs_of(llm, texts, source=source)
    out = mixing.mix(d, max_repeats=2.5).collect()
    total, by, copies = sum(t.count(" ") + 1 for t in texts), defaultdict(int), defaultdict(int)
    for r in out:
        by[r["source"]] += r["n_tokens"]
        copies[r["doc_id"]] += 1
    size = defaultdict(int)
    for t, s in zip(texts, source):
        size[s] += t.count(" ") + 1
    assert all(by[s] / size[s] <= 2.51 for s in size) and by["low"] / size["low"] > by["hot"] / size["hot"]
    assert 0.95 * total < sum(by.values()) <= total
    assert len({(r["doc_id"], r["epoch"]) for r in out}) == len(out)
    for s in size:  # whole epochs come before a further copy
        own = [copies[i] for i in range(900) if source[i] == s]
        assert max(own) - min(own) <= 1
    assert sorted(map(tuple, out)) == sorted(map(tuple, mixing.mix(d.repartition(7), max_repeats=2.5).collect()))


def test_mixing_counts_words(llm):
    texts = ["a  b", " a ", "   ", "\t\n", "a\u00a0b c", "x\x0by\x0cz\r\nw", None, "", "a b"]
    got = llm.createDataFrame([(i, t) for i, t in enumerate(texts)], "i long, t string").select("i", mixing.tokens("t").alias("n")).collect()
    assert [r["n"] for r in sorted(got)] == [2, 1, 0, 0, 2, 4, 0, 0, 2]
    out = mixing.mix(docs_of(llm, texts), max_repeats=1.0).collect()
    assert {r["doc_id"] for r in out} == {0, 1, 4, 5, 8}


def test_mixing_edges(llm):
    d = docs_of(llm, ["a b", None, "", "c", "c", "d e f"], source=["x", "x", None, None, None, "y"])
    out = mixing.mix(clashing(d)).collect()
    assert {r["doc_id"] for r in out} <= {0, 3, 4, 5} and any(r["source"] is None for r in out)
    assert mixing.mix(d.where("false")).count() == 0
    assert mixing.mix(d.where("doc_id in (1, 2)")).count() == 0
    one = mixing.mix(d.where("source = 'x'")).collect()
    assert [(r["doc_id"], r["epoch"]) for r in one] == [(0, 1)]


def test_mixing_plan_is_native(llm):
    import contextlib
    import io

    d = docs_of(llm, ["a b", "c"], source=["x", "y"])
    text = io.StringIO()
    with contextlib.redirect_stdout(text):
        mixing.mix(d).explain()
    assert not re.search("Python|Pandas|Arrow", text.getvalue())


# ---------------------------------------------------------------- 4 urls

def test_url_rules_and_hosts(llm):
    cases = {
        "http://A.Example.COM/en/7x?q#f": ("a.example.com", "/en/7x", "example.com/en/7", "allow"),
        "http://example.com/en/8": ("example.com", "/en/8", "com/en/", "block"),
        "https://x.example.net/de/81": ("x.example.net", "/de/81", "example.net/de/8", "block"),
        "https://x.net/de/81": ("x.net", "/de/81", "net/de/", "allow"),
        "https://notexample.net/de/8": ("notexample.net", "/de/8", "net/de/", "allow"),
        "ftp://a.org/es/": ("a.org", "/es/", "org/es/", "block"),
        "http://a.org?x=/es/": ("a.org", "", None, "allow"),
        "http://h:80/p#://b/c": ("h:80", "/p", None, "allow"),
        "no scheme/en/": ("", "", None, "allow"),
        None: ("", "", None, "allow"),
        "": ("", "", None, "allow"),
        "http://É.com/en/": ("É.com", "/en/", "com/en/", "block"),
    }
    pages = llm.createDataFrame(list(enumerate(cases)), "page_id long, url string")
    none = llm.createDataFrame([], "host string, bad int")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in urls.judge(pages, none).collect()}
    assert [got[i] for i in range(len(cases))] == list(cases.values())
    assert urls.judge(pages.where("false"), none).count() == 0
    assert len(urls.judge(pages.unionAll(pages), none).collect()) == 2 * len(cases)


def test_beta_bound(llm):
    """The probability of a share up to the limit, against sums of exact binomial tails for whole parameters."""
    from math import comb

    cases = [(a, b) for a in (1, 2, 5, 30, 300) for b in (1, 2, 7, 60, 300)]
    rows = llm.createDataFrame([(i, a / (a + b), float(a + b)) for i, (a, b) in enumerate(cases)], "i long, m double, w double")
    from pyspark.sql import functions as F

    got = [r["p"] for r in rows.select("i", F.expr(urls.below_sql("m", "w")).alias("p")).orderBy("i").collect()]
    x = urls.LIMIT
    for (a, b), p in zip(cases, got):
        n = a + b - 1
        want = sum(comb(n, j) * x**j * (1 - x) ** (n - j) for j in range(a, n + 1))
        assert abs(p - want) < 3e-3, (a, b, p, want)
    sql = ", ".join(f"({i}, {a / (a + b)!r}, {float(a + b)!r})" for i, (a, b) in enumerate(cases))
    duck = duckdb.execute(f"SELECT {urls.below_sql('m', 'w', 'duckdb')} FROM (SELECT i, CAST(m AS DOUBLE) AS m, CAST(w AS DOUBLE) AS w FROM (VALUES {sql}) t(i, m, w)) ORDER BY i").fetchall()
    assert np.allclose([r[0] for r in duck], got, atol=1e-12)
    odd = llm.createDataFrame([(0.001, 1.0), (0.999, 1.0), (0.5, 1e9)], "m double, w double").select(F.expr(urls.below_sql("m", "w")).alias("p")).collect()
    assert odd[0]["p"] > 0.95 and odd[1]["p"] < 0.05 and odd[2]["p"] == 0


def test_reputation_shrinks(llm):
    rows = [("bad.shady.biz", 1)] * 30 + [("tiny.shady.biz", 0)] + [("ok.fine.edu", 0)] * 40 + [("one.fine.edu", 1)] + [("big.fine.edu", 1)] * 3 + [("big.fine.edu", 0)] * 60
    out = llm.createDataFrame(rows, "host string, bad int")
    pages = llm.createDataFrame(list(enumerate(f"http://{h}/x" for h in ("bad.shady.biz", "new.shady.biz", "ok.fine.edu", "one.fine.edu", "big.fine.edu", "other.org"))), "page_id long, url string")
    got = {r["page_id"]: r["verdict"] for r in urls.judge(pages, out).collect()}
    assert got[0] == "block" and [got[i] for i in (2, 3, 4, 5)] == ["allow"] * 4
    mean = {(r["level"], r["name"]): r["mean"] for r in urls.reputation(out).collect()}
    assert mean[("host", "ok.fine.edu")] < mean[("host", "one.fine.edu")] < 1  # one bad page of one weighs less than its neighbours
    assert 0 < mean[("domain", "shady.biz")] < 1


# ---------------------------------------------------------------- 5 decontamination

def naive_windows(docs, items):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = defaultdict(set)
    for k, it in items:
        v = words(it)
        n = min(10, len(v))
        for i in range(len(v) - n + 1) if n else ():
            windows[tuple(v[i : i + n])].add(str(k))
    out = []
    for t in docs:
        w, hit, found = words(t), set(), set()
        for n in {len(x) for x in windows}:
            for j in range(len(w) - n + 1):
                if own := windows.get(tuple(w[j : j + n])):
                    hit |= set(range(j, j + n))
                    found |= own
        out.append((len(w), len(hit), sorted(found)))
    return out


@pytest.mark.parametrize("block", [500_000, 20])
def test_windows_equal_naive(llm, monkeypatch, block):
    """In one block and in several, of which each is collected and broadcast alone."""
    monkeypatch.setattr(decontaminate, "MAX_WORDS", block)
    rng = random.Random(5)
    text = lambda n: "".join(rng.choice(["a", "b", "C", "é", "9"]) + rng.choice([" ", "-", "\n"]) for _ in range(n))
    items = [(i, text(rng.randint(0, 16))) for i in range(8)] + [(8, None), (9, "a"), (10, "")]
    docs = [text(rng.randint(0, 60)) for _ in range(25)] + [None, "", "a", "b " * 4000, items[3][1]]
    d, b = docs_of(llm, docs), llm.createDataFrame(items, "item_id long, text string")
    got = {r["doc_id"]: (r["n_words"], r["n_hit"], r["items"]) for r in decontaminate.contamination(clashing(d), b).collect()}
    assert [got[i] for i in range(len(docs))] == naive_windows(docs, items)
    assert decontaminate.contamination(d.where("false"), b).count() == 0
    assert decontaminate.contamination(d, b.where("false")).where("n_hit > 0").count() == 0


def test_spans_are_in_the_original(llm, monkeypatch):
    t = "Ünd — The QUICK brown, fox!"
    d = docs_of(llm, [t])
    b = llm.createDataFrame([(1, "the quick BROWN fox")], "item_id long, text string")
    r = decontaminate.contamination(d, b, with_spans=True).first()
    (s,) = r["spans"]
    assert t.encode()[s["start"] : s["end"]].decode() == "The QUICK brown, fox"
    b = llm.createDataFrame([(i, x) for i, x in enumerate(["the quick BROWN fox", "Ünd —", "brown FOX", "quick"])], "item_id long, text string")
    monkeypatch.setattr(decontaminate, "MAX_WORDS", 2)
    r = decontaminate.contamination(d, b, with_spans=True).first()
    assert (r["n_words"], r["n_hit"], r["items"]) == (6, 6, ["0", "1", "2", "3"])
    assert {t.encode()[x["start"] : x["end"]].decode() for x in r["spans"]} == {"The QUICK brown, fox", "Ünd —", "brown, fox", "QUICK"}


# ---------------------------------------------------------------- 6 near duplicates

def naive_clusters(texts, k, t):
    def shingles(s):
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), s or ""))
        return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()

    sets = [shingles(s) for s in texts]
    comp = list(range(len(texts)))

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= t * len(a | sets[j]):
                x, y = root(i), root(j)
                comp[max(x, y)] = min(x, y)
    return [(len(s), root(i)) for i, s in enumerate(sets)]


def near_texts(seed, n, length, edits):
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(900)]
    base = [rng.choice(vocab) for _ in range(length)]
    passage = [rng.choice(vocab) for _ in range(length // 2)]
    out = []
    for i in range(n):
        if i % 3 == 2:  # unrelated, with a passage that many share
            out.append(" ".join([rng.choice(vocab) for _ in range(length // 2)] + passage))
        else:
            w = list(base if i % 3 == 0 or not out else out[rng.randrange(len(out))].split())
            for _ in range(rng.randint(0, edits)):
                w[rng.randrange(len(w))] = rng.choice(vocab)
            out.append(" ".join(w))
    return out


@pytest.mark.parametrize("k, seed", [(4, 1), (5, 2), (4, 3)])
def test_near_duplicates_equal_naive(llm, k, seed):
    texts = near_texts(seed, 150, 60, 7) + [None, "", "  \n", "one two", "ONE two", "one", "a b c d", "a b c d", "x " * 3000]
    d = docs_of(llm, texts)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in neardup.clusters(clashing(d), k=k).collect()}
    assert [got[i] for i in range(len(texts))] == naive_clusters(texts, k, 80)


def test_near_duplicate_edges(llm):
    d = docs_of(llm, ["a b c d e f", None, "z"])
    assert neardup.clusters(d.where("false")).count() == 0
    assert neardup.clusters(d.where("doc_id = 1")).collect()[0]["component_id"] == 1
    twice = neardup.clusters(d.unionAll(d)).collect()
    assert sorted((r["doc_id"], r["component_id"]) for r in twice) == [(0, 0), (0, 0), (1, 1), (1, 1), (2, 2), (2, 2)]


def test_posterior_thresholds():
    steps = neardup.least_matches(0.8)
    assert all(a[1] < b[1] for a, b in zip(steps, steps[1:])) and steps[-1][0] == neardup.BANDS * neardup.ROWS
    rng = np.random.default_rng(1)
    m = rng.binomial(steps[-1][0], 0.8, 200_000)
    assert (m < steps[-1][1]).mean() < 1e-4
    assert (rng.binomial(steps[0][0], 0.2, 10_000) < steps[0][1]).mean() > 0.9
    k = neardup.most_differing_bits(0.8)
    assert (rng.binomial(neardup.BITS, 0.1, 200_000) > k).mean() < 1e-4


def test_components_of_paths_and_stars(llm):
    path = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 130)] + [(7, 200), (300, 299)]
    got = {r["id"]: r["comp"] for r in neardup.components(llm.createDataFrame(path, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in [*range(41), 200]) and all(got[i] == 100 for i in range(100, 130)) and got[300] == got[299] == 299


# ---------------------------------------------------------------- 7 exact duplicates

def test_fuse_filter():
    rng = np.random.default_rng(2)
    for n in (0, 1, 2, 3, 10, 100, 5000, 60_000):
        keys = rng.integers(0, 1 << 63, n, dtype=np.uint64)
        f = exactdup.FuseFilter.build(keys)
        assert f.has(keys).all()
        other = rng.integers(0, 1 << 63, 50_000, dtype=np.uint64)
        assert f.has(other).mean() < 0.012
        assert n < 5000 or len(f.prints) < 1.5 * n
    assert exactdup.FuseFilter.build(np.array([5, 5, 5], np.uint64)).has(np.array([5], np.uint64)).all()


def test_exact_groups(llm):
    texts = ["a", "b", None, "", "a", "A", "a", "é", "b" * 70_000, "b" * 70_000]
    d = docs_of(llm, texts)
    want = []
    for i, t in enumerate(texts):
        same = [j for j, u in enumerate(texts) if (u or "") == (t or "")]
        want.append((i, max(same), len(same), i == max(same), hashlib.sha256((t or "").encode()).hexdigest()))
    for old in ("doc_id < 0", "doc_id < 4", "doc_id % 2 = 0", "doc_id >= 0"):
        got = exactdup.dedup(clashing(d.where(f"not ({old})")), d.where(old))
        assert sorted(map(tuple, got.collect())) == want, old
    assert exactdup.dedup(d.where("false"), d.where("false")).count() == 0
    twice = exactdup.dedup(d.unionAll(d).where("doc_id in (0, 4)"), d.where("false")).collect()
    assert all(r["group_size"] == 4 and r["kept"] == (r["doc_id"] == 4) for r in twice)


def test_snapshot_serves_many_batches(llm, tmp_path, monkeypatch):
    monkeypatch.setattr(exactdup, "BUCKET_KEYS", 40)
    old = docs_of(llm, [f"t{i % 150}" for i in range(300)])
    path = str(tmp_path / "snapshot")
    exactdup.Snapshot.build(llm, exactdup.groups(exactdup.digests(old)), path)
    for batch in ([f"t{i}" for i in range(0, 600, 2)], ["t3"], []):
        snap = exactdup.Snapshot.read(llm, path)
        assert snap.buckets == 4 and snap.filters.count() == 4
        new = C.cut(exactdup.groups(exactdup.digests(docs_of(llm, batch))), "batch")
        got = snap.screen(new).collect()
        assert len(got) == len(set(batch))
        sure = {hashlib.sha256(t.encode()).digest() for t in batch if int(t[1:]) < 150}
        passed = {bytes(r["digest"]) for r in got if r["maybe"]}
        assert sure <= passed and len(passed - sure) <= 6


# ---------------------------------------------------------------- 8 html

def test_html_structure():
    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p><article>no</article>";</script></head><body class="home">
    <header><h1>Site</h1></header><nav><ul><li><a href="/x">Menu</a></li></ul></nav><div class="ad">Buy</div><div id="cookie-notice">Cookies</div><!-- c <article> -->
    <article><h1>Tit&amp;le</h1><p>One <b>two</b>
    three<br>four &#233; &copy;<p>Second <script>x()</script>para<div class="comments"><p>First!</p></div><form><input name=q>Search</form><aside>Side</aside></p></article>
    <footer>&copy; me</footer></body></html>"""
    assert htmltext.sure_text(page) == "Tit&le\n\nOne two three four é ©\n\nSecond para"
    assert htmltext.sure_text("<main><p>cut <a href='x>y") == "cut y"
    assert htmltext.sure_text("<div role=main>a<ul><li>b<li>c</ul></div>") == "a\n\nb\n\nc"
    assert htmltext.sure_text(None) == htmltext.sure_text("") == ""
    assert htmltext.lines("<p>a < b</p>x") == ["a < b", "x"]


def test_longest_common_subsequence(monkeypatch):
    def naive(a, b):
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        return t[-1][-1]

    rng = random.Random(4)
    for kept in (htmltext.KEPT_BITS, 20, 1):  # halved down to single lines as well
        monkeypatch.setattr(htmltext, "KEPT_BITS", kept)
        for _ in range(300):
            a, b = ([rng.randint(0, 5) for _ in range(rng.randint(0, 14))] for _ in range(2))
            got = htmltext.shared_positions(a, b)
            assert len(got) == naive(a, b) and got == sorted(set(got))
            it = iter(b)
            assert all(a[i] in it for i in got)


def test_alignment_of_very_long_pages_is_small():
    import tracemalloc

    rng = random.Random(5)
    a, b = ([rng.randint(0, 9000) for _ in range(30_000)] for _ in range(2))
    tracemalloc.start()
    assert len(htmltext.shared_positions(a, b)) > 300
    assert tracemalloc.get_traced_memory()[1] < 200 << 20
    tracemalloc.stop()


def test_what_marks_and_names_say():
    text = lambda p: "\n\n".join(htmltext.parsed(p)[1] or [htmltext.parsed(p)[0]])
    marked = lambda p: htmltext.parsed(p)[0]
    # a main part is found by the parse, not by its letters; an empty one doesn't count
    assert text('<script>"<main>"</script><p>Hello</p>') == "Hello" and marked("<!-- <article> --><p title='<main>'>x</p>") is None
    assert text("<article> </article><p>rest</p>") == "rest"
    # names count as a whole, and neither on main parts, nor around them, nor inside a line
    for name in ("col has-sidebar", "page no-comments", "blog-post comment-count-3", "sidebar", "nav", "search-results", "adjacent", "header"):
        assert marked(f'<div class="{name}"><article class="{name}"><p>A</p></article></div>') == "A", name
    assert text('The <a class="related-link">linked</a> <span class="ad">word</span>') == "The linked word"
    for name in ("ad", "sidebar", "cookie-notice", "site-footer", "comments-area", "ad-300x250", "siteHeader", "post-comments", "breadcrumb"):
        assert text(f'<div class="x {name}"><p>out</p></div><p>in</p>') == "in", name
    for name in ("has-sidebar", "no-comments", "comment-count-3", "search-results", "post-header", "download", "shared", "notice-period-law"):
        assert text(f'<div class="{name}"><p>out</p></div><p>in</p>') == "out\n\nin", name
    assert marked('<article>own</article><div id="comments"><ol><li class="comment"><article class="comment-body">theirs</article></ol></div>') == "own"
    assert marked('<form id="all"><div role="navigation">n</div><main>m</main></form><aside><article>teaser</article></aside>') == "m"
    assert marked('<article><header><h1>T</h1></header><div class="header">h</div>b<footer>f</footer></article>') == "T\n\nh\n\nb"
    # tags that others close
    assert text("<head><title>t</title><p>Hi") == "Hi" and text('<p class="ad">Buy<div>c</div>') == "c" and text('<ul><li class="ad">x<li>y</ul>') == "y"


def test_differencing(llm):
    rows = [
        (1, "http://a.com/x/1", "<p>Head</p><p>One</p><p>Foot</p>"), (2, "http://a.com/x/2", "<p>Head</p><p>Two</p><p>Foot</p>"), (3, "http://b.com/", "<p>Solo</p>"), (4, None, None),
        (5, "http://a.com/x/3", "<article>Kept</article><p>Head</p>"), (6, "http://a.com/x/21", "<p>Head</p><p>Three</p><p>Foot</p>"), (6, "http://a.com/x/21", "<p>Head</p><p>Three</p><p>Foot</p>"), (7, "", ""),
        (8, "http://c.com/1", "<p>Same</p>"), (9, "http://c.com/2", "<p>Same</p>"),  # copies have no other page to differ from
        (10, "http://d.com/1", "<p>Head</p><p>Old</p>"), (10, "http://d.com/1", "<p>Head</p><p>New</p>"),  # versions of a page neither
        (11, "http://e.com/1", "<p>Head</p><p>Old</p>"), (11, "http://e.com/1", "<p>New</p><p>Head</p><p>New</p>"), (12, "http://e.com/2", "<p>Head</p><p>Other</p>"),
        (13, "http://f.com/1", "<div>" + "<p>x</p>" * 3000 + "<p>a</p></div>"), (14, "http://f.com/2", "<div>" + "<p>x</p>" * 2999 + "<p>b</p></div>"),
    ]
    pages = llm.createDataFrame(rows, "page_id long, url string, html string")
    got = sorted((r["page_id"], r["text"]) for r in htmltext.extract(clashing(pages)).collect())
    want = [(1, "One"), (2, "Two"), (3, "Solo"), (4, ""), (5, "Kept"), (6, "Three"), (6, "Three"), (7, ""), (8, "Same"), (9, "Same"), (10, "Head\n\nNew"), (10, "Head\n\nOld")]
    assert got[:12] == want
    assert got[-3:] == [(12, "Other"), (13, "x\n\na"), (14, "b")]
    assert [t for i, t in got if i == 11][0] in ("Head\n\nOld", "New\n\nNew") and len(got) == len(rows)
    assert htmltext.extract(pages.where("false")).count() == 0


def test_pages_of_the_tables(llm):
    import html

    pages = llm.read.parquet(f"{SF}/pages.parquet")
    got = {r["page_id"]: r for r in htmltext.op8_html_text(llm, SF).collect()}
    for p in pages.collect():
        body = re.search(r"<article>(.*?)(?:</article>|$)", p["html"], re.S)[1]
        parts = [" ".join(html.unescape(re.sub(r"<br>", " ", b)).replace("<b>", "").replace("</b>", "").split()) for b in re.split(r"</?(?:p|h1)>", body)]
        assert got[p["page_id"]]["text"] == "\n\n".join(b for b in parts if b)
        assert got[p["page_id"]]["n_chars"] == len(got[p["page_id"]]["text"])


# ---------------------------------------------------------------- 9 tokens

def test_token_counts_equal_the_library(llm):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokencount.vocabulary_path())
    rng = random.Random(6)
    parts = [" ", "  ", "\n", "\t", "a", "bc", "'s", "'ll", "é", "１", "²", "!", "<|endoftext|>", " ", " ", "x y", ".", "\r\n", "中", "ß", " "]
    texts = [None, "", " ", "\n", "word " * 30_000] + ["".join(rng.choice(parts) for _ in range(rng.randint(0, 14))) for _ in range(4000)]
    want = [len(tok.encode(t or "", add_special_tokens=False).ids) for t in texts]
    d = docs_of(llm, texts)
    got = {r["doc_id"]: r["n_tokens"] for r in tokencount.count_tokens(clashing(d)).collect()}
    assert [got[i] for i in range(len(texts))] == want
    assert tokencount.count_tokens(d.where("false")).count() == 0
    real = llm.read.parquet(f"{SF}/documents.parquet").collect()
    got = {r["doc_id"]: r for r in tokencount.op9_token_counts(llm, SF).collect()}
    for r in real:
        n = len(tok.encode(r["text"] or "", add_special_tokens=False).ids)
        assert (got[r["doc_id"]]["n_tokens"], got[r["doc_id"]]["n_bytes"], got[r["doc_id"]]["over_limit"]) == (n, len((r["text"] or "").encode()), n > 1024)


# ---------------------------------------------------------------- pipeline

def test_pipeline_by_brute_force(llm, tmp_path):
    import corpus_pipeline as cp

    docs = llm.read.parquet(f"{SF}/documents.parquet")
    extra = docs_of(llm, ["", None, "!!! 123", "a b c"]).selectExpr("doc_id + 100000 as doc_id", "text", "lang", "source", "n_chars")
    docs = C.cut(docs.unionByName(extra).unionByName(docs.limit(1)), "docs")
    at = {0: docs.collect()}
    for i, (name, f) in enumerate(cp.STAGES):
        docs = C.cut(f(llm, clashing(docs), SF), name)
        at[i + 1] = docs.collect()
        if i < 4:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    ids = lambda k: sorted(r["doc_id"] for r in at[k])
    assert ids(1) == sorted(r["doc_id"] for r in at[0] if any(ch.isalpha() for ch in r["text"] or ""))
    keep = {}
    for r in at[1]:
        keep[r["text"]] = max(keep.get(r["text"], -1), r["doc_id"])
    assert ids(2) == sorted(keep.values())
    rows = sorted(at[2])
    comps = naive_clusters([r["text"] for r in rows], 5, 80)
    assert ids(3) == sorted(r["doc_id"] for i, r in enumerate(rows) if comps[i][1] == i)
    items = [(r["item_id"], r["text"]) for r in llm.read.parquet(f"{SF}/benchmark.parquet").collect()]
    before = sorted(at[3])
    assert ids(4) == [r["doc_id"] for r, h in zip(before, naive_windows([r["text"] for r in before], items)) if not h[1]]
    c = duckdb.connect()
    import pandas as pd

    documents = pd.DataFrame([r.asDict() for r in at[4]])  # noqa: F841
    want = c.execute(mixing.oracle()).fetchall()
    assert sorted(map(tuple, at[5])) == sorted(want)


def test_pipeline_of_nothing(llm):
    import corpus_pipeline as cp

    docs = docs_of(llm, ["x"]).where("false")
    for name, f in cp.STAGES:
        docs = C.cut(f(llm, docs, SF), name)
    assert docs.count() == 0
