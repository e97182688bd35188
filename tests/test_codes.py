import numpy as np
import pytest
from hypothesis import given
from hypothesis import strategies as st

from adjpack.functions import codes, ints

#: Bits of n = 0 .. 16.
LENGTHS = {
    "gamma": "1 3 3 5 5 5 5 7 7 7 7 7 7 7 7 9 9",
    "zeta1": "1 3 3 5 5 5 5 7 7 7 7 7 7 7 7 9 9",
    "delta": "1 4 4 5 5 5 5 8 8 8 8 8 8 8 8 9 9",
    "zeta2": "2 3 3 5 5 5 5 6 6 6 6 6 6 6 6 8 8",
    "zeta3": "3 4 4 4 4 4 4 7 7 7 7 7 7 7 7 8 8",
    "zeta4": "4 5 5 5 5 5 5 5 5 5 5 5 5 5 5 9 9",
    "zeta5": "5 6 6 6 6 6 6 6 6 6 6 6 6 6 6 6 6",
}
NAMES = [*codes.ALL, "fixed40", "golomb1", "golomb64", "rice4"]


@pytest.mark.parametrize("code", LENGTHS)
def test_length_goldens(code):
    assert codes.lengths(np.arange(17), code).tolist() == [int(x) for x in LENGTHS[code].split()]


def test_sql_lengths_agree(spark):
    n = [*range(300), *(2**k + d for k in range(9, 40) for d in (-1, 0, 1))]
    df = spark.createDataFrame([(x,) for x in n], "n long")
    rows = df.select("n", *[codes.length("n", c).alias(c) for c in NAMES if c != "unary"]).collect()
    got = np.array([r["n"] for r in rows])
    for c in NAMES:
        if c != "unary":
            assert [r[c] for r in rows] == codes.lengths(got, c).tolist(), c


@pytest.mark.parametrize("code", NAMES)
def test_write_read(code):
    big = [0, 1, 2, 3, 7, 8, 9, 63, 64, 65, 1000] + ([] if code.startswith(("unary", "golomb", "rice")) else [2**20, 2**31, 2**39])
    n = np.array(big * 3)
    word, bits = codes.words(n, code)
    reader = codes.BitReader(codes.write(word, bits), int(bits.sum()))
    read = reader.reader(code)
    assert [read() for _ in n] == n.tolist()
    assert reader.at == bits.sum()


@pytest.mark.parametrize("code", [*NAMES, "minbin1000", "minbin1", "zeta7"])
def test_read_at_many_positions(code):
    """The same numbers by position, all at once, and by one run after another from the first position."""
    rng = np.random.default_rng(1)
    top = {"minbin1000": 999, "minbin1": 0, "unary": 300, "fixed40": 2**40 - 1}.get(code, 300 if code.startswith(("golomb", "rice")) else 2**44)
    n = np.minimum((2.0 ** (rng.random(2000) * 44)).astype(np.int64) - 1, top)
    word, bits = codes.words(n, code)
    data = codes.Bits(np.frombuffer(codes.write(word, bits) + bytes(16), np.uint8))
    at = np.cumsum(bits) - bits
    some = rng.permutation(2000)[:500]
    v, end = data.read(code, at[some])
    assert v.tolist() == n[some].tolist() and end.tolist() == (at + bits)[some].tolist()
    v, end = data.read_run(code, 0, 2000)
    assert v.tolist() == n.tolist() and end == bits.sum()


def test_numbers_out_of_range():
    """A code refuses what it has no word for, so that nothing is written that would be read back as something else."""
    for code, n in (("fixed8", 256), ("fixed8", -1), ("minbin5", 5), ("gamma", -1), ("nibble", 2**45), ("vbyte", 2**49), ("zeta3", 2**55)):
        for f in (codes.words, codes.lengths):
            with pytest.raises(ValueError):
                f(np.array([0, n]), code)
    assert codes.words(np.array([255]), "fixed8")[0].tolist() == [255]


@pytest.mark.parametrize("code", NAMES[:-4])
def test_prefix_free_and_kraft(code):
    word, bits = codes.words(np.arange(64), code)
    text = [format(w, "b").zfill(b) for w, b in zip(word.tolist(), bits.tolist())]
    assert all(not b.startswith(a) for a in text for b in text if a is not b)
    assert sum(2.0**-b for b in bits.tolist()) <= 1


def test_minbin():
    for z in (1, 2, 3, 5, 8, 13):
        word, bits = codes.words(np.arange(z), f"minbin{z}")
        r = codes.BitReader(codes.write(word, bits) or b"\0", int(bits.sum()))
        assert [r.minbin(z) for _ in range(z)] == list(range(z))


def test_lg_large():
    v = np.array([1, 2, 3, 2**31, 2**32 - 1, 2**32, 2**53 - 1, 2**53, 2**61 - 1])
    assert codes.lg(v).tolist() == [int(x).bit_length() - 1 for x in v]


@given(st.integers(-(2**60), 2**60))
def test_fold_roundtrip(t):
    n = ints.fold_int(t)
    assert n >= 0 and ints.unfold_int(n) == t
    assert int(ints.fold_np(np.array([t]))[0]) == n


def test_fold_goldens():
    assert [ints.fold_int(t) for t in (0, -1, 1, -2, 2, -5, 6, 300)] == [0, 1, 2, 3, 4, 9, 12, 600]


def test_bad_names():
    for name in ("zeta", "gamma3", "huffman", "golomb0"):
        with pytest.raises(ValueError):
            codes.parsed(name)
