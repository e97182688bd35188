"""Integer codes: their lengths as SQL text and over NumPy arrays, their codewords, and readers.

A code is named by a word and a parameter: unary, gamma, delta, zeta3, golomb5, rice2, nibble, vbyte, fixed32, minbin10.
All codes take n >= 0; the first codeword is for 0. Floors of logarithms are taken from the number of binary digits, never
from floating point beyond 2^53.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

ALL = ("unary", "gamma", "delta", "zeta1", "zeta2", "zeta3", "zeta4", "zeta5", "golomb3", "golomb5", "rice2", "nibble", "vbyte")


@lru_cache(None)
def parsed(code: str) -> tuple[str, int]:
    m = re.fullmatch(r"(unary|gamma|delta|zeta|golomb|rice|nibble|vbyte|fixed|minbin)(\d*)", code)
    if not m or (m[1] in ("zeta", "golomb", "rice", "fixed", "minbin")) != bool(m[2]):
        raise ValueError(f"no such code: {code}")
    kind, k = m[1], int(m[2] or 0)
    if kind == "rice":
        kind, k = "golomb", 1 << k
    if kind in ("zeta", "golomb", "fixed", "minbin") and k < 1:
        raise ValueError(f"the parameter of {code} must be 1 at least")
    return kind, k


def ceil_lg(z: int) -> int:
    return (z - 1).bit_length()


# ---------------------------------------------------------------- lengths as SQL, for Spark and DuckDB alike

def lg_sql(v: str) -> str:
    return f"(length(bin({v})) - 1)"


def length_sql(n: str, code: str, dialect: str = "spark") -> str:
    """Bits of n (a column or expression of type bigint) as SQL text."""
    kind, k = parsed(code)
    div = (lambda a, b: f"(({a}) div {b})") if dialect == "spark" else (lambda a, b: f"(({a}) // {b})")
    v = f"({n}) + 1"
    if kind == "unary":
        return f"(({n}) + 1)"
    if kind == "gamma":
        return f"(2 * {lg_sql(v)} + 1)"
    if kind == "delta":
        return f"({lg_sql(v)} + 2 * {lg_sql(lg_sql(v) + ' + 1')} + 1)"
    if kind == "zeta":
        h = div(lg_sql(v), k)
        return f"({h} + 1 + {h} * {k} + {k} - CASE WHEN {lg_sql(v)} = {h} * {k} THEN 1 ELSE 0 END)"
    if kind == "golomb":
        s = ceil_lg(k)
        return f"({div(n, k)} + 1 + CASE WHEN ({n}) % {k} < {(1 << s) - k} THEN {s - 1} ELSE {s} END)"
    if kind in ("nibble", "vbyte"):
        g, w = (3, 4) if kind == "nibble" else (7, 8)
        return f"({w} * {div(f'length(bin({n})) + {g - 1}', g)})"
    if kind == "minbin":
        s = ceil_lg(k)
        return f"(CASE WHEN ({n}) < {(1 << s) - k} THEN {s - 1} ELSE {s} END)"
    return f"{k}"


def length(col: str, code: str) -> Column:
    """Bits of a bigint column, as a Column."""
    return F.expr(length_sql(col, code)).cast("long")


# ---------------------------------------------------------------- lengths and codewords over arrays

def lg(v: np.ndarray) -> np.ndarray:
    """Floor of the binary logarithm of v >= 1."""
    v = v.astype(np.int64)
    high = v >> 32
    small = np.frexp(v.astype(np.float64))[1].astype(np.int64) - 1
    if not high.any():
        return small
    return np.where(high > 0, np.frexp(np.maximum(high, 1).astype(np.float64))[1].astype(np.int64) + 31, np.frexp((v & 0xFFFFFFFF).astype(np.float64))[1].astype(np.int64) - 1)


def checked(n: np.ndarray, code: str) -> np.ndarray:
    """n, if the code has words for all of its numbers, of 63 bits at most but for zeros in front."""
    kind, k = parsed(code)
    n = n.astype(np.int64)
    most = {"fixed": (1 << min(k, 62)) - 1, "minbin": k - 1, "nibble": (1 << 45) - 1, "vbyte": (1 << 49) - 1}.get(kind, (1 << 55) - 1)
    if len(n) and (int(n.min()) < 0 or int(n.max()) > most):
        raise ValueError(f"{code} has no word for {int(n.min()) if int(n.min()) < 0 else int(n.max())}")
    return n


def words(n: np.ndarray, code: str) -> tuple[np.ndarray, np.ndarray]:
    """Codewords of n as (value, bits): the value in as many bits, with zeros in front."""
    kind, k = parsed(code)
    n = checked(n, code)
    one = np.ones_like(n)
    if kind == "unary":
        return one, n + 1
    if kind == "fixed":
        return n, np.full_like(n, k)
    if kind == "gamma":
        return n + 1, 2 * lg(n + 1) + 1
    if kind == "delta":
        e = lg(n + 1)
        return ((e + 1) << e) | (n + 1 - (one << e)), e + 2 * lg(e + 1) + 1
    if kind == "zeta":
        e = lg(n + 1)
        h = e // k
        t = n + 1 - (one << (h * k))
        cheap = e == h * k
        rest = np.where(cheap, h * k + k - 1, h * k + k)
        low = np.where(cheap, t, t + (one << (h * k)))
        return (one << rest) | low, h + 1 + rest
    if kind in ("golomb", "minbin"):
        s = ceil_lg(k)
        q, t = (n // k, n % k) if kind == "golomb" else (n * 0, n)
        cheap = t < (1 << s) - k
        rest = np.where(cheap, s - 1, s) if s else t * 0
        low = np.where(cheap, t, t + (1 << s) - k) if s else t
        return (low, rest) if kind == "minbin" else ((one << rest) | low, q + 1 + rest)
    g = 3 if kind == "nibble" else 7
    count = lg(np.maximum(n, 1)) // g + 1
    value = n * 0
    for j in range(int(count.max(initial=1))):  # groups from the low end; all but the last one carry a 1 in front
        group = (n >> (g * j)) & ((1 << g) - 1)
        flag = np.where(j > 0, 1 << g, 0)
        value |= np.where(j < count, (group | flag) << ((g + 1) * j), 0)
    return value, count * (g + 1)


def lengths(n: np.ndarray, code: str) -> np.ndarray:
    kind, k = parsed(code)
    n = checked(n, code)
    if kind == "gamma":
        return 2 * lg(n + 1) + 1
    if kind == "zeta":
        e = lg(n + 1)
        h = e // k
        return h + 1 + h * k + k - (e == h * k)
    return words(n, code)[1]


def write(values: np.ndarray, sizes: np.ndarray) -> bytes:
    """Codewords one after the other, in bytes; the last one is filled with zeros."""
    ends = np.cumsum(sizes)
    return write_at(values, ends, int(ends[-1]) if len(ends) else 0)


def write_at(values: np.ndarray, ends: np.ndarray, total: int) -> bytes:
    """Codewords that end before the bit positions ends, in total bits, with zeros between; in whole bytes."""
    bits = np.zeros(total, np.uint8)
    at, v, j = ends - 1, values, 0
    while len(v):
        on = (v & 1) == 1
        bits[at[on] - j] = 1
        v = v >> 1
        j += 1
        more = v > 0
        if not more.all():
            at, v = at[more], v[more]
    return np.packbits(bits).tobytes()


# ---------------------------------------------------------------- reading

class BitReader:
    """Reads codes from bytes. Bits are kept as text, so that runs of zeros are skipped by a search."""

    __slots__ = ("bits", "at")

    def __init__(self, data: bytes, n_bits: int | None = None, at: int = 0):
        b = np.unpackbits(np.frombuffer(data, np.uint8))
        self.bits = (b[:n_bits] + 48).tobytes().decode("ascii")
        self.at = at

    def take(self, n: int) -> int:
        a = self.at
        self.at = a + n
        return int(self.bits[a : a + n], 2) if n else 0

    def unary(self) -> int:
        i = self.bits.index("1", self.at)
        n = i - self.at
        self.at = i + 1
        return n

    def minbin(self, z: int) -> int:
        s = ceil_lg(z)
        if not s:
            return 0
        t, cheap = self.take(s - 1), (1 << s) - z
        return t if t < cheap else (t << 1 | self.take(1)) - cheap

    def reader(self, code: str):
        """A function that reads one number of this code."""
        kind, k = parsed(code)
        unary, take = self.unary, self.take
        if kind == "unary":
            return unary
        if kind == "gamma":
            return lambda: (lambda e: (1 << e) + take(e) - 1)(unary())
        if kind == "delta":
            return lambda: (lambda e: (1 << e) + take(e) - 1)((lambda e: (1 << e) + take(e) - 1)(unary()))
        if kind == "zeta":

            def zeta() -> int:
                h = unary()
                low = 1 << (h * k)
                t = take(h * k + k - 1)
                return low + t - 1 if t < low else low + ((t << 1 | take(1)) - low) - 1

            return zeta
        if kind == "golomb":
            return lambda: unary() * k + self.minbin(k)
        if kind == "minbin":
            return lambda: self.minbin(k)
        if kind == "fixed":
            return lambda: take(k)
        g = 3 if kind == "nibble" else 7

        def groups() -> int:
            n, last = 0, False
            while not last:
                last = not take(1)
                n = n << g | take(g)
            return n

        return groups


class Bits:
    """Reads numbers at many bit positions at once. data has 9 bytes beyond the last bit at least."""

    def __init__(self, data: np.ndarray):
        self.data = np.ascontiguousarray(data)
        self.window = np.ndarray((max(0, len(self.data) - 7),), ">u8", self.data, 0, (1,)).astype(np.uint64)  # the eight bytes from each byte on

    def peek(self, at: np.ndarray) -> np.ndarray:
        """The 57 bits at least from each position on, at the high end of 64."""
        return self.window[at >> 3] << (at & 7).view(np.uint64)

    def take(self, at: np.ndarray, n: np.ndarray) -> np.ndarray:
        """The next n bits (0 to 62 of them) as numbers."""
        n = np.broadcast_to(np.asarray(n, np.int64), at.shape)
        low = np.minimum(n, 31)
        high = n - low
        out = (self.peek(at) >> np.uint64(1) >> (63 - high).astype(np.uint64)).astype(np.int64)
        return out << low | (self.peek(at + high) >> np.uint64(1) >> (63 - low).astype(np.uint64)).astype(np.int64)

    def unary(self, at: np.ndarray) -> np.ndarray:
        """Zeros before the next one."""
        out = np.zeros(len(at), np.int64)
        todo, here = np.arange(len(at)), at
        while len(todo):
            w = self.peek(here) >> np.uint64(11)
            zeros = np.where(w > 0, 1075 - (w.astype(np.float64).view(np.int64) >> 52), 53)
            out[todo] += zeros
            more = w == 0
            if more.any() and int((here[more] >> 3).max()) + 15 >= len(self.data):
                raise ValueError("the bits end within a number")
            todo, here = todo[more], here[more] + 53
        return out

    def read(self, code: str, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The number at each position, and the positions after them."""
        kind, k = parsed(code)
        if kind == "unary":
            n = self.unary(at)
            return n, at + n + 1
        if kind in ("gamma", "zeta"):
            top = self.peek(at)
            e = 1075 - ((top >> np.uint64(11)).astype(np.float64).view(np.int64) >> 52)  # leading zeros, where they are fewer than 53
            if len(at) and int(e.max()) > (28 if kind == "gamma" else 57 // (k + 1) - 1):
                return self._long(kind, k, at)
            if kind == "gamma":
                return (top >> (63 - 2 * e).view(np.uint64)).view(np.int64) - 1, at + 2 * e + 1
            rest = e * k + k
            long = (top << (e + 1).view(np.uint64) >> (64 - rest).view(np.uint64)).view(np.int64)
            short = long >> 1
            low = np.left_shift(1, rest - k)
            cheap = short < low
            return np.where(cheap, low + short, long) - 1, at + e + 1 + rest - cheap
        return self._long(kind, k, at)

    def _long(self, kind: str, k: int, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Any code, in steps."""
        if kind == "gamma":
            e = self.unary(at)
            return (np.int64(1) << e) + self.take(at + e + 1, e) - 1, at + 2 * e + 1
        if kind == "delta":
            e, at = self._long("gamma", 0, at)
            return (np.int64(1) << e) + self.take(at, e) - 1, at + e
        if kind == "zeta":
            e = self.unary(at)
            at = at + e + 1
            low, short = np.int64(1) << (e * k), self.take(at, e * k + k - 1)
            cheap = short < low
            return np.where(cheap, low + short, self.take(at, e * k + k)) - 1, at + e * k + k - cheap
        if kind == "golomb":
            q = self.unary(at)
            v, at = self._long("minbin", k, at + q + 1)
            return q * k + v, at
        if kind == "minbin":
            s = ceil_lg(k)
            if not s:
                return np.zeros(len(at), np.int64), at
            t, cheap = self.take(at, s - 1), (1 << s) - k
            ok = t < cheap
            return np.where(ok, t, self.take(at, s) - cheap), at + s - ok
        if kind == "fixed":
            return self.take(at, k), at + k
        g = 3 if kind == "nibble" else 7
        n, todo, here = np.zeros(len(at), np.int64), np.arange(len(at)), at.copy()
        while len(todo):
            v = self.take(here[todo], g + 1)
            n[todo] = n[todo] << g | (v & ((1 << g) - 1))
            here[todo] += g + 1
            todo = todo[v >> g == 1]
        return n, here

    def read_run(self, code: str, at: int, count: int) -> tuple[np.ndarray, int]:
        """count numbers one after the other: where each would end is worked out for all positions of a stretch at once."""
        out, done, most = [], 0, 1 << 12
        while done < count:
            step = min(most, 16 * (count - done) + 16)
            here = np.arange(at, at + step)
            try:
                v, end = self.read(code, here)
            except (ValueError, IndexError):  # what would begin within the stretch, or after the last number, may be no number
                if step == 1:
                    raise
                most = step // 2
                continue
            nxt, got, p = (end - at).tolist(), [], 0
            while p < len(nxt) and done < count:
                got.append(p)
                p = nxt[p]
                done += 1
            out.append(v[got])
            at += p
        return np.concatenate(out) if out else np.zeros(0, np.int64), at
