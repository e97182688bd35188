"""Costs, choices and records of a range of adjacency lists, over flat arrays.

A Lists object holds the lists of nodes first, first + 1, ... as one flat array with offsets. All lists are worked on at once:
for a distance r, the links of node x - r are looked up among those of x by one search of shifted keys, and runs,
intervals and residuals come from comparisons of neighbours in the flat arrays. Nothing here needs Spark.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from ..functions import codes
from ..functions.ints import fold_np
from ..params import KINDS, PackParams

BIG = np.iinfo(np.int64).max
#: Links that are worked on at once where lists come in order; a longer list comes alone.
CHUNK = 1 << 19


class Lists:
    def __init__(self, first: int, offs: np.ndarray, succ: np.ndarray):
        self.first, self.offs, self.succ = first, offs.astype(np.int64), succ.astype(np.int64)
        self.n = len(offs) - 1
        self.deg = np.diff(self.offs)
        self.owner = np.repeat(np.arange(self.n), self.deg)
        self.width = int(self.succ.max(initial=0)) + 2
        self.key = self.owner * self.width + self.succ

    @classmethod
    def of_arcs(cls, src: np.ndarray, dst: np.ndarray, first: int, n: int) -> Lists:
        """Lists of nodes first .. first + n - 1 from arcs in any order, with repetitions."""
        src, dst = src.astype(np.int64) - first, dst.astype(np.int64)
        width = int(dst.max(initial=0)) + 2
        key = src * width + dst
        key.sort()
        step = np.diff(key)
        if not step.all():
            key = key[np.r_[True, step > 0]]
        offs = np.searchsorted(key, np.arange(n + 1, dtype=np.int64) * width)
        return cls(first, offs, key % width)

    def of(self, x: int) -> list[int]:
        i = x - self.first
        return self.succ[self.offs[i] : self.offs[i + 1]].tolist()

    def tail(self, k: int) -> Lists:
        """Without the first k lists."""
        return Lists(self.first + k, self.offs[k:] - self.offs[k], self.succ[self.offs[k] :]) if k else self

    def after(self, before: Lists | None) -> Lists:
        """These lists with those that end where they begin."""
        if before is None or not before.n:
            return self
        return Lists(before.first, np.r_[before.offs, before.offs[-1] + self.offs[1:]], np.r_[before.succ, self.succ])


def sums(owner: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    """Exact sums by owner; owner is non-decreasing."""
    c = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=c[1:])
    at = np.searchsorted(owner, np.arange(n + 1))
    return c[at[1:]] - c[at[:-1]]


class Parts:
    """The data of all records for one choice of references: flat arrays by kind, each with its owners (non-decreasing)."""

    def __init__(self, lists: Lists, r: np.ndarray, l_min: int | None):
        """r: for each node its distance to the reference, 0 for none."""
        self.lists, self.r = lists, r.astype(np.int64)
        n = lists.n
        node = np.arange(n)
        ref = node - self.r
        use = self.r > 0
        # links of references, laid out for each node that has one
        size = np.where(use, lists.deg[ref], 0)
        start = np.repeat(lists.offs[ref] - np.r_[0, np.cumsum(size)[:-1]], size)
        at = np.arange(int(size.sum())) + start
        owner = np.repeat(node, size)
        wanted = owner * lists.width + lists.succ[at]
        pos = np.searchsorted(lists.key, wanted)
        hit = np.zeros(len(wanted), bool)
        inside = pos < len(lists.key)
        hit[inside] = lists.key[pos[inside]] == wanted[inside]
        self.mask_owner, self.mask = owner, hit
        copied = np.zeros(len(lists.succ), bool)
        copied[pos[hit]] = True
        self.copied = copied
        self.n_copied = sums(owner, hit.astype(np.int64), n)
        # blocks: runs of the mask, read as if it began with ones; the last run isn't kept
        m = len(hit)
        first = np.zeros(m, bool)
        if m:
            first[0] = True
            first[1:] = owner[1:] != owner[:-1]
            change = first.copy()
            change[1:] |= hit[1:] != hit[:-1]
            begin = np.flatnonzero(change)
            length = np.diff(np.r_[begin, m])
            run_owner, head = owner[begin], first[begin]
            last = np.r_[head[1:], True]
            lead = head & hit[begin]  # a first run of ones is kept as it is, other runs less 1
            value = np.where(lead, length, length - 1)
            keep = ~last
            zero = np.flatnonzero(head & ~hit[begin])  # a mask that begins with zeros has a first run of length 0
            o = np.r_[run_owner[keep], run_owner[zero]]
            v = np.r_[value[keep], np.zeros(len(zero), np.int64)]
            order = np.argsort(np.r_[2 * begin[keep] + 1, 2 * begin[zero]], kind="stable")
            self.block_owner, self.blocks = o[order], v[order]
        else:
            self.block_owner = self.blocks = np.zeros(0, np.int64)
        self.b = np.bincount(self.block_owner, minlength=n)
        # extras: intervals, and residuals
        xo, xs = lists.owner[~copied], lists.succ[~copied]
        self.n_extra = np.bincount(xo, minlength=n)
        k = len(xs)
        single = np.ones(k, bool)
        base = lists.first
        if k and l_min is not None:
            new = np.ones(k, bool)
            new[1:] = (xo[1:] != xo[:-1]) | (xs[1:] != xs[:-1] + 1)
            begin = np.flatnonzero(new)
            length = np.diff(np.r_[begin, k])
            long = length >= l_min
            single = np.repeat(~long, length)
            begin, length = begin[long], length[long]
            io, left = xo[begin], xs[begin]
            head = np.ones(len(io), bool)
            head[1:] = io[1:] != io[:-1]
            delta = left - (io + base)
            delta = np.where(head, fold_np(delta), left - np.r_[0, left[:-1]] - np.r_[0, length[:-1]] - 1) if len(io) else delta
            self.int_owner, self.lefts, self.lens, self.int_left, self.int_len = io, delta, length - l_min, left, length
        else:
            self.int_owner = self.lefts = self.lens = self.int_left = self.int_len = np.zeros(0, np.int64)
        self.i = np.bincount(self.int_owner, minlength=n)
        ro, rs = xo[single], xs[single]
        if len(ro):
            head = np.ones(len(ro), bool)
            head[1:] = ro[1:] != ro[:-1]
            self.residuals = np.where(head, fold_np(rs - (ro + base)), rs - np.r_[0, rs[:-1]] - 1)
        else:
            self.residuals = np.zeros(0, np.int64)
        self.res_owner = ro
        self.n_res = np.bincount(ro, minlength=n)

    def tail(self, k: int, lists: Lists) -> Parts:
        """Without the first k records; lists: the lists without those."""
        if not k:
            return self
        out = object.__new__(Parts)
        out.lists = lists
        for name in ("r", "n_copied", "b", "n_extra", "i", "n_res"):
            setattr(out, name, getattr(self, name)[k:])
        for owner, names in (("mask_owner", ("mask",)), ("block_owner", ("blocks",)), ("int_owner", ("lefts", "lens", "int_left", "int_len")), ("res_owner", ("residuals",))):
            at = np.searchsorted(getattr(self, owner), k)
            setattr(out, owner, getattr(self, owner)[at:] - k)
            for name in names:
                setattr(out, name, getattr(self, name)[at:])
        out.copied = self.copied[self.lists.offs[k] :]
        return out

    def counts(self, p: PackParams) -> dict[str, tuple[np.ndarray, np.ndarray]]:
        """By kind: owners and values of all that is written."""
        d = self.lists.deg
        node = np.arange(self.lists.n)
        some, ref, extra = d > 0, self.r > 0, self.n_extra > 0
        none = np.zeros(0, np.int64)
        by_int = p.l_min is not None
        return {
            "d": (node, d), "r": (node[some], self.r[some]) if p.w > 0 else (none, none), "b": (node[ref], self.b[ref]), "block": (self.block_owner, self.blocks),
            "i": (node[extra], self.i[extra]) if by_int else (none, none), "left": (self.int_owner, self.lefts), "len": (self.int_owner, self.lens),
            "residual": (self.res_owner, self.residuals),
        }

    def bits(self, p: PackParams) -> np.ndarray:
        return sum(self.bits_by_kind(p).values())

    def bits_by_kind(self, p: PackParams) -> dict[str, np.ndarray]:
        return {k: sums(o, codes.lengths(v, p.codes[k]), self.lists.n) for k, (o, v) in self.counts(p).items()}

    def symbols(self, p: PackParams, kinds=KINDS) -> tuple[np.ndarray, ...]:
        """owner, kind (index into KINDS), value, codeword, bits of all symbols in the order of writing."""
        got = self.counts(p)
        owner, kind, value, word, size, rank = [], [], [], [], [], []
        for k in kinds:
            o, v = got[k]
            w, s = codes.words(v, p.codes[k])
            owner.append(o), value.append(v), word.append(w), size.append(s)
            kind.append(np.full(len(o), KINDS.index(k)))
            within = np.arange(len(o)) - np.searchsorted(o, o)
            # lefts and lengths of intervals alternate
            rank.append(np.where(np.isin(k, ("left", "len")), 2 * within + (k == "len"), within))
        owner, kind, value, word, size, rank = map(np.concatenate, (owner, kind, value, word, size, rank))
        group = np.where(kind == KINDS.index("len"), KINDS.index("left"), kind)
        order = np.lexsort((rank, group, owner))
        return owner[order], kind[order], value[order], word[order], size[order]


def layout(parts: Parts, p: PackParams) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Owner, codeword and end (bits from the start of its owner's body) of all symbols but the degrees, in no order, and the bits of each body.
    Where a symbol ends is a sum over its owner's symbols before it, so nothing is sorted."""
    got, n = parts.counts(p), parts.lists.n
    before = np.zeros(n, np.int64)
    out = []
    for kinds in (("r",), ("b",), ("block",), ("i",), ("left", "len"), ("residual",)):
        owner = got[kinds[0]][0]
        both = [codes.words(got[k][1], p.codes[k]) for k in kinds]
        word, size = (np.stack(x, 1).ravel() for x in zip(*both))
        owner = np.repeat(owner, len(kinds))
        c = np.r_[0, np.cumsum(size)]
        at = c[np.searchsorted(owner, np.arange(n + 1))]
        out.append((owner, word, before[owner] + c[1:] - at[owner]))
        before = before + at[1:] - at[:-1]
    owner, word, end = (np.concatenate(x) for x in zip(*out))
    return owner, word, end, before


def costs(lists: Lists, p: PackParams) -> list[tuple[np.ndarray, Parts]]:
    return list(each_cost(lists, p))


def each_cost(lists: Lists, p: PackParams) -> Iterator[tuple[np.ndarray, Parts]]:
    """For r = 0 .. w: bits of each node with its reference at distance r (BIG where there is no such candidate), and the parts, one distance at a time.
    A candidate needs x - r in the range and a successor in common."""
    node = np.arange(lists.n)
    for r in range(p.w + 1):
        ok = (node >= r) & (lists.deg > 0) if r else np.ones(lists.n, bool)
        if r:
            ok[r:] &= lists.deg[:-r] > 0 if r < lists.n else False
        parts = Parts(lists, np.where(ok, r, 0) if r else np.zeros(lists.n, np.int64), p.l_min)
        bits = parts.bits(p)
        if r:
            bits = np.where(ok & (parts.n_copied > 0), bits, BIG)
        yield bits, parts


def chain_lengths(r: np.ndarray) -> np.ndarray:
    """References on the way from each node to one without, by doubling."""
    at, d = np.arange(len(r)) - r, (r > 0).astype(np.int64)
    while (step := d[at]).any():
        d, at = d + step, at[at]
    return d


def roots(r: np.ndarray) -> np.ndarray:
    """The last node of each chain."""
    at = np.arange(len(r)) - r
    while ((nxt := at[at]) != at).any():
        at = nxt
    return at


def choose(bits: np.ndarray, r_max: int | None, known: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """bits: (w + 1) x n. The distance of fewest bits for each node, the smallest of such, and the chain's length. With a limit,
    nodes go from left to right and candidates whose chain would be too long don't count. known: chain lengths of the first nodes, whose choice
    was made before (their distance is given as 0)."""
    w, n = bits.shape[0] - 1, bits.shape[1]
    k = 0 if known is None else len(known)
    if r_max is None or (r_max >= n and not k):
        r = bits.argmin(0)
        if not k:
            return r, chain_lengths(r)
        r[:k] = 0
        root = roots(r)
        return r, chain_lengths(r) + np.where(root < k, known[np.minimum(root, k - 1)], 0)
    r, chain = np.zeros(n, np.int64), [0] * n
    if k:
        chain[:k] = known.tolist()
    if r_max == 0:
        return r, np.array(chain, np.int64)
    order = np.argsort(bits, axis=0, kind="stable")
    useful = k + np.flatnonzero(order[0, k:] != 0)
    for x in useful.tolist():
        for c in order[:, x].tolist():
            if c == 0:
                break
            if chain[x - c] < r_max:
                r[x], chain[x] = c, chain[x - c] + 1
                break
    return r, np.array(chain, np.int64)


def free_cuts(bits: np.ndarray) -> np.ndarray:
    """Whether no node from x on has a profitable candidate before x, for each x: there the choice starts afresh."""
    w, n = bits.shape[0] - 1, bits.shape[1]
    node = np.arange(n)
    low = node.copy()
    for r in range(1, w + 1):
        good = (bits[r] < bits[0]) & (node >= r)
        low = np.where(good, np.minimum(low, node - r), low)
    reach = low.copy()
    for s in range(1, w):
        reach[:-s] = np.minimum(reach[:-s], low[s:]) if s < n else reach[:-s]
    return reach >= node


class Encoded:
    """Lists with their chosen references. With skip, the first lists were encoded before: they are there to be referred to, and chain and low
    have the lengths of their chains and the last nodes of those."""

    def __init__(self, lists: Lists, p: PackParams, forced: np.ndarray | None = None, skip: int = 0, chain: np.ndarray | None = None, low: np.ndarray | None = None):
        self.p = p
        if forced is not None:
            r = forced.astype(np.int64)
            chain = chain_lengths(r)
        else:
            bits = np.stack([b for b, _ in each_cost(lists, p)])
            r, chain = choose(bits, p.r_max, chain if skip else None)
        root = roots(r)
        end = root + lists.first
        if skip:
            end = np.where(root < skip, low[np.minimum(root, skip - 1)], end)
        self.lists, self.r, self.chain, self.low = lists.tail(skip), r[skip:], chain[skip:], end[skip:]
        self.parts = Parts(lists, r, p.l_min).tail(skip, self.lists)
        self.bits = self.parts.bits(p)
        self.ring = chain[len(chain) - min(p.w, len(chain)) :], end[len(end) - min(p.w, len(end)) :]  # of the last w lists, for those that follow


def split(owner: np.ndarray, values: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and values for a list column with a list for each node."""
    return np.searchsorted(owner, np.arange(n + 1)).astype(np.int32), values
