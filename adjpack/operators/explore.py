"""Explorations: codes for large windows, codes by kind of data, and the best record of a given pair of lists."""

from __future__ import annotations

import itertools
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codes
from ..functions.ints import fold_int
from ..params import KINDS, PackParams
from . import kernel, shards
from .graph import Graph


def ref_code_window(g: Graph, ws=(7, 16, 32, 64), r_codes=("unary", "gamma"), p: PackParams | None = None, n_shards: int | None = None) -> DataFrame:
    """w, r_code, m, bits without a chain limit; costs of distances are worked out once for all cells."""
    p = (p or PackParams()).but(r_max=None, w=max(ws))

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        got = kernel.costs(lists, p)
        some = lists.deg > 0
        rows = []
        for code in r_codes:
            bits = []
            for r, (b, _) in enumerate(got):
                was, now = (int(codes.lengths(np.array([r]), c)[0]) for c in (p.codes["r"], code))
                bits.append(np.where(b < kernel.BIG, b + np.where(some, now - was, 0), kernel.BIG))
            bits = np.stack(bits)
            rows += [(w, code, len(lists.succ), int(bits[: w + 1].min(0).sum())) for w in ws]
        w, c, m, b = zip(*rows)
        return pa.table({"w": pa.array(w, pa.int32()), "r_code": list(c), "m": list(m), "bits": list(b)})

    return shards.by_shard(g, shards.cuts(g, p, n_shards), run, "w int, r_code string, m long, bits long").groupBy("w", "r_code").agg(F.sum("m").alias("m"), F.sum("bits").alias("bits"))


def best_codes(g: Graph, p: PackParams | None = None, names=codes.ALL[:9], n_shards: int | None = None) -> DataFrame:
    """kind, code, bits of all numbers of a kind in each code, under the references that p chooses."""
    p = p or PackParams()

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        got = kernel.Encoded(lists, p).parts.counts(p)
        rows = [(k, c, int(codes.lengths(got[k][1], c).sum())) for k in KINDS for c in names]
        k, c, b = zip(*rows)
        return pa.table({"kind": list(k), "code": list(c), "bits": list(b)})

    return shards.by_shard(g, shards.cuts(g, p, n_shards), run, "kind string, code string, bits long").groupBy("kind", "code").agg(F.sum("bits").alias("bits"))


def pair_bits(x: int, sx: list[int], sy: list[int], r: int, kept: list[bool], p: PackParams) -> int:
    """Bits of x's record with reference sy, from which just the kept successors (all of them in sx) are copied."""
    size = lambda n, k: int(codes.lengths(np.array([n]), p.codes[k])[0])
    runs = [(bit, len(list(v))) for bit, v in itertools.groupby(kept)]
    if runs and not runs[0][0]:
        runs.insert(0, (True, 0))
    stored = [n - (i > 0) for i, (_, n) in enumerate(runs[:-1])]
    total = size(len(sx), "d") + size(r, "r") + size(len(stored), "b") + sum(size(v, "block") for v in stored)
    copied = {v for v, k in zip(sy, kept) if k}
    extra = [v for v in sx if v not in copied]
    if not extra:
        return total
    spans, rest = [], list(extra)
    if p.l_min is not None:
        rest = []
        for _, run in itertools.groupby(enumerate(extra), lambda t: t[1] - t[0]):
            run = [v for _, v in run]
            if len(run) >= p.l_min:
                spans.append((run[0], len(run)))
            else:
                rest += run
        total += size(len(spans), "i")
        for i, (a, n) in enumerate(spans):
            total += size(fold_int(a - x) if i == 0 else a - sum(spans[i - 1]) - 1, "left") + size(n - p.l_min, "len")
    for i, v in enumerate(rest):
        total += size(fold_int(v - x) if i == 0 else v - rest[i - 1] - 1, "residual")
    return total


def best_pair(x: int, sx: list[int], sy: list[int], r: int, p: PackParams) -> tuple[int, int]:
    """(bits when all common successors are copied, fewest bits over all choices of copied runs to give up). Runs of common successors
    are kept or given up whole.

    A pass over sx in order, with a state for each way in which what follows can differ: the run of the mask that is open (its bit, and
    where in sy it began), numbers of blocks and intervals so far, the ends of the last interval and residual, and the run of extras that is
    open. States that cost more than copying all, or that another one beats for certain, go; the result is exact for lists of any length (of 800
    links: seconds)."""
    own, place = set(sx), {v: i for i, v in enumerate(sy)}
    full = pair_bits(x, sx, sy, r, [v in own for v in sy], p)
    size = lru_cache(None)(lambda n, k: int(codes.lengths(np.array([n]), p.codes[k])[0]))
    end_of: dict[int, int] = {}  # for the first place of each run of common successors: the place after it
    at = 0
    for bit, v in itertools.groupby(v in own for v in sy):
        n = len(list(v))
        if bit:
            end_of[at] = at + n
        at += n

    def closed(e: tuple) -> tuple[tuple, int]:
        """The extras' state without an open run, and the bits it takes."""
        i, after, last, start, n = e
        if not n:
            return e, 0
        if p.l_min is not None and n >= p.l_min:
            delta = fold_int(start - x) if after is None else start - after - 1
            return (i + 1, start + n, last, 0, 0), size(delta, "left") + size(n - p.l_min, "len")
        bits = 0
        for v in range(start, start + n):
            bits += size(fold_int(v - x) if last is None else v - last - 1, "residual")
            last = v
        return (i, after, last, 0, 0), bits

    def add_extra(e: tuple, v: int) -> tuple[tuple, int]:
        if e[4] and v == e[3] + e[4]:
            return (*e[:4], e[4] + 1), 0
        e, bits = closed(e)
        return (*e[:3], v, 1), bits

    def flip(m: tuple, to: int, at: int) -> tuple[tuple, int]:
        """The mask's state after its bit becomes `to` at a place of sy, and the bits of the run that ends."""
        bit, start, b = m
        if bit == to:
            return m, 0
        return (to, at, b + 1), size(at - start - (b > 0), "block")

    # what two states that go on in the same way can differ by from there on is less than this: a few codewords of the largest numbers
    far = max(sx[-1], x) + 1 if sx else 1
    slack = (3 + (p.l_min or 1)) * size(2 * far, "residual") + 2 * size(2 * far, "left") + 2 * size(len(sx), "len") + 3 * size(len(sy), "block") + 2 * size(len(sy), "b") + 2 * size(len(sx), "i")

    def frontier(states: dict[tuple, int]) -> dict[tuple, int]:
        """Without states that another beats for certain: by more than the slack, or with no more blocks and intervals where all else is equal."""
        if not states:
            return states
        most = min(states.values()) + slack
        same: dict[tuple, list] = {}
        for (m, e, kept), cost in states.items():
            if cost <= most:
                same.setdefault((m[:2], e[1:], kept), []).append((cost, m[2], e[0]))
        out = {}
        for (m, e, kept), found in same.items():
            best: list[tuple[int, int]] = []
            for cost, b, i in sorted(found):
                if not any(b0 <= b and i0 <= i for b0, i0 in best):
                    best.append((b, i))
                    out[(*m, b), (i, *e), kept] = cost
        return out

    fixed = size(len(sx), "d") + size(r, "r")
    states: dict[tuple, int] = {((1, 0, 0), (0, None, None, 0, 0), False): fixed}  # mask, extras, whether the current run is kept
    for v in sx:
        new: dict[tuple, int] = {}

        def put(state: tuple, cost: int, new=new) -> None:
            if cost <= full and cost < new.get(state, full + 1):
                new[state] = cost

        k = place.get(v)
        for (m, e, kept), cost in states.items():
            if k is None:
                e2, bits = add_extra(e, v)
                put((m, e2, kept), cost + bits)
                continue
            for keep in (True, False) if k in end_of else (kept,):
                m2, bits = flip(m, 0, 0) if m == (1, 0, 0) and (k > 0 or not keep) else (m, 0)  # a mask that begins with zeros
                if keep:
                    if k in end_of:
                        m2, more = flip(m2, 1, k)
                        bits += more
                        if end_of[k] < len(sy):
                            m2, more = flip(m2, 0, end_of[k])
                            bits += more
                    put((m2, e, True), cost + bits)
                else:
                    e2, more = add_extra(e, v)
                    put((m2, e2, False), cost + bits + more)
        states = frontier(new)
    best = full
    for (m, e, _), cost in states.items():
        if m == (1, 0, 0) and sy and not (sy[0] in own and end_of.get(0) == len(sy)):
            m, bits = flip(m, 0, 0)
            cost += bits
        some = e[0] > 0 or e[2] is not None or e[4] > 0
        e, bits = closed(e)
        cost += bits + size(m[2], "b") + (size(e[0], "i") if some and p.l_min is not None else 0)
        best = min(best, cost)
    return full, best


def redundant_intervals(g: Graph, p: PackParams | None = None, n_shards: int | None = None) -> DataFrame:
    """node, full, best for all nodes with a reference: what giving up copied runs can save. Pairs of lists are dealt anew by node, since each takes long; pairs that
    differ by a shift alone are worked out once in a task."""
    p = p or PackParams()

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        e = kernel.Encoded(lists, p)
        at = np.flatnonzero(e.r > 0)
        out = [(i + lists.first, int(e.r[i]), lists.of(i + lists.first), lists.of(i + lists.first - int(e.r[i]))) for i in at.tolist()]
        node, r, sx, sy = zip(*out) if out else ((), (), (), ())
        return pa.table({"node": pa.array(node, pa.int64()), "r": pa.array(r, pa.int64()), "sx": pa.array(sx, pa.list_(pa.int64())), "sy": pa.array(sy, pa.list_(pa.int64()))})

    def pairs(batches):
        known: dict[tuple, tuple[int, int]] = {}
        for b in batches:
            out = []
            for x, r, sx, sy in zip(*(c.to_pylist() for c in b.columns)):
                key = r, tuple(v - x for v in sx), tuple(v - x for v in sy)
                if key not in known:
                    if len(known) > 10_000:
                        known.clear()
                    known[key] = best_pair(x, sx, sy, r, p)
                out.append((x, *known[key]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], names=["node", "full", "best"])

    found = shards.by_shard(g, shards.cuts(g, p, n_shards), run, "node long, r long, sx array<long>, sy array<long>")
    tasks = max(int(g.arcs.sparkSession.conf.get("spark.sql.shuffle.partitions")), found.sparkSession.sparkContext.defaultParallelism)
    return found.repartition(tasks, "node").mapInArrow(pairs, "node long, full long, best long")


def grid(g: Graph, ws=(1, 7), l_mins=(2, 3, None), residuals=("zeta2", "zeta3", "gamma"), p: PackParams | None = None, n_shards: int | None = None) -> DataFrame:
    """w, l_min (0: no intervals), residual (its code), bits for all combinations, without a chain limit unless p has one: parameters work together,
    so they are tried together. Costs of a least length and code are worked out once for all windows."""
    p = p or PackParams(r_max=None)

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        rows = []
        for lm in l_mins:
            for code in residuals:
                bits = np.stack([b for b, _ in kernel.costs(lists, p.but(w=max(ws), l_min=lm).with_code(residual=code))])
                for w in ws:
                    r, _ = kernel.choose(bits[: w + 1], p.r_max)
                    rows.append((w, lm or 0, code, int(bits[r, np.arange(lists.n)].sum())))
        w, lm, code, total = zip(*rows)
        return pa.table({"w": pa.array(w, pa.int32()), "l_min": pa.array(lm, pa.int32()), "residual": list(code), "bits": list(total)})

    return shards.by_shard(g, shards.cuts(g, p, n_shards), run, "w int, l_min int, residual string, bits long").groupBy("w", "l_min", "residual").agg(F.sum("bits").alias("bits"))
