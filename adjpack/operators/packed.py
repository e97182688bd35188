"""Packed graphs: writing records as bits, and reading them by sequential scan or at random.

A shard's lists are written in blocks of J nodes: a block is a row with the out-degrees in one binary and the bodies in another. Degrees of a whole block
are known without decoding any list, so a list can be passed over by its own symbols alone. A node without successors has an
empty body. No position is stored but that of each block, which is its row. A reader passes over the lists before the one it looks for, or
has an index of every jump-th position made when the graph is loaded (indexed()); its size is that of offsets.sizes.

All rows of a shard lie in one partition, as pack() and read() leave them, so scans and recompression are narrow: no shuffle. Random
access joins the ids with the rows' heads, and then only the blocks from low_node's to the id's own are read, which hold the lists of its chain,
and the out-degrees (not the bodies) of the W nodes before them, which lists that are passed over may refer to.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codes
from ..functions.ints import unfold_int
from ..params import ADJ, PACKED, PackParams
from ..sources.tables import new_folder
from . import iters, kernel, shards
from .decode import Blocks
from .graph import Graph


def pack(g: Graph, p: PackParams | None = None, n_shards: int | None = None) -> PackedGraph:
    """One shuffle of arcs; a shard is encoded in one task, some lists at a time, so that its size doesn't matter for memory."""
    p = p or PackParams()

    def run(batches):
        for s in shards.walk(batches, p.w, unit=p.j):
            chain, low = s.kept or (None, None)
            e = kernel.Encoded(s.lists, p, skip=s.skip, chain=chain, low=low)
            s.kept = e.ring
            yield from packed_table(e, s.first, s.own).to_batches()

    return PackedGraph(shards.in_order(g, shards.cuts(g, p, n_shards, unit=p.j)).mapInArrow(run, PACKED), p, g.n_src)


PACKED_NAMES = [x.split()[0] for x in PACKED.split(", ")]


def binaries(word: np.ndarray, end: np.ndarray, size: np.ndarray) -> pa.Array:
    """One binary for each block: codewords that end at bit end of their block's bytes; end counts from the start of all bytes."""
    data = codes.write_at(word, end, int(size.sum()) * 8)
    at = np.r_[0, np.cumsum(size)]
    if at[-1] < 1 << 31:
        return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(at.astype(np.int32)), pa.py_buffer(data)])
    return pa.array([data[a:z] for a, z in zip(at, at[1:])], pa.binary())


def packed_table(e: kernel.Encoded, shard: int | None = None, nodes: int | None = None) -> pa.Table:
    """The rows of a shard, or of some blocks of it: shard and nodes are its first node and how many it has then."""
    lists, p = e.lists, e.p
    shard, nodes = (lists.first, lists.n) if shard is None else (shard, nodes)
    first = np.unique(np.maximum(lists.first, np.arange(lists.first // p.j * p.j, lists.first + lists.n, p.j)))
    at = first - lists.first
    count = np.diff(np.r_[at, lists.n])
    of = np.repeat(np.arange(len(first)), count)  # block of each node
    per = lambda bits: np.add.reduceat(bits, at) if len(at) else np.zeros(0, np.int64)

    def begins(bits: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Where each node's bits begin if blocks are whole bytes; bits and bytes of each block."""
        total = per(bits)
        size = -(-total // 8)
        return (np.cumsum(size) - size)[of] * 8 + np.cumsum(bits) - bits - (np.cumsum(total) - total)[of], total, size

    d_word, d_bits = codes.words(lists.deg, p.codes["d"])
    d_at, d_total, d_size = begins(d_bits)
    owner, word, end, body = kernel.layout(e.parts, p)
    b_at, b_total, b_size = begins(body)
    low = np.minimum.reduceat(e.low, at) if len(at) else at
    k = len(first)
    cols = {
        "shard": np.full(k, shard), "shard_nodes": np.full(k, nodes), "block": first // p.j, "first_node": first, "n_nodes": pa.array(count, pa.int32()), "low_node": low,
        "degrees": binaries(d_word, d_at + d_bits, d_size), "payload": binaries(word, b_at[owner] + end, b_size), "degree_bits": d_total, "payload_bits": b_total,
    }
    return pa.table({c: cols[c] for c in PACKED_NAMES})


# ---------------------------------------------------------------- whole shards in the rows of a partition

#: Nodes from which on the shards that have come in are decoded together.
GATHER = 1 << 16


def whole_shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Rows of one or several whole shards, in order of their nodes. Rows of a shard must follow each other."""
    held: list[pa.RecordBatch] = []
    shard, left, nodes = None, 0, 0
    for b in batches:
        ids, size, total = (b.column(b.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("shard", "n_nodes", "shard_nodes"))
        edge = np.r_[0, np.flatnonzero(np.diff(ids)) + 1, len(ids)]
        for a, z in zip(edge, edge[1:]):
            if z == a:
                continue
            if shard != ids[a]:
                if left:
                    raise RuntimeError(f"rows of shard {shard} aren't all together: use gathered()")
                if nodes >= GATHER:
                    yield pa.Table.from_batches(held).sort_by("first_node")
                    held, nodes = [], 0
                shard, left = ids[a], int(total[a])
            held.append(b.slice(a, z - a))
            left -= int(size[a:z].sum())
            nodes += int(size[a:z].sum())
    if left:
        raise RuntimeError(f"rows of shard {shard} aren't all together: use gathered()")
    if held:
        yield pa.Table.from_batches(held).sort_by("first_node")


def blocks_of(t: pa.Table, p: PackParams, jump: int | None = None) -> Blocks:
    """t: rows in order of first_node."""
    get = lambda c: t[c].to_pylist()
    return Blocks(t["first_node"].to_numpy(), t["n_nodes"].to_numpy(), get("degrees"), get("payload"), p, get("starts") if jump else None, jump)


def decoded(t: pa.Table, p: PackParams, links: int = kernel.CHUNK) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Nodes, offsets and successors of all lists of t (whole shards, in order), about so many links at a time: the w lists before are carried
    along as they are, and of their blocks only the out-degrees are read again."""
    held = np.zeros(0, np.int64)  # the successors of the lists that are carried, one after the other
    carried = 0
    for a in range(0, t.num_rows, max(1, GATHER // p.j)):
        part = t.slice(a, max(1, GATHER // p.j))
        heads = Blocks(part["first_node"].to_numpy(), part["n_nodes"].to_numpy(), part["degrees"].to_pylist(), [b""] * part.num_rows, p)
        size = np.add.reduceat(heads.deg, heads.begin) if part.num_rows else heads.begin
        edge = np.flatnonzero(np.r_[True, np.diff((np.cumsum(size) - size) // links) > 0])
        for i, j in zip((edge + a).tolist(), [*(edge[1:] + a).tolist(), a + part.num_rows]):
            k, nodes = i, 0  # rows from k on have the nodes that are carried
            while nodes < carried:
                k -= 1
                nodes += t["n_nodes"][k].as_py()
            rows = t.slice(k, j - k)
            b = Blocks(rows["first_node"].to_numpy(), rows["n_nodes"].to_numpy(), rows["degrees"].to_pylist(), [b""] * (i - k) + rows["payload"].slice(i - k).to_pylist(), p)
            own = int(b.begin[i - k])
            places = np.arange(own - carried, b.n)
            if carried:
                old = places[:carried]
                b.parsed[old] = True
                b.parts["res_owner"].append(np.repeat(old, b.deg[old])), b.parts["res"].append(held)
            lanes = np.arange(i - k, j - k)
            b.parse(lanes, np.r_[b.lane_first[1:], b.n][lanes])
            offs, succ = b.lists(places)
            yield b.node[own:], offs[own:] - offs[own], succ[offs[own] :]
            carried = min(p.w, len(places))
            held = succ[offs[b.n - carried] :]


def adjacency_batches(node: np.ndarray, offs: np.ndarray, succ: np.ndarray, links: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """ADJ rows, of about so many links each."""
    edge = np.unique(np.r_[0, np.searchsorted(offs, np.arange(links, int(offs[-1]), links)), len(node)])
    for a, z in zip(edge, edge[1:]):
        o = offs[a : z + 1] - offs[a]
        yield pa.RecordBatch.from_arrays([pa.array(node[a:z]), pa.array(np.diff(o)), pa.ListArray.from_arrays(pa.array(o.astype(np.int32)), pa.array(succ[offs[a] : offs[z]]))], names=["node", "d", "succ"])


DEEP = 100


class Shard:
    """Decodes single lists of one shard from (some of) its packed rows, number by number; counts what it handles."""

    def __init__(self, rows: list[dict], p: PackParams):
        self.p, self.rows = p, sorted(rows, key=lambda r: r["first_node"])
        self.firsts = np.array([r["first_node"] for r in self.rows])
        self.open: dict[int, tuple] = {}
        self.memo: dict[int, list[int]] = {}
        self.touched = self.lists_decoded = self.skipped = 0

    def block(self, x: int) -> tuple:
        """Degrees, bits, known positions (of the k-th body, for some k) and first node of x's block."""
        k = int(np.searchsorted(self.firsts, x, "right")) - 1
        if k not in self.open:
            r = self.rows[k]
            read = codes.BitReader(r["degrees"], r["degree_bits"]).reader(self.p.codes["d"])
            deg = [read() for _ in range(r["n_nodes"])]
            if len(self.open) > 64:
                self.open.clear()
            self.open[k] = (deg, codes.BitReader(r["payload"], r["payload_bits"]), [0], r["first_node"])
        return self.open[k]

    def degree(self, x: int) -> int:
        deg, _, _, first = self.block(x)
        return deg[x - first]

    def heads(self, x: int):
        """Out-degree, distance, stored runs, intervals (left, length) and a generator of residuals. Lists before it in the block are passed over
        once; their ends are then known."""
        deg, bits, known, first = self.block(x)
        k = x - first
        while len(known) <= k:
            i = len(known) - 1
            bits.at = known[i]
            if deg[i]:
                self.body(first + i, deg[i], bits, all_residuals=True)
                self.skipped += 1
            known.append(bits.at)
        if not deg[k]:
            return 0, 0, [], [], iter(())
        bits.at = known[k]
        return self.body(x, deg[k], bits)

    def body(self, x: int, d: int, bits: codes.BitReader, all_residuals: bool = False):
        p = self.p
        read = {k: bits.reader(c) for k, c in p.codes.items()}
        r = read["r"]() if p.w else 0
        runs, size, copied = [], 0, 0
        if r:
            size = self.degree(x - r)
            runs = [read["block"]() + (i > 0) for i in range(read["b"]())]
            left = size - sum(runs)
            copied = sum(runs[::2]) + (left if len(runs) % 2 == 0 else 0)
        extra, spans = d - copied, []
        if extra and p.l_min is not None:
            for i in range(read["i"]()):
                v = read["left"]()
                start = x + unfold_int(v) if i == 0 else spans[-1][0] + spans[-1][1] + v + 1
                spans.append((start, read["len"]() + p.l_min))
        count = extra - sum(n for _, n in spans)
        if all_residuals:
            for _ in range(count):
                read["residual"]()
            return None
        self.touched += 1 + 2 * len(spans) + len(runs)
        start = bits.at

        def residuals():
            prev, at = None, start
            for _ in range(count):
                bits.at = at
                v = read["residual"]()
                at = bits.at
                prev = x + unfold_int(v) if prev is None else prev + v + 1
                self.touched += 1
                yield prev

        return d, r, runs, spans, residuals()

    def eager(self, x: int, memo: bool = True) -> list[int]:
        """The whole list, by whole lists of all references on its chain; without recursion."""
        chain, y = [], x
        while y not in self.memo:
            h = self.heads(y)
            chain.append((y, (*h[:4], list(h[4]))))
            if not h[1]:
                break
            y -= h[1]
        for y, (d, r, runs, spans, rest) in reversed(chain):
            self.lists_decoded += 1
            ref = self.memo[y - r] if r else []
            out = iters.expand_mask(ref, runs) if r else []
            self.touched += len(ref)
            out = sorted(out + [v for a, n in spans for v in range(a, a + n)] + rest)
            self.memo[y] = out
        got = self.memo[x]
        if not memo or len(self.memo) > 10_000:
            self.memo = {}
        return got

    def lazy(self, x: int) -> iters.Skipping:
        """An iterator over the list that reads heads of the chain's records at once and all else on demand. Beyond DEEP references the
        rest of the chain is decoded whole, so that iterators nest to a bounded depth."""
        chain, y = [], x
        while True:
            d, r, runs, spans, rest = self.heads(y)
            chain.append((runs, iters.Merged(iters.chain_spans(spans), iters.Plain(rest))))
            if not r:
                out = chain.pop()[1]
                break
            y -= r
            if len(chain) >= DEEP:
                out = iters.Plain(self.eager(y))
                break
        for runs, own in reversed(chain):
            out = iters.Merged(iters.Masked(out, runs), own)
        return out


class PackedGraph:
    """rows: PACKED, and starts where there is an index of every jump-th position; p: parameters; n: nodes."""

    def __init__(self, rows: DataFrame, p: PackParams, n: int, jump: int | None = None):
        self.rows, self.p, self.n, self.jump = rows, p, n, jump

    # ------------------------------------------------------------ whole graphs

    def scan(self) -> DataFrame:
        """ADJ of all nodes; narrow."""
        p = self.p

        def run(batches):
            for t in whole_shards(batches):
                for got in decoded(t, p):
                    yield from adjacency_batches(*got)

        return self.rows.select("shard", "shard_nodes", "first_node", "n_nodes", "degrees", "payload").mapInArrow(run, ADJ)

    def arcs(self) -> DataFrame:
        return self.scan().select(F.col("node").alias("src"), F.explode("succ").alias("dst"))

    def repack(self, p: PackParams) -> PackedGraph:
        """The same graph under other parameters: shards are decoded and encoded one by one, without a shuffle."""
        own = self.p

        def run(batches):
            for t in whole_shards(batches):
                b = blocks_of(t, own)
                b.parse_all()
                offs, succ = b.lists()
                shard = np.repeat(t["shard"].to_numpy(), b.count)
                edge = np.r_[0, np.flatnonzero(np.diff(shard)) + 1, b.n]
                for a, z in zip(edge, edge[1:]):
                    lists = kernel.Lists(int(b.node[a]), offs[a : z + 1] - offs[a], succ[offs[a] : offs[z]])
                    yield from packed_table(kernel.Encoded(lists, p)).to_batches()

        return PackedGraph(self.rows.select("shard", "shard_nodes", "first_node", "n_nodes", "degrees", "payload").mapInArrow(run, PACKED), p, self.n)

    def indexed(self, jump: int) -> PackedGraph:
        """With the bit positions of every jump-th body in each block, as found by one narrow pass; jump must divide the nodes of a block."""
        p = self.p
        if p.j % jump:
            raise ValueError(f"a jump of {jump} doesn't divide blocks of {p.j}")
        if jump == p.j:
            return PackedGraph(self.rows.select(*PACKED_NAMES), p, self.n)

        def run(batches):
            for t in whole_shards(batches):
                b = blocks_of(t, p)
                b.parse_all()
                starts = [(b.body_at[a : a + n : jump] - pos).tolist() for a, n, pos in zip(b.begin, b.count, b.lane_pos)]
                yield from t.select(PACKED_NAMES).append_column("starts", pa.array(starts, pa.list_(pa.int64()))).combine_chunks().to_batches()

        return PackedGraph(self.rows.select(*PACKED_NAMES).mapInArrow(run, f"{PACKED}, starts array<long>"), p, self.n, jump)

    def skips(self, jumps=(1, 4, 16, 64)) -> DataFrame:
        """jump, n, read, passed: for single accesses to all nodes, how many lists of their chains are read and how many others are passed over to
        find those, if every jump-th position is known."""
        p = self.p

        def run(batches):
            for t in whole_shards(batches):
                b = blocks_of(t, p)
                b.parse_all()
                up, chain = np.arange(b.n) - b.r, b.depth()
                for jump in jumps:
                    at, total = up, b.node % jump
                    live = b.r > 0
                    while live.any():
                        total = total + np.where(live, total[at], 0)
                        live, at = live & live[at], at[at]
                    yield pa.RecordBatch.from_pydict({"jump": pa.array([jump], pa.int32()), "n": [b.n], "read": [int((chain + 1).sum())], "passed": [int(total.sum())]})

        s = lambda c: F.sum(c).alias(c)
        return self.rows.select("shard", "shard_nodes", "first_node", "n_nodes", "degrees", "payload").mapInArrow(run, "jump int, n long, read long, passed long").groupBy("jump").agg(s("n"), s("read"), s("passed"))

    # ------------------------------------------------------------ random access

    def _each(self, ids: DataFrame, run, schema: str, whole: bool = False, cols: tuple[str, ...] = ("node",)) -> DataFrame:
        """run(rows of the blocks that the chains of some ids need, those ids) by shard; whole: all blocks of the shards they lie in."""
        p = self.p
        want = ids.select(*cols).where((F.col("node") >= 0) & (F.col("node") < self.n)).distinct().withColumn("block", F.expr(f"node div {p.j}"))
        heads = self.rows.select(*[F.col(c).alias(c) for c in ("shard", "block", "first_node", "n_nodes", "low_node")])  # columns of their own
        at = want.join(heads, "block").where("node >= first_node AND node < first_node + n_nodes").select("shard", *cols, "first_node", "low_node")
        if whole:
            rows = self.rows.join(at.select("shard").distinct(), "shard", "left_semi")
        else:
            low, before = F.expr(f"low_node div {p.j}"), F.expr(f"greatest(low_node div {p.j} * {p.j} - {p.w}, shard) div {p.j}")
            need = at.select("shard", before.alias("before"), low.alias("low"), F.expr(f"first_node div {p.j}").alias("own")).distinct()
            need = need.select("shard", "low", F.explode(F.sequence("before", "own")).alias("block")).groupBy("shard", "block").agg(F.max(F.col("block") >= F.col("low")).alias("body"))
            names = [c for c in self.rows.columns if c != "payload"]
            rows = self.rows.join(need, ["shard", "block"]).select(*names, F.when(F.col("body"), F.col("payload")).otherwise(F.lit(b"")).alias("payload"))
        return rows.groupBy("shard").cogroup(at.select("shard", *cols).groupBy("shard")).applyInArrow(lambda t, w: run(t.sort_by("first_node"), w), schema)

    def lookup(self, ids: DataFrame) -> DataFrame:
        """ADJ of ids, through their reference chains."""
        p, jump = self.p, self.jump

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            b = blocks_of(t, p, jump)
            want = np.sort(w["node"].to_numpy())
            k = np.searchsorted(b.first, want, "right") - 1
            at = b.begin[k] + want - b.first[k]
            offs, succ = b.lists(b.parse_for(at))
            d = b.deg[at]
            to = np.r_[0, np.cumsum(d)]
            flat = succ[np.repeat(offs[at] - to[:-1], d) + np.arange(int(to[-1]))]
            return pa.Table.from_batches(list(adjacency_batches(want, to, flat)))

        return self._each(ids, run, ADJ)

    def access(self, ids: DataFrame) -> DataFrame:
        """shard, ids, blocks, headers, lists, needed: what lookup(ids) reads of each shard: whole blocks and headers of others, lists, and those of them
        that are on the ids' chains."""
        p, jump = self.p, self.jump

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            b = blocks_of(t, p, jump)
            want = w["node"].to_numpy()
            k = np.searchsorted(b.first, want, "right") - 1
            need = b.parse_for(b.begin[k] + want - b.first[k])
            whole = sum(len(v) > 0 for v in t["payload"].to_pylist())
            return pa.table({"shard": t["shard"][:1], "ids": [len(want)], "blocks": [whole], "headers": [len(b.first) - whole], "lists": [int(b.parsed.sum())], "needed": [len(need)]})

        return self._each(ids, run, "shard long, ids long, blocks long, headers long, lists long, needed long")

    def first_k(self, ids: DataFrame, k: int) -> DataFrame:
        """node, succ: the first k successors of ids, without expanding lists."""
        p = self.p

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            s, want = Shard(t.to_pylist(), p), sorted(w["node"].to_pylist())
            return pa.table({"node": pa.array(want, pa.int64()), "succ": pa.array([s.lazy(x).take(k) for x in want], pa.list_(pa.int64()))})

        return self._each(ids, run, "node long, succ array<long>")

    def one_by_one(self, ids: DataFrame, lazy: bool) -> DataFrame:
        """ADJ of ids, each list read number by number and for itself: by iterators, or by whole lists of its chain. To compare the two."""
        p = self.p

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            s, want = Shard(t.to_pylist(), p), sorted(w["node"].to_pylist())
            got = [list(s.lazy(x)) if lazy else s.eager(x, memo=False) for x in want]
            return pa.table({"node": pa.array(want, pa.int64()), "d": pa.array([len(v) for v in got], pa.int64()), "succ": pa.array(got, pa.list_(pa.int64()))})

        return self._each(ids, run, ADJ)

    def degree(self, ids: DataFrame) -> DataFrame:
        """node, d: only headers of the ids' own blocks are read."""
        p = self.p
        heads = self.rows.select("block", "first_node", "n_nodes", "degrees")
        want = ids.select("node").distinct().withColumn("block", F.expr(f"node div {p.j}"))
        at = want.join(heads, "block").where("node >= first_node AND node < first_node + n_nodes").groupBy("first_node", "n_nodes", "degrees").agg(F.collect_list("node").alias("ids"))  # p.j ids at most

        def run(batches):
            for b in batches:
                if b.num_rows:
                    t = pa.Table.from_batches([b])
                    x = Blocks(t["first_node"].to_numpy(), t["n_nodes"].to_numpy(), t["degrees"].to_pylist(), [b""] * b.num_rows, p)
                    own = t["ids"].combine_chunks()
                    ids, many = own.flatten().to_numpy(), np.diff(own.offsets.to_numpy())
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(x.deg[np.repeat(x.begin - x.first, many) + ids])], names=["node", "d"])

        return at.mapInArrow(run, "node long, d long")

    def has_arc(self, pairs: DataFrame) -> DataFrame:
        """pairs: src, dst. src, dst, found for each different pair of a node; the lazy iterator stops at the first successor not below dst."""
        p = self.p

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            s = Shard(t.to_pylist(), p)
            pairs = sorted(zip(w["node"].to_pylist(), w["dst"].to_pylist()))
            found, at, it, v = [], None, None, None
            for x, y in pairs:  # one pass over a list for all of its pairs
                if x != at:
                    at, it = x, s.lazy(x)
                    v = next(it, None)
                while v is not None and v < y:
                    v = next(it, None)
                found.append(v == y)
            return pa.table({"src": pa.array([x for x, _ in pairs], pa.int64()), "dst": pa.array([y for _, y in pairs], pa.int64()), "found": pa.array(found, pa.bool_())})

        return self._each(pairs.select(F.col("src").alias("node"), "dst"), run, "src long, dst long, found boolean", cols=("node", "dst"))

    def touched(self, ids: DataFrame, k: int | None = None) -> DataFrame:
        """node, lazy, eager: numbers that a reader handles to give the first k successors (all without k)."""
        p = self.p

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            s = Shard(t.to_pylist(), p)
            out = {"node": [], "lazy": [], "eager": []}
            for x in sorted(w["node"].to_pylist()):
                s.touched = 0
                s.lazy(x).take(k if k is not None else s.degree(x))
                lazy, s.touched = s.touched, 0
                s.eager(x, memo=False)
                out["node"].append(x), out["lazy"].append(lazy), out["eager"].append(s.touched)
            return pa.table({c: pa.array(v, pa.int64()) for c, v in out.items()})

        return self._each(ids, run, "node long, lazy long, eager long")

    def positioning(self, ids: DataFrame) -> DataFrame:
        """node, header, plain: records that must be read to reach node from its block's start. With degrees in a header only those
        before it; where each record has its own out-degree inside, also those of all their references, on and on, since a record's end is known
        only with the out-degree of its reference."""
        p = self.p

        def run(t: pa.Table, w: pa.Table) -> pa.Table:
            s = Shard(t.to_pylist(), p)
            header, plain = [], []
            ref: dict[int, int] = {}
            start = lambda x: max(x // p.j * p.j, int(s.firsts[0]))
            want = sorted(w["node"].to_pylist())
            for x in want:
                need = list(range(start(x), x))
                header.append(len(need))
                seen: set[int] = set()
                while need:
                    y = need.pop()
                    if y in seen:
                        continue
                    seen.add(y)
                    if y not in ref:
                        ref[y] = s.heads(y)[1]
                    if ref[y]:  # its reference's record lies in a block that is read from its start
                        z = y - ref[y]
                        need += range(start(z), z + 1)
                plain.append(len(seen))
            return pa.table({"node": pa.array(want, pa.int64()), "header": pa.array(header, pa.int64()), "plain": pa.array(plain, pa.int64())})

        return self._each(ids, run, "node long, header long, plain long", whole=True)

    # ------------------------------------------------------------ measures and storage

    def measures(self) -> DataFrame:
        """n, m from headers aside: total bits, as written."""
        return self.rows.agg(F.sum("n_nodes").cast("long").alias("n"), F.sum("degree_bits").alias("degree_bits"), F.sum("payload_bits").alias("payload_bits"))

    def gathered(self) -> PackedGraph:
        """The same rows with those of each shard in one partition again, by a shuffle."""
        return PackedGraph(self.rows.repartition("shard").sortWithinPartitions("shard", "first_node"), self.p, self.n, self.jump)

    def stored(self, name: str = "packed") -> PackedGraph:
        """Written under the shared folder and read back: lineage ends there."""
        spark = self.rows.sparkSession
        at = new_folder(spark, name)
        self.write(at)
        return PackedGraph.read(spark, at)

    def write(self, path: str) -> None:
        """Rows as Parquet with a folder and one file for each shard, and the parameters beside them as one row of JSON text."""
        import json
        from dataclasses import asdict

        self.rows.sortWithinPartitions("shard", "block").write.partitionBy("shard").parquet(f"{path}/lists")
        meta = json.dumps({"params": asdict(self.p), "n": self.n, "jump": self.jump})
        self.rows.sparkSession.createDataFrame([(meta,)], "value string").coalesce(1).write.text(f"{path}/meta")

    @classmethod
    def read(cls, spark, path: str) -> PackedGraph:
        import json

        meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
        names = PACKED_NAMES + ["starts"] * (meta["jump"] is not None)
        schema = f"{PACKED}, starts array<long>" if meta["jump"] is not None else PACKED
        return cls(spark.read.schema(schema).parquet(f"{path}/lists").select(*names), PackParams(**meta["params"]), meta["n"], meta["jump"])
