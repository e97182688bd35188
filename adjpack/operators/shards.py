"""Whole graphs through the shard kernel: costs, choices, records and measures.

Arcs are dealt by src into shards of contiguous nodes: one shuffle, after which all is narrow. Shards are cut by links, from counts over at most
MAX_CELLS ranges of nodes, so dense ranges make short shards and a hub has one to itself. References don't
cross shards, so with a given number of shards a few lists lose candidates (measured as C15), as in packing, records and symbols.
exact_candidates and exact_choice take in W lists of halo and pass over islands instead, and give the sequential answer for any sharding.
candidates, choice and grid do so wherever the number of shards isn't given and there is more than one: their rows don't depend on size.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..params import CANDS, CHOICE, KINDS, RECORD, SYMBOLS, PackParams
from ..sources.tables import cut
from . import kernel
from .graph import Graph

#: Ranges of nodes that links are counted over: rows that the driver gets, and that are broadcast, at most.
MAX_CELLS = 1 << 20


@dataclass
class Cuts:
    """Shards of contiguous nodes: the first node of each (first[0] is 0), n nodes in all. All boundaries are multiples of cell."""

    first: np.ndarray
    n: int
    cell: int
    even: bool  # every cell is a shard

    @property
    def many(self) -> bool:
        return len(self.first) > 1

    def sizes(self) -> np.ndarray:
        return np.diff(np.r_[self.first, self.n])

    def shard_of(self, df: DataFrame, node: Column, name: str) -> DataFrame:
        """df with the first node of the shard that node lies in."""
        if not self.many:
            return df.withColumn(name, F.lit(0).cast("long"))
        cell = F.floor(node / self.cell) if self.cell == 1 else (node - F.pmod(node, F.lit(self.cell))) / self.cell
        if self.even:
            return df.withColumn(name, node - F.pmod(node, F.lit(self.cell)))
        cells = np.arange(-(-self.n // self.cell))
        at = self.first[np.searchsorted(self.first, cells * self.cell, "right") - 1]
        table = df.sparkSession.createDataFrame(pa.table({"__cell": cells, name: at}))  # MAX_CELLS rows at most
        return df.withColumn("__cell", cell.cast("long")).join(F.broadcast(table), "__cell").drop("__cell")


def cuts(g: Graph, p: PackParams, shards: int | None = None, unit: int = 1, least: int = 1) -> Cuts:
    """Shards whose boundaries are multiples of unit and which have at least `least` nodes: so many of equal size, or, without a number, of
    shard_links links each (one pass counts them)."""
    up = lambda v: max(1, -(-v // unit)) * unit
    n = g.n_src
    if shards is not None:
        size = up(max(-(-n // shards), least))
        return Cuts(np.arange(0, max(n, 1), size), n, size, True)
    cell = up(max(least, 64, -(-n // MAX_CELLS)))
    got = g.arcs.groupBy(F.expr(f"src div {cell}").alias("cell")).agg(F.count("*").alias("m")).toArrow()
    links = np.zeros(max(1, -(-n // cell)), np.int64)
    links[got["cell"].to_numpy()] = got["m"].to_numpy()
    before = np.cumsum(links) - links
    new = np.r_[True, np.diff(before // p.shard_links) > 0]
    return Cuts(np.flatnonzero(new) * cell, n, cell, False)


def dealt(g: Graph, c: Cuts, halo: int = 0) -> DataFrame:
    """shard (its first node), src, dst; with a halo, arcs of the last `halo` nodes before a shard go to it as well. Each shard also has a row
    that tells its size: src is negative there and dst the number of nodes."""
    arcs = c.shard_of(g.arcs.select("src", "dst"), F.col("src"), "shard").select("shard", "src", "dst")
    if halo and c.many:
        both = c.shard_of(arcs, F.least(F.col("src") + halo, F.lit(c.n - 1)), "after")
        arcs = both.select(F.explode(F.array_distinct(F.array("shard", "after"))).alias("shard"), "src", "dst")
    spark = arcs.sparkSession
    if c.even:
        first = spark.range(len(c.first)).select((F.col("id") * c.cell).alias("shard"))
        every = first.select("shard", F.lit(-1).cast("long").alias("src"), F.least(F.lit(c.cell), c.n - F.col("shard")).cast("long").alias("dst"))
    else:
        every = spark.createDataFrame(pa.table({"shard": c.first, "src": np.full(len(c.first), -1), "dst": c.sizes()}))
    return arcs.unionAll(every.where("dst > 0"))


def lists_of(t: pa.Table, halo: int = 0) -> tuple[kernel.Lists, int, int]:
    """The lists of a shard's rows, the first own node and how many."""
    first = t["shard"][0].as_py()
    tells = pc.less(t["src"], 0)
    own = t.filter(tells)["dst"][0].as_py()
    low = max(0, first - halo)
    t = t.filter(pc.invert(tells))
    return kernel.Lists.of_arcs(t["src"].to_numpy(), t["dst"].to_numpy(), low, first + own - low), first, own


def by_shard(g: Graph, c: Cuts, run, schema: str, halo: int = 0) -> DataFrame:
    return dealt(g, c, halo).groupBy("shard").applyInArrow(lambda t: run(*lists_of(t, halo)), schema)


def in_order(g: Graph, c: Cuts, halo: int = 0, only: list[int] | None = None) -> DataFrame:
    """dealt(), each shard's rows in one partition and in order of their nodes, its size first: for walk(). only: some shards, by their first nodes.

    Rows are sorted by one number, which Spark does by its digits: src + shard grows along a shard and from one to the next, as no shard but the last has fewer
    nodes than the halo. The links of a list come in any order."""
    rows = dealt(g, c, halo)
    if only is not None:
        rows = rows.where(F.col("shard").isin(only))
    order = F.when(F.col("src") < 0, 4 * F.col("shard") - 2 * halo - 1).otherwise(2 * (F.col("src") + F.col("shard")))
    return rows.repartition("shard").withColumn("__order", order).sortWithinPartitions("__order").drop("__order")


class Walk:
    """A shard on the way from its first node to its last: lists, of which the first `skip` have come before; start: the node after those; own: nodes
    of the shard; kept: what a user takes along from one part to the next."""

    def __init__(self, first: int, own: int, halo: int):
        self.first, self.own, self.start = first, own, max(0, first - halo)
        self.lists: kernel.Lists | None = None
        self.skip, self.kept = 0, None
        self.src: list[np.ndarray] = []
        self.dst: list[np.ndarray] = []
        self.held = 0

    def add(self, src: np.ndarray, dst: np.ndarray) -> None:
        if len(src):
            self.src.append(src), self.dst.append(dst)
            self.held += len(src)

    def parts(self, w: int, unit: int, links: int, end: bool) -> Iterator[Walk]:
        """Itself with the next lists, as soon as there are so many links of whole lists."""
        to = self.first + self.own
        if not end:
            if self.held < links or (to := int(self.src[-1][-1]) // unit * unit) <= self.start:
                return
        src, dst = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (self.src, self.dst))
        at = 0
        for z in [self.first, to] if self.start < self.first < to else [to]:
            k = int(np.searchsorted(src, z))
            before = None if self.lists is None else self.lists.tail(max(0, self.lists.n - w))
            self.skip = 0 if before is None else before.n
            self.lists = kernel.Lists.of_arcs(src[at:k], dst[at:k], self.start, z - self.start).after(before)
            yield self
            self.start, at = z, k
        self.src, self.dst, self.held = [src[at:]], [dst[at:]], len(src) - at


def walk(batches: Iterator[pa.RecordBatch], w: int, halo: int = 0, unit: int = 1, links: int | None = None) -> Iterator[Walk]:
    """The shards of in_order()'s rows, in parts of about so many links whose borders are multiples of unit: the w lists before a part come with it."""
    links = links or kernel.CHUNK
    s: Walk | None = None
    for b in batches:
        ids, src, dst = (b.column(k).to_numpy(zero_copy_only=False) for k in range(3))
        edge = np.r_[0, np.flatnonzero(np.diff(ids)) + 1, len(ids)]
        for a, z in zip(edge[:-1], edge[1:]):
            if z == a:
                continue
            if s is None or s.first != ids[a]:
                if s is not None:
                    yield from s.parts(w, unit, links, True)
                s = Walk(int(ids[a]), int(dst[a]), halo)  # the row that tells its size comes first
                a += 1
            s.add(src[a:z], dst[a:z])
            yield from s.parts(w, unit, links, False)
    if s is not None:
        yield from s.parts(w, unit, links, True)


def node_ids(lists: kernel.Lists) -> np.ndarray:
    return np.arange(lists.first, lists.first + lists.n)


def candidates(g: Graph, p: PackParams, shards: int | None = None) -> DataFrame:
    """CANDS: bits of each node at each distance that is a candidate (0 always)."""
    c = cuts(g, p, shards)
    if shards is None and c.many:
        return exact_candidates(g, p)
    return by_shard(g, c, lambda lists, first, own: candidate_table(lists, p, first), CANDS)


def candidate_table(lists: kernel.Lists, p: PackParams, first: int, exact: bool = False) -> pa.Table:
    out = []
    for r, (bits, parts) in enumerate(kernel.costs(lists, p)):
        ok = np.flatnonzero((bits < kernel.BIG) & (node_ids(lists) >= first))
        out.append([ok + lists.first, np.full(len(ok), r), parts.b[ok], parts.n_copied[ok], bits[ok]])
    node, r, b, c, bits = (np.concatenate(x) for x in zip(*out))
    return pa.table({"node": node, "r": pa.array(r, pa.int32()), "b": b, "n_copied": c, "bits": bits})


def exact_candidates(g: Graph, p: PackParams, shards: int | None = None) -> DataFrame:
    """CANDS with no loss at shards' borders: each shard also reads the W lists before it."""
    return by_shard(g, halo_cuts(g, p, shards), lambda lists, first, own: candidate_table(lists, p, first), CANDS, halo=p.w)


def halo_cuts(g: Graph, p: PackParams, shards: int | None = None) -> Cuts:
    """Shards with a halo must have more nodes than the window."""
    if shards is not None and -(-g.n_src // shards) <= p.w:
        raise ValueError("shards must have more nodes than the window")
    return cuts(g, p, shards, least=p.w + 1)


#: Nodes before a shard from which its pass starts, at most; where the chains found so aren't the true ones, the shard is passed over again.
WARM = 1024


def cells_of(ws, rs) -> list[tuple]:
    return [(w, r, None) for w in ws for r in (rs if w else (None,))]


def totals(batches: Iterator[pa.RecordBatch], p: PackParams, cells: list[tuple], halo: int, rings: dict) -> Iterator[pa.RecordBatch]:
    """TOTALS rows of each shard of in_order()'s rows. cells: (w, r_max, size); with a size no reference crosses a multiple of it. rings: chain lengths of the
    w nodes before a shard by (its first node, *cell), where they are known.

    Without a limit a node's choice is its own, and only the length of its chain depends on what lies before the shard: each such node tells the node (slot) where its
    chain leaves the shard. With a limit, start and finish have the chain lengths that the pass met before the shard and left at its end."""
    top = max(w for w, _, _ in cells)
    plain = any(w == 0 for w, _, _ in cells)
    for s in walk(batches, top, halo):
        if s.kept is None:
            s.kept = {c: {"chain": np.zeros(0, np.int64), "slot": np.zeros(0, np.int64), "sums": np.zeros(8, np.int64), "deep": 0, "many": np.zeros(top, np.int64), "deepest": np.zeros(top, np.int64), "start": []} for c in cells}
        k, lists = s.skip, s.lists
        bits, copied, inter, rest = [], [], [], []
        for r, (b, x) in enumerate(kernel.each_cost(lists, p.but(w=top))):
            if r == 0:
                bare = x.bits(p.but(w=0)) if plain else None
            bits.append(b), copied.append(x.n_copied), rest.append(x.n_res)
            inter.append(np.bincount(x.int_owner, weights=x.int_len, minlength=lists.n).astype(np.int64))
        bits, copied, inter, rest = (np.stack(v) for v in (bits, copied, inter, rest))
        own = np.arange(k, lists.n)
        for cell, h in s.kept.items():
            w, r_max, size = cell
            if s.start == s.first:  # here the shard begins
                if r_max is None:
                    h["chain"], h["slot"] = np.zeros(k, np.int64), np.arange(k)
                else:
                    h["chain"] = np.array(rings.get((s.first, *cell), h["chain"]), np.int64)
                    h["start"] = h["chain"][-w:].tolist()
            if w == 0:
                r, chain, cost = np.zeros(lists.n, np.int64), np.zeros(lists.n, np.int64), bare
            else:
                # a ring that was handed in has w nodes; others before them don't matter
                known = np.r_[np.zeros(k - len(h["chain"]), np.int64), h["chain"]] if k else None
                own_bits = bits[: w + 1]
                if size is not None:
                    own_bits = np.where(np.arange(w + 1)[:, None] > node_ids(lists) % size, kernel.BIG, own_bits)
                r, chain = kernel.choose(own_bits, r_max, known)
                cost = bits[r, np.arange(lists.n)]
            if r_max is None and w:
                root = kernel.roots(r)
                slot = np.where(root < k, h["slot"][np.minimum(root, k - 1)], -1) if k else np.full(lists.n, -1)
            else:
                slot = np.full(lists.n, -1)
            h["chain"], h["slot"] = chain[max(0, lists.n - top) :], slot[max(0, lists.n - top) :]
            if s.start < s.first:
                continue
            pick = r[own], own
            h["sums"] += [len(own), int(lists.deg[k:].sum()), int(cost[k:].sum()), int(chain[k:].sum()), int((r[k:] > 0).sum()), int(copied[pick].sum()), int(inter[pick].sum()), int(rest[pick].sum())]
            leaves = slot[k:] >= 0
            h["deep"] = max(h["deep"], int(chain[k:][~leaves].max(initial=0)))
            if leaves.any():
                h["many"] += np.bincount(slot[k:][leaves], minlength=top)
                np.maximum.at(h["deepest"], slot[k:][leaves], chain[k:][leaves])
        if s.start + lists.n - k == s.first + s.own:
            rows = []
            for (w, r_max, size), h in s.kept.items():
                n, m, total, chain_sum, n_ref, n_copied, n_int, n_res = h["sums"].tolist()
                rows.append((w, r_max, n, m, total, chain_sum, h["deep"], n_ref, n_copied, n_int, n_res, size, s.first, h["start"], h["chain"].tolist(), h["slot"].tolist(), h["many"].tolist(), h["deepest"].tolist()))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), TOTALS_TYPES)], names=TOTALS_NAMES)


def exact_totals(g: Graph, p: PackParams, cells: list[tuple], warm: int = WARM, c: Cuts | None = None) -> DataFrame:
    """GRID rows and the size of each cell (see totals()) as one pass over all nodes gives them, for windows of 1 at least. c: halo_cuts() where they are at hand.

    All shards are passed over at once, each from some nodes before it. The pass of a shard is the true one if the chains it met there are those that the
    true pass of the shard before left; other shards run again from those chains until all agree. The driver gets a row for each shard and cell."""
    top = max(w for w, _, _ in cells)
    c = c or halo_cuts(g, p.but(w=top))
    halo = max(top, min(warm, int(c.sizes()[:-1].min())))
    done: dict = {}
    rings: dict = {}
    todo = None
    while todo is None or todo:
        got = in_order(g, c, halo, todo).mapInArrow(lambda batches, rings=dict(rings): totals(batches, p, cells, halo, rings), TOTALS).collect()
        for x in got:
            done[x["shard"], x["w"], x["r_max"], x["size"]] = x
        wrong = set()
        for cell in cells:
            if cell[1] is not None:
                for a, z in zip(c.first[:-1].tolist(), c.first[1:].tolist()):
                    true = done[a, *cell]["finish"][-cell[0] :]
                    if done[z, *cell]["start"] != true:
                        rings[z, *cell] = true
                        wrong.add(z)
        todo = sorted(wrong)
    out = []
    for cell in cells:
        total, ring = dict.fromkeys(GRID_NAMES[2:], 0), [0] * top  # ring: chain lengths of the top nodes before a shard
        for a in c.first.tolist():
            x = done[a, *cell]
            more = sum(n * v for n, v in zip(x["many"], ring))
            deep = max([x["chain_max"], *(d + v for n, d, v in zip(x["many"], x["deepest"], ring) if n)])
            total = {k: max(v, deep) if k == "chain_max" else v + x[k] + (more if k == "chain_sum" else 0) for k, v in total.items()}
            ring = [v + (ring[i] if i >= 0 else 0) for v, i in zip(x["finish"], x["slot"])]
        out.append((*cell[:2], *total.values(), cell[2]))
    return g.arcs.sparkSession.createDataFrame(pa.table([pa.array(v, t) for v, t in zip(zip(*out), TOTALS_TYPES)], names=[*GRID_NAMES, "size"]), f"{GRID}, size long")


def within(g: Graph, counts, p: PackParams | None = None) -> DataFrame:
    """shards, bits: without references across the borders of so many shards of equal size. Costs are worked out once for all counts."""
    p = p or PackParams()
    cells = {k: (p.w, p.r_max, max(1, -(-g.n_src // k))) for k in counts}
    c = cuts(g, p)
    if c.many and p.w:
        got = exact_totals(g, p, sorted(set(cells.values())))
    else:
        got = in_order(g, c).mapInArrow(lambda batches: totals(batches, p, sorted(set(cells.values())), 0, {}), TOTALS).groupBy("size").agg(F.sum("bits").alias("bits"))
    which = g.arcs.sparkSession.createDataFrame([(k, x[2]) for k, x in cells.items()], "shards int, size long")
    return which.join(got, "size").select("shards", "bits")


def choice(g: Graph, p: PackParams, shards: int | None = None) -> DataFrame:
    """CHOICE: the distance of fewest bits, the smallest of such, under the chain limit."""

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        e = kernel.Encoded(lists, p)
        return pa.table({"node": node_ids(lists), "d": lists.deg, "r": pa.array(e.r, pa.int32()), "bits": e.bits, "chain_len": pa.array(e.chain, pa.int32()), "n_copied": e.parts.n_copied})

    c = cuts(g, p, shards)
    if shards is None and c.many:
        cands = cut(exact_candidates(g, p), "candidates")
        d = g.arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("d"))
        got = exact_choice(g, p, cands=cands).join(cands.select("node", "r", "n_copied"), ["node", "r"]).join(d, "node", "left")
        return got.select("node", F.coalesce("d", F.lit(0)).cast("long").alias("d"), "r", "bits", "chain_len", "n_copied")
    return by_shard(g, c, run, CHOICE)


def records(g: Graph, p: PackParams, shards: int | None = None) -> DataFrame:
    """RECORD: each node's data as they are coded (shifted and folded)."""

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        return record_table(kernel.Encoded(lists, p))

    return by_shard(g, cuts(g, p, shards), run, RECORD)


def record_table(e: kernel.Encoded) -> pa.Table:
    lists, x = e.lists, e.parts
    col = lambda owner, values: pa.ListArray.from_arrays(pa.array(kernel.split(owner, values, lists.n)[0]), pa.array(values.astype(np.int64)))
    return pa.table({
        "node": node_ids(lists), "d": lists.deg, "r": pa.array(e.r, pa.int32()), "b": pa.array(x.b, pa.int32()), "blocks": col(x.block_owner, x.blocks), "i": pa.array(x.i, pa.int32()),
        "lefts": col(x.int_owner, x.lefts), "lens": col(x.int_owner, x.lens), "residuals": col(x.res_owner, x.residuals), "n_copied": x.n_copied, "chain_len": pa.array(e.chain, pa.int32()), "bits": e.bits,
    })


def symbols(g: Graph, p: PackParams, shards: int | None = None) -> DataFrame:
    """SYMBOLS: one row for each number that is written, in order."""

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        e = kernel.Encoded(lists, p)
        owner, kind, value, _, size = e.parts.symbols(p)
        rank = np.arange(len(owner)) - np.searchsorted(owner, owner)
        return pa.table({"node": owner + lists.first, "ord": pa.array(rank, pa.int32()), "kind": pa.array(np.array(KINDS)[kind], pa.string()), "value": value, "bits": pa.array(size, pa.int32())})

    return by_shard(g, cuts(g, p, shards), run, SYMBOLS)


def component_bits(g: Graph, p: PackParams, shards: int | None = None) -> DataFrame:
    """kind, n, bits: summed in the shards first."""

    def run(lists: kernel.Lists, first: int, own: int) -> pa.Table:
        x = kernel.Encoded(lists, p).parts
        got, bits = x.counts(p), x.bits_by_kind(p)
        return pa.table({"kind": list(KINDS), "n": [len(got[k][0]) for k in KINDS], "bits": [int(bits[k].sum()) for k in KINDS]})

    return by_shard(g, cuts(g, p, shards), run, "kind string, n long, bits long").groupBy("kind").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits"))


GRID = "w int, r_max int, n long, m long, bits long, chain_sum long, chain_max int, n_ref long, n_copied long, n_interval long, n_residual long"


def grid(g: Graph, ws=(1, 3, 7), rs=(None, 3, 1), p: PackParams | None = None, shards: int | None = None) -> DataFrame:
    """One row for each (w, r_max): totals for the measures. Costs of all distances are worked out once, for the largest w."""
    p = p or PackParams()
    top = max(ws)
    c = cuts(g, p, shards) if shards is not None else halo_cuts(g, p.but(w=top))
    if shards is None and c.many and top > 0:
        out = exact_totals(g, p, cells_of([w for w in ws if w], rs), c=c).drop("size")
        return out if 0 not in ws else out.unionByName(grid(g, (0,), (None,), p))  # without references borders don't matter

    per = in_order(g, c).mapInArrow(lambda batches: totals(batches, p, cells_of(ws, rs), 0, {}), TOTALS)
    s = lambda c: F.sum(c).alias(c)
    return per.groupBy("w", "r_max").agg(s("n"), s("m"), s("bits"), s("chain_sum"), F.max("chain_max").alias("chain_max"), s("n_ref"), s("n_copied"), s("n_interval"), s("n_residual"))


GRID_NAMES = [x.split()[0] for x in GRID.split(", ")]
GRID_TYPES = [pa.int32() if x.endswith(" int") else pa.int64() for x in GRID.split(", ")]
#: Of a shard: its totals, and what the chains of others depend on (see totals()).
TOTALS = GRID + ", size long, shard long, start array<long>, finish array<long>, slot array<long>, many array<long>, deepest array<long>"
TOTALS_NAMES = [x.split()[0] for x in TOTALS.split(", ")]
TOTALS_TYPES = GRID_TYPES + [pa.int64()] * 2 + [pa.list_(pa.int64())] * 5


#: Nodes of an island that one task passes over, at most.
MAX_ISLAND = 1 << 17


def exact_choice(g: Graph, p: PackParams, shards: int | None = None, max_island: int = MAX_ISLAND, repair: bool = True, cands: DataFrame | None = None) -> DataFrame:
    """node, r, bits, chain_len as one pass from left to right over all nodes gives them, for any sharding.

    Only profitable candidates matter. A free cut lies before a node if no node from there on has a profitable candidate before it: that
    depends on the next W - 1 nodes only. Islands between free cuts are passed over independently. An island of more than max_island
    nodes is cut into pieces: each starts from a ring of chain lengths that is assumed empty; with repair, pieces
    whose incoming ring differs from the assumed one run again until nothing changes (exact); without, they stay as they are. cands: exact candidates where they are at hand."""
    if cands is None:
        cands = cut(exact_candidates(g, p, shards), "candidates")
    base = cands.where("r = 0").select("node", F.col("bits").alias("base"))
    good = cands.join(base, "node").where("r > 0 and bits < base").groupBy("node").agg(F.collect_list(F.struct("bits", "r")).alias("c"), F.max("r").alias("far"))
    rows = base.join(good, "node", "left").withColumn("low", F.col("node") - F.coalesce("far", F.lit(0)))
    size = max(1, min(g.n_src, 1 << 16))
    # the reach of a node needs W - 1 nodes after it: rows near a border of window partitions go to both sides
    part = F.expr(f"node div {size}")
    w = max(1, p.w)
    both = rows.select("node", "low", F.explode(F.array_distinct(F.array(part, F.expr(f"greatest(node - {w - 1}, 0) div {size}")))).alias("p"))
    reach = F.min("low").over(Window.partitionBy("p").orderBy("node").rowsBetween(0, w - 1))
    free = both.withColumn("reach", reach).where(F.expr(f"node div {size} = p")).select("node", "p", F.expr("CASE WHEN reach >= node THEN node END").alias("free"))
    # an island is named by its first node: the last free cut up to a node
    free = cut(free.withColumn("own", F.max("free").over(Window.partitionBy("p").orderBy("node"))), "cuts")
    last = free.groupBy("p").agg(F.max("own").alias("last"))  # a row for each 65,536 nodes
    before = F.max("last").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)).alias("before")
    isles = free.join(last.select("p", before), "p").select("node", F.coalesce("own", "before").alias("island"))
    todo = rows.join(isles, "node").select("node", "base", "c", "island", F.expr(f"(node - island) div {max_island}").alias("piece"))
    todo = cut(todo, "islands")
    out_schema = "node long, r int, bits long, chain_len int, island long, piece long"

    def run(t: pa.Table, assumed: list[int]) -> pa.Table:
        t = t.sort_by("node")
        chain: dict[int, int] = {}
        node = t["node"].to_pylist()
        if node:
            chain = {node[0] - 1 - i: v for i, v in enumerate(assumed)}
        r_out, bits_out, chain_out = [], [], []
        for x, b, c in zip(node, t["base"].to_pylist(), t["c"].to_pylist()):
            r, bits, depth = 0, b, 0
            for o in sorted(c or (), key=lambda o: (o["bits"], o["r"])):
                k = chain.get(x - o["r"], 0)
                if p.r_max is None or k < p.r_max:
                    r, bits, depth = o["r"], o["bits"], k + 1
                    break
            chain[x] = depth
            r_out.append(r), bits_out.append(bits), chain_out.append(depth)
        return pa.table({"node": pa.array(node, pa.int64()), "r": pa.array(r_out, pa.int32()), "bits": pa.array(bits_out, pa.int64()), "chain_len": pa.array(chain_out, pa.int32()), "island": t["island"], "piece": t["piece"]})

    if todo.where("piece > 0").isEmpty():
        return todo.groupBy("island").applyInArrow(lambda t: run(t, []), out_schema).select("node", "r", "bits", "chain_len")
    done = cut(todo.groupBy("island", "piece").applyInArrow(lambda t: run(t, []), out_schema), "pieces")
    if not repair:
        return done.select("node", "r", "bits", "chain_len")
    assumed = None
    while True:
        last = done.groupBy("island", "piece").agg(F.max("node").alias("end"))
        ring = done.join(last, ["island", "piece"]).where(F.col("node") > F.col("end") - w).groupBy("island", "piece").agg(F.transform(F.sort_array(F.collect_list(F.struct("node", "chain_len")), False), lambda s: s["chain_len"]).alias("ring"))
        ring = cut(ring.select("island", (F.col("piece") + 1).alias("piece"), "ring"), "rings")
        old = assumed if assumed is not None else ring.select("island", "piece", F.transform("ring", lambda v: F.lit(0)).alias("ring"))
        wrong = ring.alias("n").join(old.alias("o"), ["island", "piece"], "left").where(~F.col("n.ring").eqNullSafe(F.col("o.ring"))).select("island", "piece", F.col("n.ring").alias("ring"))
        wrong = cut(wrong.join(todo.select("island", "piece").distinct(), ["island", "piece"], "left_semi"), "wrong")
        if wrong.isEmpty():
            return done.select("node", "r", "bits", "chain_len")

        def again(t: pa.Table, r: pa.Table) -> pa.Table:
            return run(t, r["ring"][0].as_py() if r.num_rows else [])

        redo = todo.join(wrong.select("island", "piece"), ["island", "piece"], "left_semi").groupBy("island", "piece").cogroup(wrong.groupBy("island", "piece")).applyInArrow(again, out_schema)
        done = cut(done.join(wrong.select("island", "piece"), ["island", "piece"], "left_anti").unionByName(redo), "pieces")
        assumed = ring


def forced(g: Graph, p: PackParams, r: int) -> DataFrame:
    """node, r, bits with the reference at distance r wherever it is a candidate."""
    return candidates(g, p.but(w=max(p.w, r))).where(F.col("r") == r).select("node", "r", "bits")
