"""Decoding of many packed lists at once, over flat arrays.

Blocks of a batch are laid out one after the other; nodes are known by their place (dense index) in it. A lane is a run of lists that are
read one after the other from a known bit position, and all lanes take each step together: the out-degrees first, then of the k-th
list of every lane the distance, the runs, the intervals, the residuals. A record's end depends on nothing but the out-degree of its reference, so lanes
never wait for each other. Lists are then filled in by length of their chain, all of one length at a time. Where few lanes are
left (hubs), numbers are read one by one.
"""

from __future__ import annotations

import numpy as np

from ..functions import codes
from ..params import PackParams

#: Lanes from which on a step over arrays is cheaper than single numbers.
FEW = 4


def laid_out(values: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All values in a row, with room for reading beyond the end, and the bit position of each."""
    size = np.array([len(v) for v in values], np.int64)
    return np.frombuffer(b"".join(values) + bytes(16), np.uint8), (np.cumsum(size) - size) * 8


def counted(n: np.ndarray) -> np.ndarray:
    """0 .. n[0] - 1, 0 .. n[1] - 1, ..."""
    total = int(n.sum())
    return np.arange(total) - np.repeat(np.cumsum(n) - n, n)


class Blocks:
    """Blocks in order of their first node (of one shard, or of several in turn): first, count, and the lists' degrees by place."""

    def __init__(self, first: np.ndarray, count: np.ndarray, degrees: list[bytes], payload: list[bytes], p: PackParams, starts: list | None = None, jump: int | None = None):
        """starts: for each block the bit positions in it of every jump-th body; without it only the first is known."""
        self.p, self.first, self.count = p, first.astype(np.int64), count.astype(np.int64)
        self.begin = np.cumsum(self.count) - self.count
        self.n = int(self.count.sum())
        self.node = np.repeat(self.first - self.begin, self.count) + np.arange(self.n)
        self.torn = bool((self.first[1:] != self.first[:-1] + self.count[:-1]).any())  # some blocks between aren't here
        data, at = laid_out(degrees)
        self.deg = np.zeros(self.n, np.int64)
        bits = codes.Bits(data)
        order = np.argsort(-self.count, kind="stable")
        left = np.searchsorted(-self.count[order], -np.arange(int(self.count.max(initial=0))), "left")
        at, begin = at[order], self.begin[order]
        for k, a in enumerate(left.tolist()):
            self.deg[begin[:a] + k], at[:a] = bits.read(p.codes["d"], at[:a])
        data, base = laid_out(payload)
        self.bits = codes.Bits(data)
        # lanes: where reading can begin
        if starts is None:
            self.lane_first, self.lane_pos = self.begin.copy(), base
            self.lane_of = np.repeat(np.arange(len(self.first)), self.count)
        else:
            n = -(-self.count // jump)
            self.lane_first = np.repeat(self.begin, n) + counted(n) * jump
            self.lane_pos = np.repeat(base, n) + (np.concatenate([np.asarray(s, np.int64) for s in starts]) if starts else np.zeros(0, np.int64))
            self.lane_of = np.searchsorted(self.lane_first, np.arange(self.n), "right") - 1
        self.next, self.pos = self.lane_first.copy(), self.lane_pos.copy()  # the list that comes next in each lane, and its position
        self.r = np.zeros(self.n, np.int64)
        self.parsed = np.zeros(self.n, bool)
        self.body_at = np.zeros(self.n, np.int64)
        self.parts: dict[str, list] = {k: [] for k in ("run_owner", "run", "span_owner", "left", "len", "res_owner", "res")}

    # ------------------------------------------------------------ records

    def parse(self, lanes: np.ndarray, until: np.ndarray) -> None:
        """Go on in these lanes until the lists before until (places) are read."""
        todo = until - self.next[lanes]
        order = np.argsort(-todo, kind="stable")
        lanes, todo = lanes[order], todo[order]
        if not len(todo) or todo[0] <= 0:
            return
        active = np.searchsorted(-todo, -np.arange(int(todo[0])), "left")
        pos = self.pos[lanes]
        start = self.next[lanes]
        for k, a in enumerate(active.tolist()):
            x = start[:a] + k
            self.body_at[x] = pos[:a]
            some = np.flatnonzero(self.deg[x])
            if len(some):
                pos[some] = self._records(x[some], pos[some])
            self.parsed[x] = True
        self.pos[lanes], self.next[lanes] = pos, np.maximum(start, start + todo)

    def _records(self, x: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Read one record in each of these lanes; gives the positions after them."""
        p, read, add = self.p, self.bits.read, self.parts
        c, d, at = p.codes, self.deg[x], at.copy()
        extra = d.copy()
        if p.w:
            r, at = read(c["r"], at)
            self.r[x] = r
            i = np.flatnonzero(r)
            if len(i):
                if (x[i] < r[i]).any() or (self.torn and (self.node[x[i] - r[i]] != self.node[x[i]] - r[i]).any()):
                    raise ValueError("the block of a reference is missing")
                n, at[i] = read(c["b"], at[i])
                size = self.deg[x[i] - r[i]]
                used, copied = np.zeros(len(i), np.int64), np.zeros(len(i), np.int64)
                j, k = np.flatnonzero(n), 0
                while len(j):
                    v, at[i[j]] = read(c["block"], at[i[j]])
                    v += k > 0
                    add["run_owner"].append(x[i[j]]), add["run"].append(v)
                    used[j] += v
                    if k % 2 == 0:
                        copied[j] += v
                    k += 1
                    j = j[n[j] > k]
                rest = size - used
                add["run_owner"].append(x[i]), add["run"].append(rest)  # the last run, which isn't written
                extra[i] -= copied + np.where(n % 2 == 0, rest, 0)
        if p.l_min is not None:
            i = np.flatnonzero(extra)
            if len(i):
                n, at[i] = read(c["i"], at[i])
                j, k = np.flatnonzero(n), 0
                before = np.zeros(len(i), np.int64)
                while len(j):
                    ij = i[j]
                    v, at[ij] = read(c["left"], at[ij])
                    left = self.node[x[ij]] + ((v >> 1) ^ -(v & 1)) if k == 0 else before[j] + v + 1
                    m, at[ij] = read(c["len"], at[ij])
                    m += p.l_min
                    add["span_owner"].append(x[ij]), add["left"].append(left), add["len"].append(m)
                    before[j] = left + m
                    extra[ij] -= m
                    k += 1
                    j = j[n[j] > k]
        i = np.flatnonzero(extra)
        if len(i):
            at_i, left, y, prev = at[i], extra[i], x[i], None
            owner, value = [], []
            order = np.argsort(-left, kind="stable")
            at_i, left, y = at_i[order], left[order], y[order]
            steps = np.searchsorted(-left, -np.arange(int(left[0])), "left").tolist()
            code = c["residual"]
            for k, a in enumerate(steps):
                if a < FEW and k:
                    break
                v, at_i[:a] = read(code, at_i[:a])
                if k == 0:
                    prev = self.node[y] + ((v >> 1) ^ -(v & 1))
                else:
                    prev[:a] += v + 1
                owner.append(y[:a]), value.append(prev[:a].copy())
            else:
                a = 0
            for e in range(a):  # the few longest ones, by themselves
                v, at_i[e] = self.bits.read_run(code, int(at_i[e]), int(left[e]) - k)
                owner.append(np.full(len(v), y[e])), value.append(prev[e] + np.cumsum(v + 1))
            at[i[order]] = at_i
            add["res_owner"].append(np.concatenate(owner)), add["res"].append(np.concatenate(value))
        return at

    def parse_all(self) -> None:
        self.parse(np.arange(len(self.lane_first)), np.r_[self.lane_first[1:], self.n])

    def parse_for(self, places: np.ndarray) -> np.ndarray:
        """Read what the lists at these places need, along their chains; gives the places of all lists on the chains."""
        need = np.zeros(self.n, bool)
        front = np.unique(places)
        while len(front):
            need[front] = True
            new = front[~self.parsed[front]]
            if len(new):
                lane = self.lane_of[new]
                last = np.r_[np.flatnonzero(np.diff(lane)), len(lane) - 1]  # the farthest in each lane
                self.parse(lane[last], new[last] + 1)
            front = np.unique(front[self.r[front] > 0] - self.r[front[self.r[front] > 0]])
            front = front[~need[front]]
        return np.flatnonzero(need)

    # ------------------------------------------------------------ lists

    def gathered(self, name: str) -> np.ndarray:
        got = self.parts[name]
        if len(got) != 1:
            self.parts[name] = got = [np.concatenate(got) if got else np.zeros(0, np.int64)]
        return got[0]

    def depth(self) -> np.ndarray:
        """Length of each list's chain, by doubling."""
        at, d = np.arange(self.n) - self.r, (self.r > 0).astype(np.int64)
        while (step := d[at]).any():
            d, at = d + step, at[at]
        return d

    def lists(self, places: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Offsets by place and successors; of places (which must hold all of their chains) only, others are left empty."""
        deg = self.deg
        if places is not None:
            use = np.zeros(self.n, bool)
            use[places] = True
            deg = np.where(use, deg, 0)
        offs = np.r_[0, np.cumsum(deg)]
        succ = np.zeros(int(offs[-1]), np.int64)
        pick = (lambda *a: [v[use[a[0]]] for v in a]) if places is not None else (lambda *a: a)
        so, left, size = pick(*(self.gathered(k) for k in ("span_owner", "left", "len")))
        ro, rv = pick(*(self.gathered(k) for k in ("res_owner", "res")))
        own = np.r_[ro, np.repeat(so, size)]
        val = np.r_[rv, np.repeat(left, size) + counted(size)]
        depth = np.where(deg > 0, self.depth(), 0)
        some = np.flatnonzero(deg)
        some = some[np.argsort(depth[some], kind="stable")]
        level = np.searchsorted(depth[some], np.arange(int(depth.max(initial=0)) + 2))
        rank = np.zeros(self.n, np.int64)  # place in the order by chain length
        rank[some] = np.arange(len(some))
        key = rank[own]
        order = np.argsort(key, kind="stable")
        key, val = key[order], val[order]
        cut = np.searchsorted(key, level)
        # what lists with a reference may copy, in the same order
        refd = some[level[1] if len(level) > 1 else 0 :]
        ref = refd - self.r[refd]
        size = self.deg[ref]
        bo, bv = pick(*(self.gathered(k) for k in ("run_owner", "run")))
        order = np.argsort(rank[bo], kind="stable")
        bo, bv = bo[order], bv[order]
        m = len(bo)
        head = np.ones(m, bool)
        head[1:] = bo[1:] != bo[:-1]
        at = np.flatnonzero(head)
        mask = np.repeat((np.arange(m) - np.repeat(at, np.diff(np.r_[at, m]))) % 2 == 0, bv)
        begin = np.r_[0, np.cumsum(size)]
        for k in range(len(level) - 1):
            a, z = level[k], level[k + 1]
            ks, vs = key[cut[k] : cut[k + 1]], val[cut[k] : cut[k + 1]]
            if k:
                i, j = a - level[1], z - level[1]
                s = size[i:j]
                got = succ[np.repeat(offs[ref[i:j]], s) + counted(s)]
                on = mask[begin[i] : begin[j]]
                ks, vs = np.r_[np.repeat(np.arange(a, z), s)[on], ks], np.r_[got[on], vs]
            order = np.lexsort((vs, ks)) if len(vs) and (z - a + 1) * (int(vs.max()) + 1) >= 1 << 62 else None
            if order is None and len(vs):
                width = int(vs.max()) + 1
                vs = np.sort((ks - a) * width + vs) % width
            elif order is not None:
                vs = vs[order]
            x = some[a:z]
            succ[np.repeat(offs[x], deg[x]) + counted(deg[x])] = vs
        return offs, succ
