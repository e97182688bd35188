"""The shard kernel against the worked example, plain loops and brute force."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from adjpack.functions import codes
from adjpack.operators import explore, kernel, packed
from adjpack.params import PackParams
from adjpack.sources.graphs import EXAMPLE

P = PackParams()


def lists_of(adj: list[list[int]], first: int = 0) -> kernel.Lists:
    src = [first + i for i, s in enumerate(adj) for _ in s]
    dst = [v for s in adj for v in s]
    return kernel.Lists.of_arcs(np.array(src, np.int64), np.array(dst, np.int64), first, len(adj))


def example() -> kernel.Lists:
    return lists_of([list(EXAMPLE.get(x, ())) for x in range(19)])


def forced(refs: dict[int, int]) -> np.ndarray:
    r = np.zeros(19, np.int64)
    for x, d in refs.items():
        r[x] = d
    return r


def by_node(owner, values, x):
    return values[owner == x].tolist()


def test_example_parts():
    e = kernel.Encoded(example(), P.but(l_min=2), forced({16: 1, 18: 3}))
    x = e.parts
    mask = lambda n: "".join("1" if b else "0" for b in x.mask[x.mask_owner == n])
    assert mask(16) == "01110011010" and mask(18) == "11110000000"
    assert by_node(x.block_owner, x.blocks, 16) == [0, 0, 2, 1, 1, 0, 0]
    assert by_node(x.block_owner, x.blocks, 18) == [4]
    assert x.n_copied[[16, 18]].tolist() == [6, 4]
    assert by_node(x.int_owner, x.lefts, 15) == [0, 2] and by_node(x.int_owner, x.lens, 15) == [3, 0]
    assert by_node(x.int_owner, x.lefts, 16) == [600] and by_node(x.int_owner, x.lens, 16) == [0]
    assert by_node(x.res_owner, x.residuals, 15) == [3, 189, 111, 718]
    assert by_node(x.res_owner, x.residuals, 16) == [12, 3018]
    assert by_node(x.res_owner, x.residuals, 18) == [64]


#: Bits of nodes 15 .. 18 by least interval length and forced references.
BITS = {
    (2, ()): [63, 66, 1, 32], (3, ()): [67, 60, 1, 30], (None, ()): [73, 62, 1, 31],
    (2, ((16, 1), (18, 3))): [63, 75, 1, 29], (3, ((16, 1), (18, 3))): [67, 68, 1, 29], (None, ((16, 1), (18, 3))): [73, 67, 1, 28],
    (2, ((18, 2),)): [63, 66, 1, 32], (3, ((18, 2),)): [67, 60, 1, 32], (None, ((18, 2),)): [73, 62, 1, 31],
}


@pytest.mark.parametrize("case", BITS)
def test_example_bits(case):
    l_min, refs = case
    assert kernel.Encoded(example(), P.but(l_min=l_min), forced(dict(refs))).bits[15:].tolist() == BITS[case]


def test_example_choice():
    e = kernel.Encoded(example(), P.but(w=3, l_min=2))
    assert e.r[15:].tolist() == [0, 0, 0, 3]


def test_gap_only_bits():
    x = kernel.Parts(example(), np.zeros(19, np.int64), None)
    p = P.but(w=0, l_min=None).with_code(residual="gamma")
    assert x.bits(p)[15:].tolist() == [72, 61, 1, 28]


adjacency = st.lists(st.lists(st.integers(0, 40), max_size=14).map(lambda s: sorted(set(s))), min_size=1, max_size=14)
params = st.builds(lambda w, r, m: PackParams(w=w, r_max=r, l_min=m, j=4), st.integers(0, 4), st.sampled_from([None, 0, 1, 2, 3]), st.sampled_from([None, 1, 2, 3, 4]))


def plain_choice(adj, p):
    """One pass from left to right with explore.pair_bits as the cost."""
    chain, r_out, bits_out = [], [], []
    for x, s in enumerate(adj):
        best = None
        for r in range(min(p.w, x) + 1):
            ref = adj[x - r] if r else []
            if r and (not s or not set(s) & set(ref) or (p.r_max is not None and chain[x - r] + 1 > p.r_max)):
                continue
            b = record_bits(x, s, ref, r, p)
            if best is None or b < best[0]:
                best = (b, r)
        bits_out.append(best[0])
        r_out.append(best[1])
        chain.append(chain[x - best[1]] + 1 if best[1] else 0)
    return r_out, bits_out, chain


def record_bits(x, s, ref, r, p):
    one = lambda n, k: int(codes.lengths(np.array([n]), p.codes[k])[0])
    if not s:
        return one(0, "d")
    own = set(s)
    if r:
        return explore.pair_bits(x, s, ref, r, [v in own for v in ref], p)
    b = explore.pair_bits(x, s, [], 0, [], p) - one(0, "b")
    return b if p.w else b - one(0, "r")


@settings(max_examples=60, deadline=None)
@given(adjacency, params)
def test_choice_equals_plain_pass(adj, p):
    e = kernel.Encoded(lists_of(adj), p)
    r, bits, chain = plain_choice(adj, p)
    assert e.r.tolist() == r and e.bits.tolist() == bits and e.chain.tolist() == chain


@settings(max_examples=60, deadline=None)
@given(adjacency, params)
def test_lossless_and_lazy(adj, p):
    e = kernel.Encoded(lists_of(adj), p)
    t = packed.packed_table(e)
    assert int(e.bits.sum()) == sum(t["degree_bits"].to_pylist()) + sum(t["payload_bits"].to_pylist())
    s = packed.Shard(t.to_pylist(), p)
    for x, want in enumerate(adj):
        assert s.eager(x) == want
        assert s.lazy(x).take(99) == want
        assert s.degree(x) == len(want)
        for k in (1, 3):
            it = s.lazy(x)
            assert it.skip(k) == min(k, len(want)) and it.take(99) == want[k:]
    # all lists at once, and some of them along their chains, from the known positions of every jump-th list
    b = packed.blocks_of(t, p)
    b.parse_all()
    offs, succ = b.lists()
    assert [succ[a:z].tolist() for a, z in zip(offs, offs[1:])] == adj and b.r.tolist() == e.r.tolist() and b.depth().tolist() == e.chain.tolist()
    starts = [(b.body_at[a : a + n : 2] - at).tolist() for a, n, at in zip(b.begin, b.count, b.lane_pos)]
    for jump in (None, 2):
        c = packed.blocks_of(t.append_column("starts", [starts]), p, jump)
        want = np.arange(len(adj))[::3]
        offs, succ = c.lists(c.parse_for(want))
        assert all(succ[offs[x] : offs[x + 1]].tolist() == adj[x] for x in want)


@pytest.mark.parametrize("j, w, r_max", [(4, 7, None), (16, 7, 3), (16, 3, 1), (64, 7, 3)])
def test_blocks_from_low_node_suffice(j, w, r_max):
    """Each list is read from the blocks of low_node to its own, and only out-degrees before them."""
    rng = np.random.default_rng(5)
    adj = [[1, 5, 9]]
    for x in range(400):
        s = set(adj[max(0, x - rng.integers(0, 7))]) if rng.random() < 0.8 else set()
        adj.append(sorted({v for v in s if rng.random() < 0.9} | set(rng.integers(0, 400, 3).tolist())))
    p = P.but(j=j, w=w, r_max=r_max)
    t = packed.packed_table(kernel.Encoded(lists_of(adj), p))
    for x in range(0, 401, 7):
        own = x // j
        low = t["low_node"][own].as_py() // j
        before = max(low * j - w, 0) // j
        rows = t.slice(before, own - before + 1)
        rows = rows.set_column(rows.schema.get_field_index("payload"), "payload", [[v if b >= low else b"" for b, v in zip(rows["block"].to_pylist(), rows["payload"].to_pylist())]])
        b = packed.blocks_of(rows, p)
        at = np.array([x - before * j])
        offs, succ = b.lists(b.parse_for(at))
        assert succ[offs[at[0]] : offs[at[0] + 1]].tolist() == adj[x]
        s = packed.Shard(rows.to_pylist(), p)
        assert s.eager(x) == adj[x] and list(s.lazy(x)) == adj[x]
    if r_max is None:
        with pytest.raises(ValueError):
            packed.blocks_of(t.slice(90, 5), p).parse_for(np.arange(20))


@pytest.mark.parametrize("code", ["delta", "zeta1", "golomb3", "rice2", "nibble", "vbyte", "fixed40"])
def test_lossless_in_other_codes(code):
    rng = np.random.default_rng(3)
    adj = [sorted({*rng.integers(0, 300, rng.integers(0, 9)).tolist(), *range(k % 40, k % 40 + 6)}) for k in range(90)]
    p = P.but(codes={k: "unary" if k == "r" else code for k in P.codes}, j=16)
    t = packed.packed_table(kernel.Encoded(lists_of(adj), p))
    b = packed.blocks_of(t, p)
    b.parse_all()
    offs, succ = b.lists()
    assert [succ[a:z].tolist() for a, z in zip(offs, offs[1:])] == adj
    s = packed.Shard(t.to_pylist(), p)
    assert [s.eager(x) for x in range(90)] == adj


def test_hubs_among_short_lists():
    rng = np.random.default_rng(4)
    adj = [sorted(set(rng.integers(0, 5000, 3).tolist())) for _ in range(200)]
    adj[77] = sorted(set(rng.integers(0, 10**9, 30_000).tolist()))
    adj[78] = adj[77][::2]
    t = packed.packed_table(kernel.Encoded(lists_of(adj), P))
    b = packed.blocks_of(t, P)
    b.parse_all()
    offs, succ = b.lists()
    assert [succ[a:z].tolist() for a, z in zip(offs, offs[1:])] == adj


def test_deep_chain_is_read_without_recursion():
    adj = [[5, 9, 11, 30, 31, 57]] + [[5, 9, 11, 30, 31, 57] for _ in range(600)]
    p = P.but(w=1, r_max=None)
    e = kernel.Encoded(lists_of(adj), p)
    assert e.chain.max() > 500
    s = packed.Shard(packed.packed_table(e).to_pylist(), p)
    assert s.eager(600) == adj[0] and s.lazy(600).take(9) == adj[0]


@pytest.mark.parametrize(
    "adj",
    [[[]], [[0]], [[], [], []], [list(range(20)) for _ in range(20)], [[*range(100_000)]], [[1, 5], [1, 5], [1, 5]], [[], [3, 4]], [[9], [0, 9]], [[*range(0, 40, 2)], [*range(0, 40)], [*range(1, 40, 2)]]],
    ids=["single", "loop", "empty", "complete", "long run", "identical", "empty reference", "first", "alternating"],
)
def test_edge_graphs(adj):
    for p in (P, P.but(l_min=None, r_max=None), P.but(w=0), P.but(w=1, r_max=1, j=1)):
        e = kernel.Encoded(lists_of(adj), p)
        s = packed.Shard(packed.packed_table(e).to_pylist(), p)
        assert [s.eager(x) for x in range(len(adj))] == adj
    if adj == [[1, 5]] * 3:
        e = kernel.Encoded(lists_of(adj), P.but(w=1), np.array([0, 1, 1]))
        assert e.parts.b[1] == 0 and e.parts.n_copied[1] == 2  # a full copy has no blocks, and no extra part


@settings(max_examples=40, deadline=None)
@given(adjacency, st.integers(1, 4), st.sampled_from([1, 2, 3]))
def test_free_cuts_split_the_choice(adj, w, r_max):
    lists = lists_of(adj)
    bits = np.stack([b for b, _ in kernel.costs(lists, P.but(w=w))])
    whole, _ = kernel.choose(bits, r_max)
    cut = np.flatnonzero(kernel.free_cuts(bits)).tolist() + [len(adj)]
    parts = []
    for a, z in zip(cut, cut[1:]):
        part = bits[:, a:z].copy()
        for r in range(1, w + 1):
            part[r, : min(r, z - a)] = kernel.BIG
        parts += kernel.choose(part, r_max)[0].tolist()
    assert parts == whole.tolist()


@settings(max_examples=30, deadline=None)
@given(adjacency)
def test_more_window_never_costs_without_limit(adj):
    lists = lists_of(adj)
    total = [int(kernel.Encoded(lists, P.but(w=w, r_max=None)).bits.sum()) for w in (1, 2, 4)]
    assert total[0] >= total[1] >= total[2]
    for r in (0, 1, 3):
        assert int(kernel.Encoded(lists, P.but(w=4, r_max=r)).bits.sum()) >= total[2]


def brute_pair(x, sx, sy, r, p):
    own, runs, at = set(sx), [], 0
    common = [v in own for v in sy]
    for bit, v in itertools.groupby(common):
        n = len(list(v))
        if bit:
            runs.append((at, at + n))
        at += n
    out = []
    for keep in itertools.product((True, False), repeat=len(runs)):
        kept = list(common)
        for k, (a, z) in zip(keep, runs):
            if not k:
                kept[a:z] = [False] * (z - a)
        out.append(explore.pair_bits(x, sx, sy, r, kept, p))
    return min(out)


@settings(max_examples=150, deadline=None)
@given(st.sets(st.integers(0, 50), min_size=1, max_size=22), st.sets(st.integers(0, 50), max_size=12), st.integers(0, 50), st.sampled_from([2, 3, None]), st.data())
def test_best_pair_is_exact(sy, more, x, l_min, data):
    """Fewest bits over all choices of runs, also where runs are many."""
    sy = sorted(sy)
    sx = sorted({v for v in sy if data.draw(st.booleans())} | more)
    if set(sx) & set(sy):
        p = P.but(l_min=l_min)
        full, best = explore.best_pair(x, sx, sy, 1, p)
        assert best == brute_pair(x, sx, sy, 1, p) <= full


def test_best_pair_can_only_save():
    sy, sx = [1, 2, 3, 7, 9, 11, 12, 13], [2, 3, 4, 5, 6, 7, 8, 9, 12]
    full, best = explore.best_pair(3, sx, sy, 1, P)
    assert best <= full
    assert full == int(kernel.Encoded(lists_of([[], [], sy, sx]), P, np.array([0, 0, 0, 1])).bits[3])
