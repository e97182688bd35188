"""Compression parameters and the schemas of the library's tables."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

#: Kinds of data in a record, in the order in which they are written.
KINDS = ("d", "r", "b", "block", "i", "left", "len", "residual")
DEFAULT_CODES = {"d": "gamma", "r": "unary", "b": "gamma", "block": "gamma", "i": "gamma", "left": "gamma", "len": "gamma", "residual": "zeta3"}


@dataclass(frozen=True)
class PackParams:
    """w: window; r_max: longest reference chain (None: no limit); l_min: least interval length (None: no intervals);
    codes: code by kind; j: nodes in a block; shard_links: links in a shard of the packed table, about."""

    w: int = 7
    r_max: int | None = 3
    l_min: int | None = 3
    codes: dict[str, str] = field(default_factory=lambda: dict(DEFAULT_CODES), hash=False)
    j: int = 64
    shard_links: int = 2_000_000

    def __post_init__(self):
        if self.w < 0 or (self.r_max is not None and self.r_max < 0) or (self.l_min is not None and self.l_min < 1) or self.j < 1:
            raise ValueError("parameters out of range")
        if missing := set(KINDS) - set(self.codes):
            raise ValueError(f"no code for {sorted(missing)}")

    def but(self, **changes) -> PackParams:
        return replace(self, **changes)

    def with_code(self, **codes: str) -> PackParams:
        return replace(self, codes=self.codes | codes)


NODES = "node long, key string"
ARCS = "src long, dst long"
ADJ = "node long, d long, succ array<long>"
CANDS = "node long, r int, b long, n_copied long, bits long"
CHOICE = "node long, d long, r int, bits long, chain_len int, n_copied long"
RECORD = "node long, d long, r int, b int, blocks array<long>, i int, lefts array<long>, lens array<long>, residuals array<long>, n_copied long, chain_len int, bits long"
SYMBOLS = "node long, ord int, kind string, value long, bits int"
#: shard: its first node; low_node: the least node on a chain that begins in the block.
PACKED = "shard long, shard_nodes long, block long, first_node long, n_nodes int, low_node long, degrees binary, payload binary, degree_bits long, payload_bits long"
