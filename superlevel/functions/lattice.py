"""Vertex numbers on a lattice, as Column expressions.

A vertex number packs up to three coordinates in 20 bits each, four in 15, moved up by one, so that a neighbour's number is a constant
away and no coordinate of a neighbour wraps around. Coordinates run from 0 to 2**20 - 3, of four axes to 2**15 - 3.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column
from pyspark.sql import functions as F


def bits(n: int) -> int:
    """Bits of a coordinate among ``n``."""
    if not 1 <= n <= 4:
        raise ValueError("one to four axes")
    return 20 if n < 4 else 15


def pack(*axes: Column) -> Column:
    """One to four coordinate columns as one BIGINT."""
    out = F.lit(0).cast("long")
    for a in axes:
        out = out * (1 << bits(len(axes))) + a.cast("long") + 1
    return out


def unpack(vid: Column, n: int) -> list[Column]:
    """The coordinates of a packed number."""
    return [F.shiftright(vid, bits(n) * (n - 1 - i)).bitwiseAND((1 << bits(n)) - 1) - 1 for i in range(n)]


def delta(offset: tuple[int, ...]) -> int:
    """How far away a neighbour's number is."""
    out = 0
    for o in offset:
        out = out * (1 << bits(len(offset))) + o
    return out


def stencil(n: int, adjacency: str) -> list[tuple[int, ...]]:
    """Offsets of neighbours: ``face`` (2n), ``full`` (3**n - 1) or ``simplicial`` (one diagonal subdivision: all offsets of one sign)."""
    every = [o for o in product((-1, 0, 1), repeat=n) if any(o)]
    if adjacency == "face":
        return [o for o in every if sum(map(abs, o)) == 1]
    if adjacency == "full":
        return every
    if adjacency == "simplicial":
        return [o for o in every if min(o) >= 0 or max(o) <= 0]
    raise ValueError(f"adjacency {adjacency!r}")
