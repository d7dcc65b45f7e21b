"""Table functions for SQL: trees and questions to them over ``TABLE(t) PARTITION BY (block) ORDER BY (...)``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from superlevel.functions import kernel
from superlevel.functions.lattice import delta, stencil


@udtf(returnType="block long, u long, s long, v long, fu double, fs double, fv double")
class LocalTree:
    """local_tree(TABLE(SELECT block, vid, f ...) PARTITION BY (block), dims, adjacency): triplets of each block's tree."""

    def __init__(self):
        self.f, self.block, self.deltas = {}, None, None

    def eval(self, row, dims: int, adjacency: str) -> None:
        self.deltas = self.deltas or [delta(o) for o in stencil(dims, adjacency)]
        self.block = row["block"]
        self.f[row["vid"]] = float(row["f"])

    def terminate(self) -> Iterator[tuple]:
        f = self.f
        for u, (s, v) in kernel.sweep(f, lambda x: [x + d for d in self.deltas]).items():
            yield self.block, u, s, v, f[u], f[s], f[v]


@udtf(returnType="vid long, root long")
class FindAt:
    """find_at(TABLE(SELECT block, u, s, v, fu, fs, fv, own ...) PARTITION BY (block), level): each own vertex's component at a level."""

    def __init__(self):
        self.tree, self.f, self.own, self.level = {}, {}, [], None

    def eval(self, row, level: float) -> None:
        u, s, v = row["u"], row["s"], row["v"]
        self.tree[u] = (s, v)
        self.f |= {u: row["fu"], s: row["fs"], v: row["fv"]}
        self.level = float(level)
        if row["own"] and row["fu"] >= self.level:
            self.own.append(u)

    def terminate(self) -> Iterator[tuple]:
        for x in self.own:
            yield x, kernel.at_level(self.tree, self.f, x, self.level)


def register(spark: SparkSession) -> None:
    """Makes ``local_tree`` and ``find_at`` known to a session's SQL."""
    spark.udtf.register("local_tree", LocalTree)
    spark.udtf.register("find_at", FindAt)
