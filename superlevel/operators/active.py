"""Fields, their active part above a threshold, and the edges that leave a block."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from superlevel.functions.lattice import delta, pack, stencil, unpack


@dataclass(frozen=True)
class Field:
    """A scalar field on a graph in blocks.

    vertices: vid, block, f and whatever else belongs to a vertex (vol, mass, masked, snapshot). A lattice has ``dims``, ``tile`` and ``adjacency`` and no
    edge table: neighbours and their blocks are arithmetic. Any other graph has ``edges`` (u < w). A field of several independent ``snapshot``s on
    one lattice keeps the snapshot in the outermost coordinate, which no offset changes (``still``).
    """

    vertices: DataFrame
    dims: int = 0
    tile: tuple[int, ...] = ()
    adjacency: str = "face"
    edges: DataFrame | None = None
    still: int = 0

    def offsets(self) -> list[tuple[int, ...]]:
        return [(0,) * self.still + o for o in stencil(self.dims - self.still, self.adjacency)]

    def deltas(self) -> list[int]:
        return [delta(o) for o in self.offsets()]

    def block_of(self, vid: Column) -> Column:
        """Block of a lattice vertex by its number."""
        return pack(*[F.floor(x / t).cast("long") for x, t in zip(unpack(vid, self.dims), self.tile, strict=True)])

    def tiled(self, tile: tuple[int, ...]) -> Field:
        """The same lattice in other blocks."""
        out = replace(self, tile=tile)
        return replace(out, vertices=self.vertices.withColumn("block", out.block_of(F.col("vid"))))


def activate(vertices: DataFrame, rho: float | None) -> DataFrame:
    """Vertices at or above ``rho`` (all with None); nulls, NaN and masked cells never are."""
    out = vertices.where(F.col("f").isNotNull() & ~F.isnan(F.col("f").cast("double")))
    if "masked" in vertices.columns:
        out = out.where(~F.col("masked"))
    return out if rho is None else out.where(F.col("f") >= F.lit(rho))


def candidate_edges(active: DataFrame, field: Field) -> DataFrame:
    """Directed edges (u, bu, w, bw) that leave a block, from what the block itself knows."""
    if field.edges is None:
        near = F.explode(F.array(*[F.lit(d).cast("long") for d in field.deltas()]))
        out = active.select(F.col("vid").alias("u"), F.col("block").alias("bu"), near.alias("d")).withColumn("w", F.col("u") + F.col("d"))
        inside = [x >= 0 for x in unpack(F.col("w"), field.dims)]
        for i in inside:
            out = out.where(i)
        return out.withColumn("bw", field.block_of(F.col("w"))).where("bu <> bw").select("u", "bu", "w", "bw")
    both = field.edges.select("u", "w").unionByName(field.edges.select(F.col("w").alias("u"), F.col("u").alias("w")))
    ends = field.vertices.select(F.col("vid").alias("w"), F.col("block").alias("bw"))
    own = active.select(F.col("vid").alias("u"), F.col("block").alias("bu"))
    return both.join(own, "u").join(ends, "w").where("bu <> bw").select("u", "bu", "w", "bw").distinct()


def agree(candidates: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """Outer edges that both sides propose: both ends are active. With ``labels`` (vid, comp) the components cu and cw as well."""
    mirrored = candidates.select(F.col("w").alias("u"), F.col("u").alias("w"))
    out = candidates.join(mirrored, ["u", "w"], "left_semi")
    if labels is None:
        return out.select("u", "bu", "w", "bw")
    cu, cw = labels.select(F.col("vid").alias("u"), F.col("comp").alias("cu")), labels.select(F.col("vid").alias("w"), F.col("comp").alias("cw"))
    return out.join(cu, "u").join(cw, "w").select("u", "bu", "cu", "w", "bw", "cw")


def agree_by_intersection(candidates: DataFrame) -> DataFrame:
    """The same as a set operation, without blocks: (u, w)."""
    return candidates.select("u", "w").intersect(candidates.select(F.col("w").alias("u"), F.col("u").alias("w")))


def inner_edges(active: DataFrame, field: Field) -> DataFrame:
    """Edges (block, u, w), u < w, whose ends are active in one block."""
    own = active.select("block", F.col("vid").alias("u"))
    other = active.select("block", F.col("vid").alias("w"))
    if field.edges is None:
        near = F.explode(F.array(*[F.lit(d).cast("long") for d in field.deltas() if d > 0]))
        pairs = own.withColumn("d", near).select("block", "u", (F.col("u") + F.col("d")).alias("w"))
        return pairs.join(other, ["block", "w"], "left_semi").select("block", "u", "w")
    return field.edges.select(F.least("u", "w").alias("u"), F.greatest("u", "w").alias("w")).distinct().join(own, "u").join(other, ["block", "w"]).select("block", "u", "w")


def all_edges(active: DataFrame, field: Field) -> DataFrame:
    """Edges (u, w), u < w, with two active ends, across blocks or not."""
    own, other = active.select(F.col("vid").alias("u")), active.select(F.col("vid").alias("w"))
    if field.edges is None:
        near = F.explode(F.array(*[F.lit(d).cast("long") for d in field.deltas() if d > 0]))
        return own.withColumn("d", near).select("u", (F.col("u") + F.col("d")).alias("w")).join(other, "w", "left_semi").select("u", "w")
    canonical = field.edges.select(F.least("u", "w").alias("u"), F.greatest("u", "w").alias("w")).where("u <> w").distinct()
    return canonical.join(own, "u", "left_semi").join(other, "w", "left_semi").select("u", "w")


def block_graph(field: Field) -> DataFrame:
    """(block, nbr), symmetric: blocks that touch (face, edge or corner), or that a graph's edges join; empty tiles are no blocks."""
    blocks = field.vertices.select("block").distinct()
    if field.edges is None:
        offsets = [(0,) * field.still + o for o in stencil(field.dims - field.still, "full")]
        near = F.explode(F.array(*[F.lit(delta(o)).cast("long") for o in offsets]))
        pairs = blocks.withColumn("d", near).select("block", (F.col("block") + F.col("d")).alias("nbr"))
        return pairs.join(blocks.select(F.col("block").alias("nbr")), "nbr", "left_semi").select("block", "nbr")
    a = field.vertices.select(F.col("vid").alias("u"), F.col("block").alias("block"))
    b = field.vertices.select(F.col("vid").alias("w"), F.col("block").alias("nbr"))
    one = field.edges.join(a, "u").join(b, "w").where("block <> nbr").select("block", "nbr").distinct()
    return one.unionByName(one.select(F.col("nbr").alias("block"), F.col("block").alias("nbr"))).distinct()
