"""Trees of single blocks, their components, and the forests that methods return."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.functions import arrays
from superlevel.operators.active import Field, activate, agree, candidate_edges, inner_edges
from superlevel.plans.rounds import RoundLog, keep

TRIPLETS = "block long, comp long, u long, s long, v long, fu double, fs double, fv double"
FOREST = TRIPLETS + ", own boolean"


@dataclass
class Forest:
    """A local-global tree for each block. own: the vertex is the block's; the others are what its own ones point to."""

    triplets: DataFrame
    rho: float | None
    method: str
    log: RoundLog

    def own(self) -> DataFrame:
        return self.triplets.where("own")

    def branches(self) -> DataFrame:
        """Each branch of the global tree once: u, birth, s, death (null for a component's deepest), v."""
        rows = self.own().where("s <> u or v = u")
        root = F.col("v") == F.col("u")
        return rows.select("u", F.col("fu").alias("birth"), F.when(~root, F.col("s")).alias("s"), F.when(~root, F.col("fs")).alias("death"), F.when(~root, F.col("v")).alias("v"), root.alias("root"))

    def refuse_below(self, level: float) -> None:
        if self.rho is not None and level < self.rho:
            raise ValueError(f"a tree for {self.rho} can't answer at {level}")


def rows_of(u: np.ndarray, fu: np.ndarray, s: np.ndarray, fs: np.ndarray, v: np.ndarray, block: int | np.ndarray) -> pd.DataFrame:
    """A tree, ``v`` as places in ``u``, as triplet rows; comp is each vertex's deepest."""
    return pd.DataFrame({"block": block, "comp": u[arrays.tops(v)], "u": u, "s": s, "v": u[v], "fu": fu, "fs": fs, "fv": fu[v]})


def swept(cells: pd.DataFrame, a: np.ndarray, b: np.ndarray, block: int | np.ndarray) -> pd.DataFrame:
    """Triplet rows of the graph on ``cells`` (vid, f) with edges between the places a and b."""
    vid, f = cells["vid"].to_numpy(), cells["f"].to_numpy()
    s, v = arrays.sweep(vid, f, a, b)
    return rows_of(vid, f, vid[s], f[s], v, block)


def swept_graph(cells: pd.DataFrame, edges: pd.DataFrame, block: int | np.ndarray) -> pd.DataFrame:
    """Likewise with edges (u, w) by number; those with an end that isn't there are left out."""
    vid = cells["vid"].to_numpy()
    a, b = arrays.places(vid, edges["u"].to_numpy()), arrays.places(vid, edges["w"].to_numpy())
    both = (a >= 0) & (b >= 0)
    return swept(cells, a[both], b[both], block)


def glued(rows: pd.DataFrame, edges: pd.DataFrame, block: int | np.ndarray) -> tuple[pd.DataFrame, np.ndarray]:
    """Triplet rows of several trees glued along ``edges`` (u, w), in the order of ``rows``, and where each one's v is."""
    u, fu = rows["u"].to_numpy(), rows["fu"].to_numpy()
    s, fs, v = arrays.glue(u, fu, rows["s"].to_numpy(), rows["fs"].to_numpy(), rows["v"].to_numpy(), edges["u"].to_numpy(), edges["w"].to_numpy())
    return rows_of(u, fu, s, fs, v, block), v


def local_trees(active: DataFrame, field: Field) -> DataFrame:
    """Triplets of each block's own tree, with each vertex's component (its deepest vertex in the block)."""
    cells = active.select(F.col("block").alias("block"), F.col("vid").alias("vid"), F.col("f").cast("double").alias("f"))
    if field.edges is None:
        deltas = field.deltas()

        def grow(pdf: pd.DataFrame) -> pd.DataFrame:
            return swept(pdf, *arrays.lattice_edges(pdf["vid"].to_numpy(), deltas), int(pdf["block"].iloc[0]))

        return cells.groupBy("block").applyInPandas(grow, TRIPLETS)

    def grow_graph(pdf: pd.DataFrame, edges: pd.DataFrame) -> pd.DataFrame:
        return swept_graph(pdf, edges, int(pdf["block"].iloc[0]))

    return cells.groupBy("block").cogroup(inner_edges(active, field).groupBy("block")).applyInPandas(grow_graph, TRIPLETS)


def split_components(triplets: DataFrame) -> DataFrame:
    """(block, comp, n, branches) of every component of a block's tree."""
    return triplets.groupBy("block", "comp").agg(F.count(F.lit(1)).alias("n"), F.sum(F.when(F.expr("s <> u or v = u"), 1).otherwise(0)).alias("branches"))


def sparsified(triplets: DataFrame, outer: DataFrame) -> DataFrame:
    """Each block's tree without what gluing at its outer edges doesn't need."""
    ends = outer.select(F.col("bu").alias("block"), F.col("u").alias("vid")).distinct()

    def thin(pdf: pd.DataFrame, edge: pd.DataFrame) -> pd.DataFrame:
        if not len(pdf):
            return pdf
        u, v = pdf["u"].to_numpy(), pdf["v"].to_numpy()
        return pdf[arrays.reached(arrays.places(u, v), (u == v) | np.isin(u, edge["vid"].to_numpy()))]

    return triplets.groupBy("block").cogroup(ends.groupBy("block")).applyInPandas(thin, TRIPLETS)


@dataclass
class Prepared:
    """What both methods start from: written once."""

    field: Field
    rho: float | None
    active: DataFrame
    triplets: DataFrame
    outer: DataFrame  # u, bu, cu, w, bw, cw; both directions


def prepare(field: Field, rho: float | None) -> Prepared:
    """Activates, builds local trees and agrees on outer edges with the components at their ends."""
    active = activate(field.vertices, rho)  # a filter on the field, which is written already
    triplets = keep(local_trees(active, field), "local")
    outer = keep(agree(candidate_edges(active, field), triplets.select(F.col("u").alias("vid"), "comp")), "outer")
    return Prepared(field, rho, active, triplets, outer)


def assemble(p: Prepared, received: DataFrame, payload: DataFrame, own_only: bool = True) -> DataFrame:
    """Glues to each block's own tree the components it has received: (block, comp) rows of components that aren't its own.

    Edges to what a block doesn't hold are left out; every edge it needs comes with either end. Of foreign vertices only those stay that
    the block's own point to (all with ``own_only`` false).
    """
    mine = p.triplets.withColumn("to", F.col("block"))
    foreign = received.select(F.col("block").alias("to"), "comp").join(payload, "comp").select("to", *[f.split()[0] for f in TRIPLETS.split(", ")])
    inbox = mine.select("to", *[f.split()[0] for f in TRIPLETS.split(", ")]).unionByName(foreign)
    held = received.select(F.col("block").alias("to"), F.col("comp").alias("cu"))
    edges = p.outer.where("u < w").select("u", "bu", "cu", "w", "bw", "cw")
    own_edges = p.outer.select(F.col("bu").alias("to"), F.least("u", "w").alias("u"), F.greatest("u", "w").alias("w"))
    glue = own_edges.unionByName(edges.join(held, "cu").select("to", "u", "w")).distinct()

    def grow(pdf: pd.DataFrame, edge: pd.DataFrame) -> pd.DataFrame:
        if not len(pdf):
            return pd.DataFrame({c: pd.Series(dtype="int64") for c in ("block", "comp", "u", "s", "v")} | {c: pd.Series(dtype="float64") for c in ("fu", "fs", "fv")} | {"own": pd.Series(dtype="bool")})
        block = int(pdf["to"].iloc[0])
        out, v = glued(pdf, edge, block)
        out["own"] = (pdf["block"] == block).to_numpy()
        return out[arrays.reached(v, out["own"].to_numpy())] if own_only else out

    return inbox.groupBy("to").cogroup(glue.groupBy("to")).applyInPandas(grow, FOREST)
