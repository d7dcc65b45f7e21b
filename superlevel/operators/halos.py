"""Halos: components of the superlevel set with a point above a second, higher level, and what is measured on them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.functions.lattice import unpack
from superlevel.operators import queries
from superlevel.operators.local import Forest


def find_halos(forest: Forest, rho: float, rho_hi: float) -> DataFrame:
    """(halo, peak): components at ``rho`` whose maximum is strictly above ``rho_hi``; each is counted where its deepest vertex is."""
    return queries.alive(forest, rho).where(F.col("birth") > rho_hi).select(F.col("u").alias("halo"), F.col("birth").alias("peak"))


def properties(forest: Forest, vertices: DataFrame, rho: float, rho_hi: float | None = None, dims: int = 0) -> DataFrame:
    """(halo, n, volume, total, mass, low, peak and for a lattice its bounding box and centroid sums). total: integral of f over the volume."""
    extra = [F.col(c) if c in vertices.columns else F.lit(1 if c == "vol" else 0).alias(c) for c in ("vol", "mass")]
    members = queries.label(forest, rho).join(vertices.select("vid", *extra), "vid")
    aggs = [F.count(F.lit(1)).alias("n"), F.sum("vol").cast("long").alias("volume"), F.sum(F.col("f") * F.col("vol")).alias("total"), F.sum("mass").cast("long").alias("mass"), F.min("f").alias("low"), F.max("f").alias("peak")]
    for i, x in enumerate(unpack(F.col("vid"), dims) if dims else []):
        aggs += [F.min(x).alias(f"min_{'xyz'[i]}"), F.max(x).alias(f"max_{'xyz'[i]}"), F.sum(x).alias(f"sum_{'xyz'[i]}")]
    out = members.groupBy(F.col("root").alias("halo")).agg(*aggs)
    return out if rho_hi is None else out.where(F.col("peak") > rho_hi)


def integrate(forest: Forest, vertices: DataFrame, level: float) -> DataFrame:
    """(root, n, total): integral of the field over every component at a level."""
    vol = F.col("vol") if "vol" in vertices.columns else F.lit(1)
    return queries.label(forest, level).join(vertices.select("vid", vol.alias("vol")), "vid").groupBy("root").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("f") * F.col("vol")).alias("total"))


def subhalos(forest: Forest, rho: float, rho_hi: float, min_prominence: float = 0.0) -> DataFrame:
    """(halo, branch, birth, death, depth): branches that end inside a halo and stand out by ``min_prominence`` at least."""
    nest = queries.hierarchy(forest)
    inside = forest.branches().where(~F.col("root") & (F.col("death") >= rho) & (F.col("birth") - F.col("death") >= min_prominence))
    halos = find_halos(forest, rho, rho_hi)
    placed = inside.join(queries.label(forest, rho).select(F.col("vid").alias("u"), F.col("root").alias("halo")), "u").join(nest.select("u", "depth"), "u")
    return placed.join(halos, "halo").select("halo", F.col("u").alias("branch"), "birth", "death", "depth")


def top_k(df: DataFrame, k: int, by: str, tie: str = "halo") -> DataFrame:
    """The k largest rows by a measure; ties by the smaller name."""
    return df.orderBy(F.desc(by), F.asc(tie)).limit(k)


def mass_histogram(df: DataFrame, width: int, by: str = "mass") -> DataFrame:
    """(bin, n, mass): how many halos and how much mass in each class of ``width``."""
    return df.groupBy(F.floor(F.col(by) / width).cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.sum(by).cast("long").alias("mass"))


def track(previous: DataFrame, current: DataFrame) -> DataFrame:
    """(halo_before, halo_after, shared): halos of two snapshots that share cells. Both: (cell, halo)."""
    return previous.select("cell", F.col("halo").alias("halo_before")).join(current.select("cell", F.col("halo").alias("halo_after")), "cell").groupBy("halo_before", "halo_after").agg(F.count(F.lit(1)).alias("shared"))
