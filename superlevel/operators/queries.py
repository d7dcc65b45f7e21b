"""Questions to a forest. Level questions read branches only; questions about vertices follow pointers within a block."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from superlevel.functions import arrays
from superlevel.operators.local import Forest
from superlevel.plans.rounds import keep


def alive(forest: Forest, a: float) -> DataFrame:
    """Branches that are components of their own at level ``a``."""
    forest.refuse_below(a)
    return forest.branches().where((F.col("birth") >= a) & (F.col("root") | (F.col("death") < a)))


def count_at(forest: Forest, a: float) -> DataFrame:
    """(level, n): number of components at a level."""
    return alive(forest, a).agg(F.count(F.lit(1)).alias("n")).select(F.lit(float(a)).alias("level"), "n")


def count_at_levels(forest: Forest, levels: DataFrame) -> DataFrame:
    """(level, n) for a table of levels: an interval join of levels with the branches alive there, both small beside the vertices."""
    b = forest.branches()
    if forest.rho is not None and levels.where(F.col("level") < forest.rho).take(1):
        raise ValueError("a level below the tree's threshold")
    met = levels.join(b, (F.col("birth") >= F.col("level")) & (F.col("root") | (F.col("death") < F.col("level"))), "left")
    return met.groupBy("level").agg(F.count("u").alias("n"))


def count_curve(forest: Forest) -> DataFrame:
    """(level, n): number of components at each level where it may change, as running sums of births and deaths.

    Levels are dealt to ranges; within a range the sum runs over its own levels, and what came before is a sum for each range.
    """
    b = forest.branches()
    steps = b.select(F.col("birth").alias("level"), F.lit(1).alias("step")).unionByName(b.where("not root").select(F.col("death").alias("level"), F.lit(-1).alias("step")))
    by_level = steps.groupBy("level").agg(F.sum("step").alias("step"))
    ranged = keep(by_level.repartitionByRange(F.desc("level")).withColumn("range", F.spark_partition_id()), "curve")
    before = Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = ranged.groupBy("range").agg(F.sum("step").alias("sum")).select("range", F.coalesce(F.sum("sum").over(before), F.lit(0)).alias("offset"))
    within = Window.partitionBy("range").orderBy(F.desc("level")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return ranged.withColumn("own", F.sum("step").over(within)).join(offsets, "range").select("level", (F.col("own") + F.col("offset")).cast("long").alias("n"))


def label(forest: Forest, b: float) -> DataFrame:
    """(block, vid, f, root): the component at level ``b`` that holds each vertex there, named by its deepest vertex. Nothing leaves a block."""
    forest.refuse_below(b)
    if forest.method in ("peak_contraction", "serial_sweep"):  # not closed by block
        return _label_by_jumps(forest, b)

    def follow(pdf: pd.DataFrame) -> pd.DataFrame:
        u, fs = pdf["u"].to_numpy(), pdf["fs"].to_numpy()
        own = np.flatnonzero(pdf["own"].to_numpy() & (pdf["fu"].to_numpy() >= b))
        root = arrays.climb(own, np.full(len(own), b), np.arange(len(u)), arrays.places(u, pdf["v"].to_numpy()), fs)
        return pd.DataFrame({"block": int(pdf["block"].iloc[0]), "vid": u[own], "f": pdf["fu"].to_numpy()[own], "root": u[root]})

    return forest.triplets.groupBy("block").applyInPandas(follow, "block long, vid long, f double, root long")


def _label_by_jumps(forest: Forest, b: float) -> DataFrame:
    own = forest.own().where(F.col("fu") >= b)
    now = keep(own.select("block", F.col("u").alias("vid"), F.col("fu").alias("f"), F.when((F.col("v") == F.col("u")) | (F.col("fs") < b), F.col("u")).otherwise(F.col("v")).alias("root")), "labels")
    for _ in range(60):
        up = now.where("vid <> root").select(F.col("vid").alias("root"), F.col("root").alias("higher"))
        nxt = keep(now.join(up, "root", "left").select("block", "vid", "f", F.coalesce("higher", "root").alias("root"), F.col("higher").isNotNull().alias("moved")), "labels")
        more = nxt.where("moved").take(1)
        now = nxt.drop("moved")
        if not more:
            return now
    raise RuntimeError("labels did not settle")


def volume_of(forest: Forest, vertices: DataFrame, x: int, b: float) -> DataFrame:
    """(root, n, volume): size of the component at level ``b`` that holds vertex ``x``; no row if x is below."""
    labels = label(forest, b)
    volume = F.col("vol") if "vol" in vertices.columns else F.lit(1)
    sized = labels.join(vertices.select("vid", volume.cast("long").alias("vol")), "vid").groupBy("root").agg(F.count(F.lit(1)).alias("n"), F.sum("vol").alias("volume"))
    return sized.join(labels.where(F.col("vid") == x).select("root"), "root")


def components_reaching(forest: Forest, b: float, a: float) -> DataFrame:
    """(n): components at level ``b`` with a point at level ``a`` or above, for a at or above b."""
    if a < b:
        raise ValueError("a is below b")
    return alive(forest, b).where(F.col("birth") >= a).agg(F.count(F.lit(1)).alias("n"))


def components_merged(forest: Forest, b: float, a: float) -> DataFrame:
    """(n): how many components at level ``a``, at or below b, those at level ``b`` fall into."""
    if a > b:
        raise ValueError("a is above b")
    tops = alive(forest, b).select(F.col("u").alias("vid"))
    return label(forest, a).join(tops, "vid", "left_semi").agg(F.countDistinct("root").alias("n"))


def prominence(forest: Forest) -> DataFrame:
    """(u, birth, death, prominence) of each branch; a component's deepest has no death and counts down to the threshold (or has none)."""
    down = F.lit(forest.rho).cast("double")
    return forest.branches().select("u", "birth", "death", (F.col("birth") - F.coalesce("death", down)).alias("prominence"), "root")


def simplify(forest: Forest, eps: float) -> DataFrame:
    """Branches (u, birth, s, death, v, root) of prominence ``eps`` or more; each points to the first branch on its way that is left."""
    b = keep(forest.branches(), "branches")
    left = b.where(F.col("root") | (F.col("birth") - F.col("death") >= eps))
    gone = b.where(~F.col("root") & (F.col("birth") - F.col("death") < eps)).select(F.col("u").alias("v"), F.col("v").alias("next"))
    now = keep(left, "simplified")
    for _ in range(1000):
        nxt = keep(now.join(gone, "v", "left").withColumn("moved", F.col("next").isNotNull()).withColumn("v", F.coalesce("next", "v")).drop("next"), "simplified")
        more = nxt.where("moved").take(1)
        now = nxt.drop("moved")
        if not more:
            return now.select("u", "birth", "s", "death", "v", "root")
    raise RuntimeError("simplification did not end")


def hierarchy(forest: Forest) -> DataFrame:
    """(u, parent, depth, top): nesting of branches; depth 0 for a component's deepest."""
    b = keep(forest.branches().select("u", F.coalesce("v", "u").alias("parent")), "nest")
    now = keep(b.select("u", "parent", F.col("parent").alias("top"), (F.col("u") != F.col("parent")).cast("long").alias("depth")), "nest")
    for _ in range(60):
        up = now.where("u <> top").select(F.col("u").alias("top"), F.col("top").alias("t2"), F.col("depth").alias("d2"))
        nxt = keep(now.join(up, "top", "left").select("u", "parent", F.coalesce("t2", "top").alias("top"), (F.col("depth") + F.coalesce("d2", F.lit(0))).alias("depth"), F.col("t2").isNotNull().alias("moved")), "nest")
        more = nxt.where("moved").take(1)
        now = nxt.drop("moved")
        if not more:
            return now.select("u", "parent", "depth", "top")
    raise RuntimeError("nesting did not settle")


def block_span(forest: Forest) -> DataFrame:
    """(root, blocks): how many blocks each component's vertices lie in."""
    return label(forest, forest.rho).groupBy("root").agg(F.countDistinct("block").alias("blocks"))
