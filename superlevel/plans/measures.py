"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean, stdev

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.functions.lattice import unpack
from superlevel.operators import queries
from superlevel.operators.active import Field, activate, all_edges
from superlevel.operators.local import Forest
from superlevel.plans.components import label


def force(df: DataFrame) -> None:
    """Runs a plan without writing anything."""
    df.write.format("noop").mode("overwrite").save()


def timed(fn: Callable[[], Forest | DataFrame]) -> float:
    """Seconds of a method; its input should be written or cached before, so that reading doesn't count."""
    began = time.perf_counter()
    out = fn()
    force(out.triplets if isinstance(out, Forest) else out)
    return time.perf_counter() - began


def repeat(fn: Callable[[], Forest | DataFrame], times: int = 5) -> tuple[float, float]:
    """Mean and standard deviation of several runs."""
    t = [timed(fn) for _ in range(times)]
    return mean(t), stdev(t) if times > 1 else 0.0


def strong_efficiency(points: list[tuple[int, float]]) -> list[tuple[int, float]]:
    """(cores, share of ideal speed-up over the first point) for the same data on more cores."""
    cores, first = points[0]
    return [(p, first * cores / (t * p)) for p, t in points]


def weak_ratio(small: float, large: float) -> float:
    """Time on more data and as many more cores, over the time on less."""
    return large / small


def speedup(slow: float, fast: float) -> float:
    """How many times faster."""
    return slow / fast


def cadence(analysis: float, step: float) -> float:
    """Analysis time as a share of the time a step takes."""
    return analysis / step


def uniform_peers(ring: int, dims: int = 3) -> int:
    """Blocks at a distance on an endless uniform grid of blocks: 26, 98, 218 in three dimensions."""
    return (2 * ring + 1) ** dims - (2 * ring - 1) ** dims


def ring_sizes(graph: DataFrame, blocks: DataFrame, rings: int) -> DataFrame:
    """(ring, pairs, most): blocks at each distance in the block graph, in all and at most for one block."""
    from superlevel.plans.rounds import keep

    reach = keep(blocks.select("block", F.col("block").alias("peer")), "reach")
    front, out = reach, None
    for t in range(1, rings + 1):
        nxt = front.join(graph.select(F.col("block").alias("peer"), "nbr"), "peer").select("block", F.col("nbr").alias("peer")).distinct()
        front = keep(nxt.join(reach, ["block", "peer"], "left_anti"), "ring")
        reach = keep(reach.unionByName(front), "reach")
        row = front.groupBy("block").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("pairs"), F.coalesce(F.max("n"), F.lit(0)).alias("most")).select(F.lit(t).cast("long").alias("ring"), "pairs", "most")
        out = row if out is None else out.unionByName(row)
    return out


def state_size(forest: Forest) -> DataFrame:
    """(blocks, triplets, most): how much all blocks hold, and the fullest one."""
    by = forest.triplets.groupBy("block").agg(F.count(F.lit(1)).alias("n"))
    return by.agg(F.count(F.lit(1)).alias("blocks"), F.sum("n").alias("triplets"), F.max("n").alias("most"))


def c_growth(known_by_round: list[DataFrame]) -> list[int]:
    """Elements of all known sets after each round."""
    return [k.count() for k in known_by_round]


def diff(a: DataFrame, b: DataFrame) -> int:
    """Rows of one that the other lacks, both ways; 0 for equal results."""
    return a.exceptAll(b).count() + b.exceptAll(a).count()


def level_of_share(vertices: DataFrame, share: float, total: int | None = None, fan: int = 32) -> float:
    """The smallest value of f with at most ``share`` of ``total`` (default: all vertices) at or above it; the largest one if even that has more.

    A search by counts: each pass counts the vertices above ``fan`` levels between the last bounds, so nothing is sorted or collected. Nulls, NaN and masked cells don't count.
    """
    active = activate(vertices, None)
    low, high, n = active.agg(F.min("f"), F.max("f"), F.count(F.lit(1))).first()
    if not n:
        raise ValueError("a field without values has no level")
    most, whole = share * (n if total is None else total), isinstance(low, int)
    too_low = low - 1 if whole else float(low) - 1.0  # has more than ``most`` at or above, or is no value's level
    for _ in range(40):
        step = (high - too_low) / fan
        if step <= 0 or (whole and high - too_low <= 1):
            break
        levels = sorted({int(too_low + step * k) for k in range(1, fan + 1)} | {int(too_low) + 1, int(high)}) if whole else [too_low + step * k for k in range(1, fan)] + [high]
        counts = active.agg(*[F.count(F.when(F.col("f") >= F.lit(a), 1)) for a in levels]).first()
        fits = [a for a, c in zip(levels, counts, strict=True) if c <= most]
        upper = fits[0] if fits else levels[-1]
        below = [a for a in levels if a < upper]
        bounds = (below[-1] if below else too_low, upper)
        if bounds == (too_low, high):
            break
        too_low, high = bounds
    return active.where(F.col("f") >= F.lit(high)).agg(F.min("f")).first()[0]


def below_percolation(field: Field, share: float = 0.2) -> float:
    """The smallest level at which at most ``share`` of a lattice's bounding box is active: a fifth is well below the share (near 0.31 in three dimensions,
    faces only) from which random cells join into one component."""
    axes = unpack(F.col("vid"), field.dims)
    box = field.vertices.agg(*[F.max(a) - F.min(a) + 1 for a in axes]).first()
    cells = 1
    for b in box:
        cells *= int(b or 0)
    return level_of_share(field.vertices, share, cells)


def percolation_report(field: Field, rho: float) -> DataFrame:
    """(active, components, largest, share): whether the active part is in many small pieces, which the local methods rely on."""
    active = activate(field.vertices, rho)
    edges = all_edges(active, field).select(F.col("u").alias("a"), F.col("w").alias("b"))
    sizes = label(active.select(F.col("vid").alias("node")), edges).groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("active"), F.count(F.lit(1)).alias("components"), F.coalesce(F.max("n"), F.lit(0)).alias("largest")).withColumn("share", F.when(F.col("active") > 0, F.col("largest") / F.col("active")))


def spans(forest: Forest) -> DataFrame:
    """(blocks, n): how many components lie in so many blocks."""
    return queries.block_span(forest).groupBy("blocks").agg(F.count(F.lit(1)).alias("n"))
