"""serial_sweep: the whole tree in one task, as an exact reference; and components level by level, without a tree."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.operators.active import Field, activate, all_edges
from superlevel.operators.local import FOREST, Forest, swept_graph
from superlevel.plans.components import label
from superlevel.plans.rounds import RoundLog, keep


def serial_sweep(field: Field, rho: float | None, most_rows: int = 5_000_000) -> Forest:
    """One forest for the whole field; refuses more than ``most_rows`` active vertices, for which the other methods are made."""
    active = keep(activate(field.vertices, rho), "active")
    if (n := active.count()) > most_rows:
        raise ValueError(f"{n} active vertices are too many for one task")
    edges = all_edges(active, field).withColumn("g", F.lit(0))

    def grow(pdf: pd.DataFrame, edge: pd.DataFrame) -> pd.DataFrame:
        return swept_graph(pdf, edge, pdf["block"].to_numpy()).assign(own=True)

    cells = active.select(F.lit(0).alias("g"), "block", "vid", F.col("f").cast("double").alias("f"))
    log = RoundLog("serial_sweep")
    forest = Forest(keep(cells.groupBy("g").cogroup(edges.groupBy("g")).applyInPandas(grow, FOREST), "forest"), rho, "serial_sweep", log)
    log.add(active_blocks=1, payload_rows=n, changed=0)
    return forest


def level_components(field: Field, levels: list[float]) -> DataFrame:
    """(level, n, largest): components of each superlevel set by itself."""
    out = None
    for a in levels:
        active = keep(activate(field.vertices, a), "active")
        edges = all_edges(active, field).select(F.col("u").alias("a"), F.col("w").alias("b"))
        sizes = label(active.select(F.col("vid").alias("node")), edges).groupBy("label").agg(F.count(F.lit(1)).alias("size"))
        row = sizes.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.max("size"), F.lit(0)).alias("largest")).select(F.lit(float(a)).alias("level"), "n", "largest")
        out = row if out is None else out.unionByName(row)
    return out
