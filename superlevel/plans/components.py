"""Connected components on DataFrames: least neighbours with pointer jumping until nothing changes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.plans.rounds import keep


def label(nodes: DataFrame, edges: DataFrame, most_rounds: int = 200) -> DataFrame:
    """(node, label): for each of ``nodes`` (node) the smallest node that ``edges`` (a, b) reach.

    Each round hooks the labels at both ends of an edge together and halves the paths; a round is three shuffles.
    """
    edges = keep(edges.where("a <> b").select("a", "b").distinct(), "edges")
    now = keep(nodes.select("node", F.col("node").alias("label")), "labels")
    for _ in range(most_rounds):
        ends = edges.join(now.select(F.col("node").alias("a"), F.col("label").alias("la")), "a").join(now.select(F.col("node").alias("b"), F.col("label").alias("lb")), "b").where("la <> lb")
        hooks = ends.select(F.greatest("la", "lb").alias("label"), F.least("la", "lb").alias("lower")).groupBy("label").agg(F.min("lower").alias("lower"))
        hooks = keep(hooks, "hooks")
        if not hooks.take(1):
            return now
        jump = hooks.alias("h").join(hooks.select(F.col("label").alias("lower"), F.col("lower").alias("lowest")), "lower", "left").select("label", F.coalesce("lowest", "lower").alias("lower"))
        now = keep(now.join(jump, "label", "left").select("node", F.coalesce("lower", "label").alias("label")), "labels")
    raise RuntimeError("labels did not settle")
