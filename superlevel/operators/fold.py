"""global_fold, the baseline: trees of all blocks are merged up a reduction, however far apart their components are."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from superlevel.operators.active import Field
from superlevel.operators.local import FOREST, TRIPLETS, Forest, Prepared, glued, prepare
from superlevel.plans.rounds import RoundLog, keep


def numbered(p: Prepared) -> DataFrame:
    """(block, i): blocks that hold something, from 0 on; a table of the blocks' size."""
    return keep(p.triplets.select("block").distinct().withColumn("i", (F.row_number().over(Window.orderBy("block")) - 1).cast("long")), "numbered")


def merge_groups(state: DataFrame, edges: DataFrame) -> DataFrame:
    """Merges all trees of a group with the edges inside it. state: g and triplets; edges: g, u, w."""
    names = [x.split()[0] for x in TRIPLETS.split(", ")]

    def fold(pdf: pd.DataFrame, edge: pd.DataFrame) -> pd.DataFrame:
        if not len(pdf):
            return pd.DataFrame({"g": pd.Series(dtype="int64")} | {n: pd.Series(dtype="int64" if n[0] != "f" else "float64") for n in names})
        out, _ = glued(pdf, edge, pdf["block"].to_numpy())
        out.insert(0, "g", int(pdf["g"].iloc[0]))
        return out

    return state.groupBy("g").cogroup(edges.groupBy("g")).applyInPandas(fold, "g long, " + TRIPLETS)


def global_fold(field: Field, rho: float | None = None, arity: int = 2, exchange: str = "tree", prepared: Prepared | None = None) -> Forest:
    """Local-global trees by a global reduction. ``rho`` None: on the whole graph, as the older method needs; then levels are free.

    ``exchange``: ``tree`` merges groups of ``arity`` until one is left and hands every block its part; ``butterfly`` lets every block
    exchange with the block whose number differs in one bit, so that each holds the whole tree at the end (arity 2).
    """
    log = RoundLog(f"global_fold/{exchange}/{'all' if rho is None else 'restricted'}")
    p = prepared or prepare(field, rho)
    number = numbered(p)
    n = number.count()
    edges = keep(p.outer.where("u < w").join(number.select(F.col("block").alias("bu"), F.col("i").alias("iu")), "bu").join(number.select(F.col("block").alias("bw"), F.col("i").alias("iw")), "bw").select("u", "w", "iu", "iw"), "edges")
    state = p.triplets.join(number, "block").select(F.col("i").alias("g"), *[x.split()[0] for x in TRIPLETS.split(", ")])
    span = 1
    while span < n:
        wide = span * arity if exchange == "tree" else span * 2
        if exchange == "tree":
            grouped = state.withColumn("g", F.expr(f"g div {arity}"))
            inside = edges.where(f"iu div {span} <> iw div {span} and iu div {wide} = iw div {wide}").select(F.expr(f"iu div {wide}").alias("g"), "u", "w")
            payload = state.where(f"g % {arity} <> 0").count()
        else:
            holders = number.select(F.col("i").alias("holder"))
            partner = holders.select("holder", F.col("holder").bitwiseXOR(F.lit(span).cast("long")).alias("g")).join(holders.select(F.col("holder").alias("g")), "g", "left_semi")
            if (n & (n - 1)) != 0:  # a partner that isn't there: its half comes from the first block of that half
                missing = holders.join(partner.select("holder"), "holder", "left_anti")
                first = F.expr(f"(holder div {wide}) * {wide} + case when holder % {wide} < {span} then {span} else 0 end")
                partner = partner.unionByName(missing.select("holder", first.alias("g")).where(f"g < {n}"))
            moved = state.join(partner, "g").drop("g").withColumnRenamed("holder", "g")
            payload = moved.count()
            grouped = state.unionByName(moved)
            inside = edges.where(f"iu div {span} <> iw div {span} and iu div {wide} = iw div {wide}").select(F.expr(f"iu div {wide}").alias("part"), "u", "w").join(holders.select(F.col("holder").alias("g"), F.expr(f"holder div {wide}").alias("part")), "part").select("g", "u", "w")
        state = keep(merge_groups(grouped, inside), "fold")
        span = wide
        log.add(active_blocks=-(-n // span) if exchange == "tree" else n, tree_msgs=n, payload_rows=payload, changed=int(span < n))
    names = [x.split()[0] for x in TRIPLETS.split(", ")]
    if exchange == "tree":
        own = state.select(*names).withColumn("own", F.lit(True))
        held = own
    else:
        held = state.join(number.withColumnRenamed("i", "g").withColumnRenamed("block", "holder"), "g").withColumn("own", F.col("block") == F.col("holder")).drop("block").withColumnRenamed("holder", "block")

    if exchange == "tree":  # what own vertices point to belongs to every block that needs it
        up = keep(held.select("u", "v", "s", "fu", "fs", "fv", "comp").where("s <> u or u = v"), "chain")
        need = held.where("u <> v").select("block", F.col("v").alias("u")).distinct()
        seen = keep(need, "need")
        front = seen
        while True:
            front = keep(front.join(up.where("u <> v"), "u").select("block", F.col("v").alias("u")).distinct().join(seen, ["block", "u"], "left_anti"), "need")
            if not front.take(1):
                break
            seen = keep(seen.unionByName(front), "need")
        foreign = seen.join(held.select("block", "u"), ["block", "u"], "left_anti").join(up, "u").select(*names).withColumn("own", F.lit(False))
        held = held.unionByName(foreign)
    return Forest(keep(held.select([x.split()[0] for x in FOREST.split(", ")]), "forest"), rho, log.method, log)
