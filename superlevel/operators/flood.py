"""ring_flood: each block sends its whole tree to the blocks at distance 1, 2, ... until no tree's component leaves what is known."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.functions.kernel import components as connect
from superlevel.operators.active import Field, block_graph
from superlevel.operators.local import Forest, Prepared, assemble, prepare, sparsified
from superlevel.operators.relay import component_edges
from superlevel.plans.rounds import RoundLog, keep


def unfinished(reach: DataFrame, edges: DataFrame) -> DataFrame:
    """(block, done): not done if a component of the block is connected, by what it has received, to an edge that leaves what is known.

    reach: (block, peer, known): the block itself and the blocks within the rounds so far (known true: received).
    """
    holder = reach.select(F.col("block").alias("at"), F.col("peer").alias("ab"))
    rows = edges.join(holder, "ab").select(F.col("at").alias("block"), "a", "ab", "b", "bb")

    def judge(pdf: pd.DataFrame, near: pd.DataFrame) -> pd.DataFrame:
        block = int((near if len(near) else pdf)["block"].iloc[0])
        got = set(near["peer"].tolist())
        ends = list(pdf[["a", "ab", "b", "bb"]].itertuples(index=False, name=None))
        names = {a for a, _, _, _ in ends}
        piece = connect([(a, b) for a, _, b, bb in ends if bb in got and b in names], names)
        mine = {piece[a] for a, ab, _, _ in ends if ab == block}
        leaves = any(bb not in got and piece[a] in mine for a, _, _, bb in ends)
        return pd.DataFrame({"block": [block], "done": [not leaves]})

    return rows.groupBy("block").cogroup(reach.groupBy("block")).applyInPandas(judge, "block long, done boolean")


def ring_flood(field: Field, rho: float, sparsify: bool = True, halt: str = "global", most_rounds: int = 1000, prepared: Prepared | None = None, history: list | None = None) -> Forest:
    """Local-global trees by flooding. ``halt``: ``global`` (all blocks go on while one is unfinished) or ``per_block``."""
    log = RoundLog(f"ring_flood/{halt}")
    p = prepared or prepare(field, rho)
    payload = keep(sparsified(p.triplets, p.outer), "payload") if sparsify else p.triplets
    graph = keep(block_graph(field), "block_graph")
    size = keep(payload.groupBy(F.col("block").alias("peer")).agg(F.count(F.lit(1)).alias("n")), "sizes")
    edges = keep(component_edges(p), "comp_edges")
    blocks = field.vertices.select("block").distinct()
    reach = keep(blocks.select("block", F.col("block").alias("peer")), "reach")
    ring, going = reach, reach.select("block")
    for _ in range(most_rounds):
        fresh = ring.join(going, "block", "left_semi").join(graph.select(F.col("block").alias("peer"), "nbr"), "peer").select("block", F.col("nbr").alias("peer")).distinct()
        ring = keep(fresh.join(reach, ["block", "peer"], "left_anti"), "ring")
        moved = ring.join(size, "peer", "left").agg(F.count(F.lit(1)), F.sum("n"), F.countDistinct("block")).first()
        reach = keep(reach.unionByName(ring), "reach")
        state = keep(unfinished(reach, edges), "state")
        open_blocks = state.where("not done").select("block")
        left = open_blocks.count()
        log.add(active_blocks=moved[2], peers=moved[0], tree_msgs=moved[0], set_msgs=0, payload_rows=moved[1] or 0, changed=left)
        if history is not None:
            history.append((reach, state))
        if not left or not moved[0]:
            break
        going = open_blocks if halt == "per_block" else blocks
    else:
        raise RuntimeError("flooding did not end")
    comps = p.triplets.select(F.col("block").alias("peer"), "comp").distinct()
    received = keep(reach.where("block <> peer").join(comps, "peer").select("block", "comp"), "received")
    return Forest(keep(assemble(p, received, payload), "forest"), rho, log.method, log)
