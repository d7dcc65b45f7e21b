"""component_relay: each connected piece of a block's tree travels by itself, to the blocks that hold a piece connected to it.

``rounds`` keeps the three sets of every component (blocks to send to, blocks sent to, components known to be connected) and lets them grow until no known set
changes. ``plan`` finds the components of the graph of components first, on names alone, lets each one's pieces meet once, and gives each block its own part back.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.functions.kernel import components as connect
from superlevel.operators.active import Field
from superlevel.operators.local import FOREST, TRIPLETS, Forest, Prepared, assemble, glued, prepare, sparsified
from superlevel.plans.components import label
from superlevel.plans.rounds import RoundLog, keep

KNOWN = "block long, comp long, peer_block long, peer_comp long, changed boolean"


def initial_sets(p: Prepared) -> DataFrame:
    """known: each component with itself and the components at the far ends of its outer edges."""
    own = p.triplets.select("block", "comp").distinct().select("block", "comp", F.col("block").alias("peer_block"), F.col("comp").alias("peer_comp"))
    far = p.outer.select(F.col("bu").alias("block"), F.col("cu").alias("comp"), F.col("bw").alias("peer_block"), F.col("cw").alias("peer_comp")).distinct()
    return own.unionByName(far).withColumn("changed", F.lit(True))


def component_edges(p: Prepared) -> DataFrame:
    """Which components touch which, both ways."""
    return p.outer.select(F.col("cu").alias("a"), F.col("bu").alias("ab"), F.col("cw").alias("b"), F.col("bw").alias("bb")).distinct()


def ship(known: DataFrame, sent: DataFrame) -> DataFrame:
    """(block, comp, to): pieces that haven't yet gone to a block known to need them."""
    return known.select("block", "comp", F.col("peer_block").alias("to")).distinct().join(sent, ["block", "comp", "to"], "left_anti")


def announce(known: DataFrame) -> DataFrame:
    """(to, comp, peer_block, peer_comp): known sets that have changed, to all blocks in them."""
    news = known.join(known.where("changed").select("block", "comp").distinct(), ["block", "comp"], "left_semi")
    to = news.select("block", "comp", F.col("peer_block").alias("to")).distinct().where("to <> block")
    return to.join(news.select("block", "comp", "peer_block", "peer_comp"), ["block", "comp"]).select("to", "comp", "peer_block", "peer_comp")


def receive(known: DataFrame, held: DataFrame, edges: DataFrame, news: DataFrame, values: DataFrame, naive: bool = False) -> DataFrame:
    """The known sets after a round. held: (block, comp) pieces at each block, its own included.

    Components are connected at a block if the edges of what it holds connect them; all in one piece then share what any of them knows. The table is keyed by the
    deepest vertex of each piece, which is the deepest of the vertices that name its components (``naive``: every pair of components is tested instead).
    ``values``: (comp, f) of these vertices.
    """
    at = held.select("block", F.col("comp").alias("a"))
    touching = edges.join(at, "a").select("block", F.lit("edge").alias("kind"), "a", "b", F.col("bb"))
    rows = (
        known.select("block", F.lit("known").alias("kind"), F.col("comp").alias("a"), F.col("peer_comp").alias("b"), F.col("peer_block").alias("bb"))
        .unionByName(touching)
        .unionByName(news.select(F.col("to").alias("block"), F.lit("news").alias("kind"), F.col("comp").alias("a"), F.col("peer_comp").alias("b"), F.col("peer_block").alias("bb")))
        .withColumn("f", F.lit(None).cast("double"))
        .unionByName(at.join(values.withColumnRenamed("comp", "a"), "a").select("block", F.lit("held").alias("kind"), "a", F.col("a").alias("b"), F.lit(0).cast("long").alias("bb"), "f"))
    )

    def absorb(pdf: pd.DataFrame) -> pd.DataFrame:
        by = {k: list(g[["a", "b", "bb"]].itertuples(index=False, name=None)) for k, g in pdf.groupby("kind")}
        names = {a for a, _, _ in by.get("held", [])}
        part = connect([(a, b) for a, b, _ in by.get("edge", []) if a in names and b in names], names)
        height = dict(pdf.loc[pdf["kind"] == "held", ["a", "f"]].itertuples(index=False, name=None))
        deepest: dict[int, int] = {}
        for c in names:
            other = deepest.setdefault(part[c], c)
            if (height[c], -c) > (height[other], -other):
                deepest[part[c]] = c
        piece = {c: deepest[part[c]] for c in names}
        mine: dict[int, set] = {}
        for a, b, bb in by.get("known", []):
            mine.setdefault(a, set()).add((b, bb))
        told: dict[int, set] = {}
        for a, b, bb in by.get("news", []):
            told.setdefault(a, set()).add((b, bb))
        if naive:
            grown = {}
            for c in mine:
                grown[c] = set(mine[c])
                for other, what in [*told.items(), *mine.items()]:
                    if other in piece and piece[other] == piece[c]:
                        grown[c] |= what
        else:
            table: dict[int, set] = {}
            for c, what in [*told.items(), *mine.items()]:
                if c in piece:
                    table.setdefault(piece[c], set()).update(what)
            grown = {c: table[piece[c]] for c in mine}
        block = int(pdf["block"].iloc[0])
        out = [(block, c, bb, b, len(grown[c]) != len(mine[c])) for c in mine for b, bb in grown[c]]
        return pd.DataFrame(out, columns=[x.split()[0] for x in KNOWN.split(", ")])

    return rows.groupBy("block").applyInPandas(absorb, KNOWN)


def relay_rounds(p: Prepared, log: RoundLog, payload: DataFrame, naive: bool = False, most_rounds: int = 100, history: list | None = None) -> DataFrame:
    """(block, comp): which foreign components each block has received when no known set changes any more."""
    known = keep(initial_sets(p), "known")
    sent = keep(known.select("block", "comp", F.col("block").alias("to")).distinct(), "sent")
    edges = keep(component_edges(p), "comp_edges")
    held = keep(known.select("block", "comp").distinct(), "held")
    size = keep(payload.groupBy("comp").agg(F.count(F.lit(1)).alias("n"), F.max(F.when(F.col("u") == F.col("comp"), F.col("fu"))).alias("f")), "sizes")
    values = size.select("comp", "f")
    for _ in range(most_rounds):
        if history is not None:
            history.append((known, held))
        shipped = keep(ship(known, sent), "ship")
        news = keep(announce(known), "news")
        moved = shipped.join(size, "comp").agg(F.count(F.lit(1)), F.sum("n"), F.countDistinct("to"), F.countDistinct("block", "to")).first()
        sent = keep(sent.unionByName(shipped), "sent")
        held = keep(held.unionByName(shipped.select(F.col("to").alias("block"), "comp")), "held")
        known = keep(receive(known, held, edges, news, values, naive), "known")
        changed = known.where("changed").select("block", "comp").distinct().count()
        log.add(active_blocks=moved[2], peers=moved[3], tree_msgs=moved[0], set_msgs=news.select("to", "comp").distinct().count(), payload_rows=moved[1] or 0, changed=changed)
        if not changed:
            break
    else:
        raise RuntimeError("known sets did not settle")
    own = known.select("block", "comp").distinct()
    return keep(held.join(own, ["block", "comp"], "left_anti"), "received")


def relay_plan(p: Prepared, log: RoundLog, bins: int | None = None) -> DataFrame:
    """The same trees from connected components of the graph of components (wholes), with each piece moved once.

    A piece without outer edges is done. The pieces of a whole meet in one place, are glued there once, and each block gets back its own vertices and what these point to;
    nothing is sent from block to block, so a whole over many blocks costs no more than its vertices. Wholes are dealt to ``bins`` groups
    (by default one for each block that has outer edges).
    """
    touching = p.outer.select(F.col("cu").alias("node")).distinct()
    wholes = label(touching, p.outer.where("u < w").select(F.col("cu").alias("a"), F.col("cw").alias("b"))).withColumnsRenamed({"node": "comp", "label": "whole"})
    bins = bins or max(1, p.outer.select("bu").distinct().count())
    dealt = F.pmod(F.xxhash64("whole"), F.lit(bins))
    binned = wholes.select("comp", dealt.alias("bin"))
    names = [x.split()[0] for x in TRIPLETS.split(", ")]
    pieces = p.triplets.join(binned, "comp").select("bin", *names)
    edges = p.outer.where("u < w").join(wholes.select(F.col("comp").alias("cu"), dealt.alias("at")), "cu").select("at", "u", "w")

    def glue(pdf: pd.DataFrame, edge: pd.DataFrame) -> pd.DataFrame:
        home = pdf["block"].to_numpy()
        out, v = glued(pdf, edge, home)
        out["own"] = True
        names, code = np.unique(home, return_inverse=True)
        n = len(v)
        front, found = np.arange(n), [np.empty(0, np.int64)]  # found: what own vertices of a block point to elsewhere, as block * n + place
        holder, seen = code, np.empty(0, np.int64)
        while len(front):
            ask = np.unique(holder * n + v[front])
            ask = ask[(code[ask % n] != ask // n) & ~np.isin(ask, seen)]
            found.append(ask)
            seen = np.concatenate((seen, ask))
            holder, front = ask // n, ask % n
        extra = np.concatenate(found)
        foreign = out.iloc[extra % n].copy() if n else out
        foreign["block"], foreign["own"] = names[extra // n] if n else [], False
        return pd.concat([out, foreign]) if len(extra) else out

    whole_trees = keep(pieces.groupBy("bin").cogroup(edges.groupBy("at")).applyInPandas(glue, FOREST), "glued")
    alone = p.triplets.join(wholes, "comp", "left_anti").select(*names, F.lit(True).alias("own"))
    moved = whole_trees.agg(F.count(F.lit(1)), F.countDistinct("block"), F.coalesce(F.sum(F.when(F.col("own"), 0).otherwise(1)), F.lit(0))).first()
    log.add(active_blocks=moved[1], tree_msgs=wholes.count(), payload_rows=moved[0], changed=0)
    return alone.unionByName(whole_trees)


def component_relay(field: Field, rho: float, mode: str = "plan", sparsify: bool = True, naive: bool = False, prepared: Prepared | None = None) -> Forest:
    """Local-global trees by sending components only where they are needed. ``mode``: ``plan`` or ``rounds``; ``sparsify`` and ``naive`` are for ``rounds``."""
    log = RoundLog(f"component_relay/{mode}")
    p = prepared or prepare(field, rho)
    if mode == "plan":
        return Forest(keep(relay_plan(p, log), "forest"), rho, log.method, log)
    payload = keep(sparsified(p.triplets, p.outer), "payload") if sparsify else p.triplets
    return Forest(keep(assemble(p, relay_rounds(p, log, payload, naive), payload), "forest"), rho, log.method, log)
