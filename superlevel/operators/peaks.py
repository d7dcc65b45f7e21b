"""peak_contraction: the merge tree by DataFrame operations alone, for fields of any size and blocks of none.

Every vertex climbs to its deepest neighbour and, by pointer jumping, to a maximum. Maxima are joined by the deepest saddles between their regions. A maximum whose
deepest saddle leads to a deeper maximum ends there and contracts into it; this is repeated until every component has one maximum.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.operators.active import Field, activate, all_edges
from superlevel.operators.local import FOREST, Forest
from superlevel.plans.rounds import RoundLog, keep


def climb(active: DataFrame, edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(vid, f, top): the maximum that steepest ascent reaches from each vertex."""
    cells = active.select("vid", F.col("f").cast("double").alias("f"))
    both = edges.select("u", "w").unionByName(edges.select(F.col("w").alias("u"), F.col("u").alias("w")))
    offers = both.join(cells.select(F.col("vid").alias("w"), F.col("f").alias("fw")), "w").select(F.col("u").alias("vid"), F.struct(F.col("fw").alias("f"), (-F.col("w")).alias("k")).alias("to"))
    own = cells.select("vid", F.struct("f", (-F.col("vid")).alias("k")).alias("to"))
    now = keep(offers.unionByName(own).groupBy("vid").agg(F.max("to").alias("to")).select("vid", (-F.col("to.k")).alias("top")), "climb")
    for _ in range(most_rounds):
        nxt = keep(now.join(now.select(F.col("vid").alias("top"), F.col("top").alias("higher")), "top").select("vid", F.col("higher").alias("top"), (F.col("higher") != F.col("top")).alias("moved")), "climb")
        moved = nxt.where("moved").take(1)
        now = nxt.select("vid", "top")
        if not moved:
            break
    return now.join(cells, "vid")


def peak_contraction(field: Field, rho: float | None, most_rounds: int = 10_000) -> Forest:
    """A forest whose triplets are those of the sweep for all maxima; other vertices point at their maximum."""
    log = RoundLog("peak_contraction")
    active = keep(activate(field.vertices, rho), "active")
    edges = keep(all_edges(active, field), "edges")
    tops = keep(climb(active, edges), "tops")
    log.add(payload_rows=tops.count(), changed=1)
    a, b = tops.select(F.col("vid").alias("u"), F.col("top").alias("a"), F.col("f").alias("fu")), tops.select(F.col("vid").alias("w"), F.col("top").alias("b"), F.col("f").alias("fw"))
    saddle = F.least(F.struct(F.col("fu").alias("f"), (-F.col("u")).alias("k")), F.struct(F.col("fw").alias("f"), (-F.col("w")).alias("k")))
    links = edges.join(a, "u").join(b, "w").where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), saddle.alias("s"))
    links = keep(links.groupBy("a", "b").agg(F.max("s").alias("s")), "links")
    peaks = keep(tops.where("vid = top").select("vid", "f"), "peaks")
    ended = None
    for _ in range(most_rounds):
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"), "s"))
        best = both.groupBy("a").agg(F.max("s").alias("s"))
        fa, fb = peaks.select(F.col("vid").alias("a"), F.col("f").alias("fa")), peaks.select(F.col("vid").alias("b"), F.col("f").alias("fb"))
        choice = both.join(best, ["a", "s"]).join(fa, "a").join(fb, "b")
        deeper = (F.col("fb") > F.col("fa")) | ((F.col("fb") == F.col("fa")) & (F.col("b") < F.col("a")))
        to = F.max(F.struct(F.col("fb").alias("f"), (-F.col("b")).alias("k")))
        final = keep(choice.where(deeper).groupBy("a", "s").agg(to.alias("to")).select("a", "s", (-F.col("to.k")).alias("b")), "final")
        n = final.count()
        log.add(payload_rows=n, changed=n)
        if not n:
            break
        ended = final if ended is None else keep(ended.unionByName(final), "ended")
        root = final.select(F.col("a").alias("x"), F.col("b").alias("r"))
        while True:  # chains of contractions of one round
            jumped = keep(root.join(root.select(F.col("x").alias("r"), F.col("r").alias("rr")), "r", "left").select("x", F.coalesce("rr", "r").alias("r"), F.col("rr").isNotNull().alias("moved")), "roots")
            more = jumped.where("moved").take(1)
            root = jumped.select("x", "r")
            if not more:
                break
        ra, rb = root.select(F.col("x").alias("a"), F.col("r").alias("ra")), root.select(F.col("x").alias("b"), F.col("r").alias("rb"))
        moved = links.join(ra, "a", "left").join(rb, "b", "left").select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b"), "s").where("a <> b")
        links = keep(moved.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "s").groupBy("a", "b").agg(F.max("s").alias("s")), "links")
        peaks = keep(peaks.join(root.select(F.col("x").alias("vid")), "vid", "left_anti"), "peaks")
    if ended is not None:
        ended = _normal(ended)
    home = active.select(F.col("vid").alias("u"), "block")
    value = tops.select(F.col("vid").alias("v"), F.col("f").alias("fv"))
    flat = tops.select(F.col("vid").alias("u"), F.col("f").alias("fu"), "top")
    if ended is None:
        rows = flat.select("u", F.col("u").alias("s"), F.col("top").alias("v"), "fu", F.col("fu").alias("fs"))
    else:
        rows = flat.join(ended.select(F.col("a").alias("u"), (-F.col("s.k")).alias("_s"), F.col("s.f").alias("_f"), F.col("b").alias("_v")), "u", "left").select("u", F.coalesce("_s", "u").alias("s"), F.coalesce("_v", "top").alias("v"), "fu", F.coalesce("_f", "fu").alias("fs"))
    rows = rows.join(value, "v").join(home, "u").withColumn("comp", F.lit(None).cast("long")).withColumn("own", F.lit(True))
    return Forest(keep(rows.select([x.split()[0] for x in FOREST.split(", ")]), "forest"), rho, "peak_contraction", log)


def _normal(ended: DataFrame, most_rounds: int = 1000) -> DataFrame:
    """Lets each branch point at the deepest vertex of what it joins: on from v while v's own end is no later."""
    now = ended
    step = keep(ended.select(F.col("a").alias("b"), F.col("s").alias("s2"), F.col("b").alias("b2")), "steps")
    for _ in range(most_rounds):
        on = F.col("s2").isNotNull() & (F.col("s2") >= F.col("s"))
        nxt = keep(now.join(step, "b", "left").select("a", "s", F.when(on, F.col("b2")).otherwise(F.col("b")).alias("b"), on.alias("moved")), "normal")
        more = nxt.where("moved").take(1)
        now = nxt.drop("moved")
        if not more:
            return now
    raise RuntimeError("branches did not settle")
