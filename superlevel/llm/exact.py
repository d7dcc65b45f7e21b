"""Exact deduplication by distributed most-significant-digit radix partitioning.

A level takes the next digit of every text that is still undecided: a run of its bytes, wider at each level. Texts of
one group with one digit form a cell; a cell with one text is decided, a cell whose texts all end there holds equal
texts, and any other cell is a group of the next level. Only digits are compared, never digests.

A cell is counted with partial aggregation, so a hot group of copies shuffles one row for each task. Texts meet their
cell in a plain join, which adaptive execution splits where a cell is hot. What is undecided after a level is written
to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from superlevel.llm.frames import stash

#: Ends (in bytes) of the first digits; later ones are each as long as all before, times eight.
FIRST, WIDER = 64, 8


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None, most_levels: int = 64) -> DataFrame:
    """Each row with keep_id (largest id of the rows with an equal text), group_size, kept and text_sha256.

    Returns the id (as ``doc_id``), these four, and the columns named in ``carry`` under their own names (where one clashes, the
    result's own column stays). A null text counts as empty and is carried as null. Rows may repeat an id, or have none: then one row of those with the largest id stays, whichever,
    and null ids count as the smallest. An empty table gives an empty result.
    """
    carry = [c for c in (carry or []) if c not in ("doc_id", "keep_id", "group_size", "kept", "text_sha256")]
    text = F.coalesce(F.col(text_col), F.lit(""))
    state = docs.select(
        F.col(id_col).cast("long").alias("_id"),
        F.monotonically_increasing_id().alias("_row"),
        text.cast("binary").alias("_text"),
        F.sha2(text.cast("binary"), 256).alias("_sha"),
        F.lit(0).cast("long").alias("_group"),
        *[(F.col(f"`{c}`").isNull() if c == text_col else F.col(f"`{c}`")).alias(f"_carry{i}") for i, c in enumerate(carry)],
    )
    done, begin, end = [], 0, FIRST
    for _ in range(most_levels):
        digit = state.withColumn("_digit", F.substring("_text", begin + 1, end - begin)).withColumn("_ended", F.octet_length("_text") <= end)
        cells = (
            digit.groupBy("_group", "_digit", "_ended")
            .agg(F.count(F.lit(1)).alias("_size"), F.max("_id").alias("_keep"), F.max_by("_row", F.coalesce("_id", F.lit(-(2**63)))).alias("_keep_row"))
            .where("_size > 1")
            .withColumn("_next", F.monotonically_increasing_id())
        )
        cells = stash(cells, "radix-cells")
        named = cells.withColumnsRenamed({"_group": "_g", "_digit": "_d", "_ended": "_e"}).hint("merge")  # the cells grow with the table
        met = digit.join(named, (F.col("_group") == F.col("_g")) & (F.col("_digit") == F.col("_d")) & (F.col("_ended") == F.col("_e")), "left")
        alone = F.col("_size").isNull()
        met = settle(met, alone, done, carry, text_col)
        state, begin, end = met, end, end * WIDER
        if not state.take(1):
            break
    else:
        raise RuntimeError("texts longer than the digits reach")
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def settle(met: DataFrame, alone: Column, done: list[DataFrame], carry: list[str], text_col: str) -> DataFrame:
    """A level's decided rows go to ``done``; the others are written and returned."""
    decided = alone | F.col("_ended")
    kept = [(F.when(~F.col(f"_carry{i}"), F.col("_text").cast("string")) if c == text_col else F.col(f"_carry{i}")).alias(c) for i, c in enumerate(carry)]
    result = [
        F.col("_id").alias("doc_id"),
        F.when(alone, F.col("_id")).otherwise(F.col("_keep")).alias("keep_id"),
        F.coalesce("_size", F.lit(1)).cast("long").alias("group_size"),
        (alone | (F.col("_row") == F.col("_keep_row"))).alias("kept"),
        F.col("_sha").alias("text_sha256"),
    ]
    done.append(met.where(decided).select(*result, *kept))
    rest = met.where(~decided).select("_id", "_row", "_text", "_sha", F.col("_next").alias("_group"), *[f"_carry{i}" for i in range(len(carry))])
    return stash(rest, "radix-open")
