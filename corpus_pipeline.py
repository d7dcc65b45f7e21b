"""A training corpus from raw documents: quality rules, exact and near duplicates, repeated passages, packed sequences.

Each stage gets all that the one before kept, as Parquet, and its decisions take effect on the rows it returns.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from superlevel.llm import exact, minhash, packing, quality, suffix_array
from superlevel.llm.frames import keyed, stash
from superlevel.llm.queries import vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base or that the rules' posterior finds bad go. Null and empty texts fail; ids may be null; repeated rows are judged alike; columns besides
    those of documents are left out here and in all stages; an empty table stays empty."""
    return quality.judge(docs.select(COLUMNS), write=False).where("q.kept").select(COLUMNS)


def exact_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the one with the largest doc_id stays, a null id only where there is no other, and one of rows that tie. A null text equals an empty one."""
    return exact.exact_groups(docs.select(COLUMNS), carry=COLUMNS).where("kept").select(COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of documents at similarity 0.8 or more over 5-word shingles the one with the smallest doc_id stays.

    Rows go by themselves, not by their ids: of two texts with one id only the one that is a copy goes. Texts without words (null, empty) stay; null ids
    go where the component has another, rows that tie for the smallest id stay.
    """
    rows = keyed(docs, *COLUMNS)
    gone = minhash.near_duplicates(rows, shingle=5, percent=80, key_col="row_key").where(~F.col("kept")).select("row_key").hint("merge")
    return rows.join(gone, "row_key", "left_anti").select(COLUMNS)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words or more stay where they come first (by doc_id, then position; null ids last, ties in any order) and are cut elsewhere; no document goes, though one may be left empty. A null text becomes an empty one."""
    kept = suffix_array.remove_repeats(docs.select(COLUMNS), 50, carry=["lang", "source"])
    return kept.select("doc_id", F.col("kept").alias("text"), "lang", "source", F.length("kept").cast("long").alias("n_chars"))


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 4096 ids: each piece's place in its sequence and checksum of its ids (``pack`` with ``with_ids`` gives these as well). A null or empty text is one id, its end; rows with one id are packed apart."""
    return packing.pack(docs.select(COLUMNS), vocabulary("word_bpe_49k.json"), 4096, 1)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", quality_rules),
    ("exact_duplicates", exact_duplicates),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("packed_sequences", packed_sequences),
]

#: SQL can express neither the fitted rules nor the genetic packing; tests hold run() against a brute-force version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after the other over ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stash(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
