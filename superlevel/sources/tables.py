"""Readers and writers: tables, stored fields and forests."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from superlevel.operators.active import Field
from superlevel.operators.local import Forest
from superlevel.plans.rounds import RoundLog


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table of a folder."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def load_any(spark: SparkSession, fmt: str, path: str, schema: StructType | str | None = None, **options: str) -> DataFrame:
    """CSV, JSON, ORC or any other format that Spark reads; with a schema nothing is inferred."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_field(field: Field, path: str, groups: int = 64) -> None:
    """Vertices in folders of blocks, sorted by block and value: a threshold or a block skips whole row groups."""
    grouped = field.vertices.withColumn("block_group", F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int"))
    grouped.repartition("block_group").sortWithinPartitions("block_group", "block", F.desc("f")).write.mode("overwrite").partitionBy("block_group").parquet(path)


def read_blocks(spark: SparkSession, path: str, like: Field, blocks: list[int] | None = None, groups: int = 64) -> Field:
    """A stored field, or only some blocks of it: then only their folders are read. ``groups`` as it was written."""
    df = spark.read.parquet(path)
    if blocks is not None:
        wanted = spark.createDataFrame([(b,) for b in blocks], "block long").select(F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int").alias("g")).distinct()
        df = df.where(F.col("block_group").isin([r.g for r in wanted.collect()])).where(F.col("block").isin(blocks))
    return Field(df.drop("block_group"), like.dims, like.tile, like.adjacency, like.edges, like.still)


def manifest(field: Field) -> DataFrame:
    """(block, n, low, high): what each block holds."""
    return field.vertices.groupBy("block").agg(F.count(F.lit(1)).alias("n"), F.min("vid").alias("low"), F.max("vid").alias("high"))


def write_forest(forest: Forest, name: str, buckets: int = 64) -> None:
    """A table bucketed by block: questions to single blocks, and joins by block, need no exchange."""
    forest.triplets.write.mode("overwrite").bucketBy(buckets, "block").sortBy("block").saveAsTable(name)


def read_forest(spark: SparkSession, name: str, rho: float | None, method: str = "stored") -> Forest:
    """A forest that ``write_forest`` stored."""
    return Forest(spark.table(name), rho, method, RoundLog(method))
