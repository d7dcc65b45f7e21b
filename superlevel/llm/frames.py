"""What the text operators share: rows in blocks, intermediate tables in the shared folder, Arrow helpers."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from contextlib import contextmanager, nullcontext

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Spark's setting (4.1 on; earlier ones take no notice) that deletes the shuffle files of an action when it ends.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only where it is unset, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = "file://" + tempfile.mkdtemp(prefix="superlevel-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


@contextmanager
def shuffles_go(spark: SparkSession):
    """Actions inside delete their own shuffle files as they end; otherwise these stay until the driver happens to collect garbage."""
    was = spark.conf.get(SHUFFLES_GO, None)
    spark.conf.set(SHUFFLES_GO, "true")
    try:
        yield
    finally:
        spark.conf.unset(SHUFFLES_GO) if was is None else spark.conf.set(SHUFFLES_GO, was)


def stash(df: DataFrame, label: str, tidy: bool = False) -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back: cuts the lineage, survives lost executors. With ``tidy``, the shuffle files that led to it go."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
    with shuffles_go(spark) if tidy else nullcontext():
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stashed_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete what ``stash`` wrote for tables that nothing needs any more."""
    for t in tables:
        path = t.sparkSession._jvm.org.apache.hadoop.fs.Path(t.stashed_at)
        path.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def keyed(docs: DataFrame, *columns: Column) -> DataFrame:
    """``columns`` of a table and ``row_key``, a number for each row that every scan agrees on.

    It comes from the row's file and place there, so equal rows have different ones. A table that isn't read from files is written to the shared folder first.
    """
    key = F.xxhash64("_metadata.file_path", "_metadata.row_index").alias("row_key")
    try:
        return docs.select(*columns, key)
    except AnalysisException:
        return stash(docs.select(*columns), "rows").select("*", key)


def only(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", key_col: str | None = None) -> DataFrame:
    """(doc_id, text and, from ``key_col``, row_key) of a table that may have further columns; a null text counts as empty."""
    return docs.select(*_columns(id_col, text_col), *([F.col(key_col).alias("row_key")] if key_col else []))


def only_keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text, row_key), likewise."""
    return keyed(docs, *_columns(id_col, text_col))


def _columns(id_col: str, text_col: str) -> tuple[Column, Column]:
    return F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")


def n_blocks(docs: DataFrame, mb: float, text_col: str = "text") -> int:
    """How many blocks of about ``mb`` megabytes of text the table makes."""
    total = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    return max(1, int(-(-total // int(mb * 1e6))))


def in_blocks(docs: DataFrame, blocks: int) -> DataFrame:
    """Adds ``block``, by the row's key alone: any two scans put a row into the same block, and copies spread out, repeated rows included.

    Where there are many more blocks than shuffle partitions, the rows are dealt to as many partitions as a few blocks each need.
    """
    dealt = docs.withColumn("block", F.pmod("row_key", F.lit(blocks)).cast("int"))
    usual = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return dealt.repartition(blocks // 4, "block") if blocks // 4 > usual else dealt


def text_buffers(column: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all rows, and the n + 1 offsets of the rows in them."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    column = column.cast(pa.large_string())
    n = len(column)
    if n == 0:
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64, n + 1, column.offset * 8)
    data = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(batch: pa.RecordBatch | pa.Table, column: str, most: int = 4_000_000):
    """Row ranges (start, stop) with at most ``most`` bytes of text each, or a single longer row."""
    sizes = pc.binary_length(batch.column(column)).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(sizes)
    at = 0
    while at < len(sizes):
        base = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, base + most, side="right")))
        yield at, stop
        at = stop


def give_back() -> None:
    """Returns freed memory of this worker to the system (where the C library can): workers wait for their next task with what they have, beside others."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
