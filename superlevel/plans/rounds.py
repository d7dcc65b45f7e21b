"""The iteration harness: lineage is cut each round, counters come from one action."""

from __future__ import annotations

import tempfile
import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager, nullcontext
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

#: Spark's setting (4.1 on; earlier ones take no notice) that deletes the shuffle files of an action when it ends.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a temporary folder only where it is unset, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = "file://" + tempfile.mkdtemp(prefix="superlevel-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


@contextmanager
def shuffles_go(spark: SparkSession) -> Iterator[None]:
    """Actions inside delete their own shuffle files as they end; otherwise these stay until the driver happens to collect garbage."""
    was = spark.conf.get(SHUFFLES_GO, None)
    spark.conf.set(SHUFFLES_GO, "true")
    try:
        yield
    finally:
        spark.conf.unset(SHUFFLES_GO) if was is None else spark.conf.set(SHUFFLES_GO, was)


def keep(df: DataFrame, label: str = "round", tidy: bool = False) -> DataFrame:
    """Write to the shared folder and read again: no lineage, nothing that a lost executor takes with it. With ``tidy``, the shuffle files that led to it go."""
    path = f"{shared_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    with shuffles_go(df.sparkSession) if tidy else nullcontext():
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.kept_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete what ``keep`` wrote for tables that nothing needs any more."""
    for t in tables:
        path = t.sparkSession._jvm.org.apache.hadoop.fs.Path(t.kept_at)
        path.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


@dataclass
class RoundLog:
    """One row for each communication round of a method."""

    method: str
    rows: list[dict] = field(default_factory=list)
    began: float = field(default_factory=time.time)

    def add(self, **counters) -> None:
        now = time.time()
        self.rows.append({"method": self.method, "round": len(self.rows) + 1, "seconds": round(now - self.began, 3), **counters})
        self.began = now

    def total(self, name: str) -> int:
        return sum(int(r.get(name) or 0) for r in self.rows)

    def frame(self, spark: SparkSession) -> DataFrame:
        names = ["active_blocks", "peers", "tree_msgs", "set_msgs", "payload_rows", "changed"]
        schema = "method string, round long, seconds double, " + ", ".join(f"{n} long" for n in names)
        return spark.createDataFrame([(r["method"], r["round"], float(r["seconds"]), *[int(r.get(n) or 0) for n in names]) for r in self.rows], schema)
