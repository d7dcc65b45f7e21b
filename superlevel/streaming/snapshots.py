"""Every day of events as a snapshot: in a batch, or in micro-batches as its watermark passes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.functions.lattice import unpack
from superlevel.operators import halos, queries
from superlevel.operators.active import Field
from superlevel.operators.relay import component_relay
from superlevel.plans.measures import level_of_share
from superlevel.plans.rounds import keep
from superlevel.sources.fields import events_grid, grid


def _labels(events: DataFrame, rho: float | None) -> tuple[Field, DataFrame]:
    f = events_grid(events)
    f = Field(keep(f.vertices, "field"), f.dims, f.tile, f.adjacency, still=f.still)
    rho = level_of_share(f.vertices, 0.05) if rho is None else rho
    return f, queries.label(component_relay(f, rho), rho)


def catalog(events: DataFrame, rho: float | None, rho_hi: float) -> DataFrame:
    """(snapshot, halo, n, total, peak): halos of all days at once; days never touch, so this is one run of the method. ``rho`` None: at most a twentieth of the cells is active."""
    f, labels = _labels(events, rho)
    found = labels.groupBy(F.col("root").alias("halo")).agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("total"), F.max("f").alias("peak")).where(F.col("peak") > rho_hi)
    return found.select(unpack(F.col("halo"), 3)[0].alias("snapshot"), "halo", "n", "total", "peak")


def tracks(events: DataFrame, rho: float) -> DataFrame:
    """(halo_before, halo_after, shared): components of successive days that share cells."""
    _, labels = _labels(events, rho)
    day, user, hour = unpack(F.col("vid"), 3)
    placed = keep(labels.select(day.alias("day"), (user * 24 + hour).alias("cell"), F.col("root").alias("halo")), "placed")
    before = placed.select((F.col("day") + 1).alias("day"), (F.col("day") + 1).alias("d"), "cell", "halo")
    a = before.select((F.col("day") * 1_000_000 + F.col("cell")).alias("cell"), "halo")
    b = placed.select((F.col("day") * 1_000_000 + F.col("cell")).alias("cell"), "halo")
    return halos.track(a, b)


def cell_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Streaming: (window, user, hour, n) of each tumbling or sliding window, once it is closed. Rows later than ``late`` are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(w.alias("w"), (F.col("user_id") % 50).alias("user"), F.hour("ts").alias("hour")).agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Streaming: events of each user's sessions."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))


def analyse(counts: DataFrame, rho: float, rho_hi: float, every: int = 86400) -> DataFrame:
    """The halo catalog of closed windows: (snapshot, halo, n, total, peak).

    snapshot: the window's start in units of ``every`` seconds since 1970, so by default its day. For sliding windows ``every`` is the slide: each window is a
    snapshot of its own, and windows that share rows aren't added up. Starts of windows are multiples of ``every``.
    """
    start = F.floor(F.unix_seconds("w.start") / every)
    f = grid(counts, [start, F.col("user"), F.col("hour")], (1, 10, 6), F.sum("n"), "face", still=1)
    f = Field(keep(f.vertices, "field"), f.dims, f.tile, f.adjacency, still=1)
    labels = queries.label(component_relay(f, rho), rho)
    found = labels.groupBy(F.col("root").alias("halo")).agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("total"), F.max("f").alias("peak")).where(F.col("peak") > rho_hi)
    return found.select(unpack(F.col("halo"), 3)[0].alias("snapshot"), "halo", "n", "total", "peak")


def stream_catalogs(events: DataFrame, out: str, checkpoint: str, rho: float, rho_hi: float, **trigger):
    """Starts a query that writes each closed day's catalog to ``out``, a folder for each snapshot; a repeated batch overwrites its own."""

    def close(batch: DataFrame, _: int) -> None:
        if not batch.take(1):
            return
        found = analyse(batch, rho, rho_hi)
        found.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("snapshot").parquet(out)

    return cell_counts(events).writeStream.outputMode("append").option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).foreachBatch(close).start()
