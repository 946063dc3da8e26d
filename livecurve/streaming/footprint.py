"""Sketches of a stream, one per window, and counts from stored ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..operators import sketch
from ..sources import io


def cells(stream: DataFrame, ts: str, width: str = "1 hour", late: str = "10 minutes", b: int = 10) -> DataFrame:
    """(workload, window, reg, rank, evict_at) from rows (workload, ts, h, evict_at).  A maximum per cell is
    idempotent, so late and repeated rows up to the watermark do no harm; state is bounded by the cells."""
    x = stream.withWatermark(ts, late)
    x = x.select("workload", F.window(ts, width).alias("window"), hashing.register(F.col("h"), b).alias("reg"), hashing.rank(F.col("h"), b).alias("rank"), "evict_at")
    return x.groupBy("workload", "window", "reg", "rank").agg(F.max("evict_at").alias("evict_at"))


def snapshots(stream_cells: DataFrame, path: str, checkpoint: str):
    """Starts a query that appends closed windows to ``path``, by workload and day."""
    flat = stream_cells.select("workload", F.unix_micros(F.col("window.end")).alias("t_end"), "reg", "rank", "evict_at")
    return flat.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(lambda df, _: io.write_snapshots(df, path)).trigger(availableNow=True).start()


def interval(stored: DataFrame, t_from: int, t_to: int, b: int = 10) -> DataFrame:
    """(workload, estimate) alive at ``t_to`` of what was accessed in the stored windows ending in (t_from, t_to]."""
    part = stored.where((F.col("t_end") > t_from) & (F.col("t_end") <= t_to)).select("workload", "reg", "rank", "evict_at")
    return sketch.count(sketch.merge(part), b, t_to)
