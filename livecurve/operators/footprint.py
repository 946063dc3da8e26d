"""Live footprints: how much an unlimited cache would hold."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans import ordered
from . import curve, intervals, sketch


def instants(tr: DataFrame, every_us: int) -> DataFrame:
    """(workload, t_end): multiples of ``every_us`` from the first after the first access to past the last."""
    g = tr.groupBy("workload").agg(F.floor(F.min("t") / every_us).alias("a"), F.floor(F.max("t") / every_us).alias("b"))
    g = g.select("workload", F.explode(F.sequence(F.col("a") + 1, F.col("b") + 1)).alias("k"))
    return g.select("workload", (F.col("k") * every_us).alias("t_end"))


def _marks(tr: DataFrame, ttl_aware: bool) -> DataFrame:
    if ttl_aware:
        x = intervals.live(intervals.links(tr))
        on = x.select("workload", F.col("t_from").alias("t"), F.lit(1).alias("d"), "size")
        return on.union(x.select("workload", F.col("t_to").alias("t"), F.lit(-1).alias("d"), "size"))
    first = tr.groupBy("workload", "key").agg(F.min_by(F.struct("t", "size"), "pos").alias("x"))
    return first.select("workload", F.col("x.t").alias("t"), F.lit(1).alias("d"), F.col("x.size").alias("size"))


def exact(tr: DataFrame, every_us: int, ttl_aware: bool = True) -> DataFrame:
    """(workload, t_end, objects, bytes): what accesses before ``t_end`` left alive then.

    Marks are summed per interval before the running sum, so the sum runs over instants, not accesses.  An
    object whose time ends exactly at an instant is gone."""
    m = _marks(tr, ttl_aware)
    slot = F.when(F.col("d") > 0, (F.floor(F.col("t") / every_us) + 1) * every_us).otherwise(F.ceil(F.col("t") / F.lit(every_us)) * every_us)
    per = m.groupBy("workload", slot.cast("long").alias("t_end")).agg(F.sum("d").alias("objects"), F.sum(F.col("d") * F.col("size")).alias("bytes"))
    grid = instants(tr, every_us)
    x = per.select("workload", "t_end", "objects", "bytes", F.lit(0).alias("ask")).union(grid.select("workload", "t_end", F.lit(0).cast("long"), F.lit(0).cast("long"), F.lit(1)))
    w = Window.partitionBy("workload").orderBy("t_end", "ask").rowsBetween(Window.unboundedPreceding, 0)
    return x.select("workload", "t_end", "ask", F.sum("objects").over(w).alias("objects"), F.sum("bytes").over(w).alias("bytes")).where("ask = 1").drop("ask")


def per_window(tr: DataFrame, width_us: int, ttl_aware: bool = False) -> DataFrame:
    """(workload, t_start, objects, accesses): distinct objects accessed in each window; with lifetimes, those
    alive at some time in it."""
    slot = (F.floor(F.col("t") / width_us) * width_us).alias("t_start")
    seen = tr.groupBy("workload", slot).agg(F.countDistinct("key").alias("objects"), F.count("*").alias("accesses"))
    if not ttl_aware:
        return seen
    last = tr.groupBy("workload").agg(F.max("t").alias("t_max"))
    x = intervals.live(intervals.links(tr)).join(last, "workload").withColumn("t_to", F.least("t_to", F.col("t_max") + 1))
    slots = F.explode(F.sequence(F.floor(F.col("t_from") / width_us), F.floor((F.col("t_to") - 1) / width_us)))
    alive = x.select("workload", "key", slots.alias("k")).select("workload", "key", (F.col("k") * width_us).alias("t_start")).groupBy("workload", "t_start").agg(F.countDistinct("key").alias("objects"))
    return alive.join(seen.drop("objects"), ["workload", "t_start"], "left").withColumn("accesses", F.coalesce("accesses", F.lit(0)))


def high_water(fp: DataFrame, value: str = "objects") -> DataFrame:
    """The largest sample and the first instant it stands at."""
    return fp.groupBy("workload").agg(F.max(value).alias("peak"), F.max_by("t_end", F.struct(F.col(value), -F.col("t_end"))).alias("t_peak"))


def peak(tr: DataFrame, ttl_aware: bool = True) -> DataFrame:
    """(workload, objects, bytes): the largest at any instant, not only at samples."""
    m = _marks(tr, ttl_aware).groupBy("workload", "t").agg(F.sum("d").alias("d"), F.sum(F.col("d") * F.col("size")).alias("s"))
    x = ordered.running_sums(m, ["workload"], "t", ["t"], {"o": F.col("d"), "b": F.col("s")})
    return x.groupBy("workload").agg(F.max("o").alias("objects"), F.max("b").alias("bytes"))


def from_curve(c: DataFrame, tolerance: float = 0.0) -> DataFrame:
    return curve.least_size(c, tolerance)


def by_sketch(tr: DataFrame, at: Column | int, b: int = 12, ttl_aware: bool = True, size: Column | None = None) -> DataFrame:
    """(workload, estimate[, bytes]) at an instant no earlier than the last access."""
    sk = sketch.build(tr, b, ttl_aware=ttl_aware)
    out = sketch.count(sk, b, at if ttl_aware else None)
    return out if size is None else out.withColumn("bytes", F.col("estimate") * size)


def combined(tr: DataFrame, every_us: int, ttl_aware: bool = True) -> DataFrame:
    """All workloads as one, common keys counted once: an object lives as long as any of them keeps it."""
    one = tr.withColumn("workload", F.lit("all"))
    one = ordered.positions(one.withColumnRenamed("pos", "_pos"), ["workload"], "t", ["t", "_pos", "key"]).drop("_pos")
    return exact(one, every_us, ttl_aware)


def coresidence(tr: DataFrame) -> DataFrame:
    """(workload, objects, peak, share): the largest share of all objects alive together."""
    n = tr.groupBy("workload").agg(F.countDistinct("key").alias("objects"))
    return n.join(peak(tr).select("workload", F.col("objects").alias("peak")), "workload").withColumn("share", F.col("peak") / F.col("objects"))


def cube(tr: DataFrame, dims: list[str]) -> DataFrame:
    return tr.cube(*dims).agg(F.count("*").alias("accesses"), F.countDistinct("key").alias("objects"), F.grouping_id().alias("gid"))
