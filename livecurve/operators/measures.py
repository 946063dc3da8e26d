"""Measures of accuracy, saving and space."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .sketch import sigma as sigma  # noqa: PLC0414


def relative_saving(agnostic: DataFrame, aware: DataFrame, value: str = "cache_size") -> DataFrame:
    """(workload, agnostic, aware, saving)."""
    x = agnostic.select("workload", F.col(value).alias("agnostic")).join(aware.select("workload", F.col(value).alias("aware")), "workload")
    return x.withColumn("saving", (F.col("agnostic") - F.col("aware")) / F.col("agnostic"))


def aggregate_saving(saving: DataFrame) -> DataFrame:
    """Mean over workloads, and on summed sizes."""
    return saving.agg(F.avg("saving").alias("mean_saving"), ((F.sum("agnostic") - F.sum("aware")) / F.sum("agnostic")).alias("total_saving"), F.count("*").alias("workloads"))


def absolute_relative_error(exact: DataFrame, estimated: DataFrame, on: list[str], value: str = "objects") -> DataFrame:
    x = exact.select(*on, F.col(value).alias("exact")).join(estimated.select(*on, "estimate"), on, "left").where("exact > 0")
    return x.withColumn("error", F.abs(F.col("exact") - F.coalesce("estimate", F.lit(0.0))) / F.col("exact"))


def curve_distance(a: DataFrame, b: DataFrame, step: int = 1) -> DataFrame:
    """(workload, mean_deviation, worst_deviation) over multiples of ``step`` from 0 up to where both have ended.

    Both curves are constant between their points, so each stretch between points counts with the multiples in it."""
    none = F.lit(None).cast("double")
    points = a.select("workload", "cache_size", F.col("miss_ratio").alias("ma"), none.alias("mb")).union(b.select("workload", "cache_size", none, "miss_ratio"))
    points = points.groupBy("workload", "cache_size").agg(F.min("ma").alias("ma"), F.min("mb").alias("mb"))
    w = Window.partitionBy("workload").orderBy("cache_size")
    upto = w.rowsBetween(Window.unboundedPreceding, 0)
    multiple = F.expr(f"(cache_size + {step - 1}) div {step}").alias("k")  # the first at or after the point
    x = points.select("workload", multiple, *[F.last(c, ignorenulls=True).over(upto).alias(c) for c in ("ma", "mb")], F.lead("cache_size").over(w).alias("_next"))
    x = x.withColumn("n", F.coalesce(F.expr(f"(_next + {step - 1}) div {step}") - F.col("k"), F.lit(1))).where("n > 0")
    apart = F.abs(F.col("ma") - F.col("mb"))
    x = x.where(apart.isNotNull()).groupBy("workload")
    return x.agg((F.sum(apart * F.col("n")) / F.sum("n")).alias("mean_deviation"), F.max(apart).alias("worst_deviation"))


def spread(df: DataFrame, value: str) -> DataFrame:
    q = [F.expr(f"percentile({value}, {p})").alias(n) for n, p in (("q25", 0.25), ("q75", 0.75))]
    return df.agg(F.min(value).alias("least"), q[0], F.avg(value).alias("mean"), q[1], F.max(value).alias("most"))


def sketch_bytes(sk: DataFrame, b: int, layout: str, by: list[str] | None = None) -> DataFrame:
    """(by..., bytes) of a sketch: agnostic, dense, linked or direct."""
    by = by or ["workload"]
    fixed = {"agnostic": (1 << b) * 6 // 8, "dense": (1 << b) * (64 - b) * 4}
    if layout in fixed:
        return sk.select(*by).distinct().withColumn("bytes", F.lit(fixed[layout]).cast("long"))
    each = {"linked": F.count("*") * 5 + F.lit((1 << b) * 8), "direct": F.count("*") * 12}[layout]
    return sk.groupBy(*by).agg(each.cast("long").alias("bytes"))


def memory_ratio(n_objects, b: int = 12, entry_bytes: int = 12):
    return n_objects * entry_bytes / F.lit((1 << b) * (64 - b) * 4)


def monthly_cost(gigabytes, usd_per_gb: float = 87.0):
    """One quoted price: 8,700 dollars a month for 100 GB."""
    return gigabytes * usd_per_gb


def replay_gap(model: DataFrame, replayed: DataFrame) -> DataFrame:
    """Both on the same sizes -> (workload, mean_gap, worst_gap)."""
    x = model.withColumnRenamed("miss_ratio", "m").join(replayed.withColumnRenamed("miss_ratio", "r"), ["workload", "cache_size"])
    return x.groupBy("workload").agg(F.avg(F.abs(F.col("m") - F.col("r"))).alias("mean_gap"), F.max(F.abs(F.col("m") - F.col("r"))).alias("worst_gap"))
