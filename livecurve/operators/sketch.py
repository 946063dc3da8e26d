"""Register sketches as relations, with and without a memory of expiry.

An expiring sketch is a table (by..., reg, rank, evict_at): the latest expiry seen for a register and rank.
Building and merging are both a maximum per cell, so partial aggregation bounds what a task sends by the
number of cells, whatever the log's length.  A count at an instant keeps the cells alive then.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashing


def alpha(b: int) -> float:
    m = 1 << b
    return {16: 0.673, 32: 0.697, 64: 0.709}.get(m, 0.7213 / (1 + 1.079 / m))


def sigma(b: int) -> float:
    return 1.04 / math.sqrt(1 << b)


def build(df: DataFrame, b: int = 12, by: list[str] | None = None, ttl_aware: bool = True, window_us: int | None = None) -> DataFrame:
    """``window_us`` ends every element after so long, which makes a sliding-window counter."""
    by = by or ["workload"]
    end = F.least(F.col("evict_at"), F.col("t") + F.lit(window_us)) if window_us else F.col("evict_at")
    cells = df.select(*by, hashing.register(F.col("h"), b).alias("reg"), hashing.rank(F.col("h"), b).alias("rank"), end.alias("evict_at"))
    if not ttl_aware:
        return cells.groupBy(*by, "reg").agg(F.max("rank").alias("rank"))
    return cells.groupBy(*by, "reg", "rank").agg(F.max("evict_at").alias("evict_at"))


def merge(*sketches: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Cell by cell, the later expiry (or the higher rank)."""
    by = by or ["workload"]
    all_ = sketches[0]
    for s in sketches[1:]:
        all_ = all_.unionByName(s)
    if "evict_at" not in all_.columns:
        return all_.groupBy(*by, "reg").agg(F.max("rank").alias("rank"))
    return all_.groupBy(*by, "reg", "rank").agg(F.max("evict_at").alias("evict_at"))


def estimate(n_regs: Column, inverse_sum: Column, b: int, estimator: str = "classic") -> Column:
    """From the number of used registers and the sum of 2^-rank over them.  ``improved`` counts empty ones
    linearly as long as that is the more exact, without a bias table."""
    m = 1 << b
    empty = F.lit(m) - n_regs
    raw = F.lit(alpha(b) * m * m) / (inverse_sum + empty)
    linear = F.lit(float(m)) * F.log(F.lit(float(m)) / F.when(empty > 0, empty))
    if estimator == "improved":
        return F.when((empty > 0) & (linear <= 2.5 * m * 0.9), linear).otherwise(raw)
    return F.when((raw <= 2.5 * m) & (empty > 0), linear).otherwise(raw)


def count(sk: DataFrame, b: int = 12, at: Column | int | None = None, by: list[str] | None = None, estimator: str = "classic") -> DataFrame:
    """(by..., estimate); ``at``: count only what is alive at that instant."""
    by = by or ["workload"]
    if at is not None:
        sk = sk.where(F.col("evict_at") > (F.lit(at) if isinstance(at, int) else at))
    regs = sk.groupBy(*by, "reg").agg(F.max("rank").alias("rank"))
    g = regs.groupBy(*by).agg(F.count("*").alias("n_regs"), F.sum(F.pow(F.lit(2.0), -F.col("rank"))).alias("inv"))
    return g.select(*by, estimate(F.col("n_regs"), F.col("inv"), b, estimator).alias("estimate"))


def overlap(a: DataFrame, c: DataFrame, b: int = 12, at: int | None = None) -> DataFrame:
    """Objects two sketches share, by inclusion and exclusion: one row (n_a, n_b, n_union, n_both)."""
    tag = lambda x, n: x.withColumn("workload", F.lit(n))
    x, y = tag(a, "a"), tag(c, "b")
    each = count(x.unionByName(y), b, at).unionByName(count(tag(merge(x, y), "u"), b, at))
    pick = lambda n: F.coalesce(F.max(F.when(F.col("workload") == n, F.col("estimate"))), F.lit(0.0))
    return each.agg(pick("a").alias("n_a"), pick("b").alias("n_b"), pick("u").alias("n_union")).withColumn("n_both", F.col("n_a") + F.col("n_b") - F.col("n_union"))
