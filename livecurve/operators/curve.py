"""Distance histograms and miss-ratio curves."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def histogram(dist: DataFrame, bucket: int = 1) -> DataFrame:
    """(workload, bucket, n): bucket k holds distances in ((k-1) * bucket, k * bucket]; null has no hit."""
    k = F.ceil(F.col("distance") / F.lit(bucket)).cast("long")
    return dist.groupBy("workload", k.alias("bucket")).agg(F.count("*").cast("double").alias("n"))


def from_histogram(hist: DataFrame, bucket: int = 1) -> DataFrame:
    """(workload, cache_size, miss_ratio) at the buckets that occur; size 0 misses always."""
    own = Window.partitionBy("workload")
    order = own.orderBy(F.asc_nulls_last("bucket"))
    c = hist.select("workload", "bucket", F.sum("n").over(own).alias("total"), F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("hits"), F.row_number().over(order).alias("place"))
    point = F.struct((F.col("bucket") * bucket).cast("long").alias("cache_size"), (1 - F.col("hits") / F.col("total")).alias("miss_ratio"))
    start = F.struct(F.lit(0).cast("long").alias("cache_size"), F.lit(1.0).alias("miss_ratio"))
    points = F.array(F.when(F.col("place") == 1, start), F.when(F.col("bucket").isNotNull(), point))
    return c.select("workload", F.explode(F.filter(points, lambda p: p.isNotNull())).alias("p")).select("workload", "p.*")


def on_grid(curve: DataFrame, sizes: DataFrame) -> DataFrame:
    """The curve at ``sizes`` (cache_size) of every workload, each value holding up to the next."""
    all_ = curve.select("workload").distinct().crossJoin(F.broadcast(sizes.select(F.col("cache_size").cast("long").alias("cache_size")).distinct()))
    both = curve.select("workload", "cache_size", "miss_ratio", F.lit(0).alias("ask")).union(all_.select("workload", "cache_size", F.lit(None).cast("double"), F.lit(1)))
    w = Window.partitionBy("workload").orderBy("cache_size", "ask").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("miss_ratio", F.last("miss_ratio", ignorenulls=True).over(w)).where("ask = 1").select("workload", "cache_size", "miss_ratio")


def least_size(curve: DataFrame, tolerance: float = 0.0) -> DataFrame:
    """(workload, cache_size): the least size whose miss ratio is within ``tolerance`` of the least."""
    low = Window.partitionBy("workload")
    return curve.withColumn("least", F.min("miss_ratio").over(low)).where(F.col("miss_ratio") <= F.col("least") + F.lit(tolerance + 1e-12)).groupBy("workload").agg(F.min("cache_size").alias("cache_size"))


def to_json(curve: DataFrame) -> DataFrame:
    points = F.array_sort(F.collect_list(F.struct("cache_size", F.round("miss_ratio", 6).alias("miss_ratio"))))
    return curve.groupBy("workload").agg(F.to_json(points).alias("curve"))
