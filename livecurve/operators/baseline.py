"""A curve from reuse times alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def reuse_time_curve(tr: DataFrame, bucket: int = 1) -> DataFrame:
    """(workload, age, cache_size, miss_ratio): with P(x) the share of accesses not reused within x steps, a
    cache that keeps objects for an age holds the sum of P up to it and misses P(age)."""
    own = Window.partitionBy("workload", "key").orderBy("pos")
    r = tr.select("workload", F.ceil((F.col("pos") - F.lag("pos").over(own)) / F.lit(bucket)).cast("long").alias("age"))
    h = r.groupBy("workload", "age").agg(F.count("*").alias("n"))
    total = h.groupBy("workload").agg(F.sum("n").alias("total"))
    upto = Window.partitionBy("workload").orderBy("age").rowsBetween(Window.unboundedPreceding, 0)
    s = h.where("age IS NOT NULL").join(total, "workload").withColumn("miss_ratio", 1 - F.sum("n").over(upto) / F.col("total"))
    before = Window.partitionBy("workload").orderBy("age")
    step = (F.col("age") - F.coalesce(F.lag("age").over(before), F.lit(0))) * bucket * F.coalesce(F.lag("miss_ratio").over(before), F.lit(1.0))
    s = s.withColumn("step", step)
    return s.select("workload", "age", F.sum("step").over(upto).alias("cache_size"), "miss_ratio")
