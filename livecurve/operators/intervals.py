"""Neighbours of an access, and the position at which it stops counting."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans import ordered


def links(tr: DataFrame) -> DataFrame:
    """Adds prev_pos, prev_evict_at, next_pos and next_t of the same key."""
    own = Window.partitionBy("workload", "key").orderBy("pos")
    return tr.select("*", F.lag("pos").over(own).alias("prev_pos"), F.lag("evict_at").over(own).alias("prev_evict_at"), F.lead("pos").over(own).alias("next_pos"), F.lead("t").over(own).alias("next_t"))


def death(linked: DataFrame, ttl_aware: bool = True) -> DataFrame:
    """Adds ``death_pos``: the key's next access, or the first access at or after the expiry; null for neither.

    An access is also sent to the slot of its expiry, where the accesses before that are counted; expiries after
    the last access need no count."""
    if not ttl_aware:
        return linked.withColumn("death_pos", F.col("next_pos"))
    span = ordered.bounds(linked, ["workload"], "t")
    names = linked.columns
    late = F.col("evict_at") > F.col("_hi")
    own = [F.struct(F.col("t").alias("_t"), F.lit(1).alias("_kind")), F.struct(F.col("evict_at").alias("_t"), F.lit(0).alias("_kind"))]
    marked = lambda df: ordered.meet(df, span, ["workload"]).select("*", F.explode(F.array(*own)).alias("_m")).select("*", "_m._t", "_m._kind").drop("_m")
    timely = marked(linked.select("workload", "t", "evict_at")).where((F.col("_kind") == 1) | ~late)  # also slots that hold expiries only
    first = ordered.before(timely.select("workload", ordered.slot("_t"), "_kind"), ["workload"], {"_before": F.col("_kind").cast("long")})
    x = marked(linked)
    x = x.withColumn("_slot", F.when((F.col("_kind") == 0) & late, -1 - F.pmod("pos", F.lit(ordered.SLOTS))).otherwise(ordered.slot("_t")))
    upto = Window.partitionBy("workload", "_slot").orderBy("_t", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    x = x.select("*", F.sum(F.col("_kind").cast("long")).over(upto).alias("_here")).where("_kind = 0")
    x = ordered.meet(x, first, ["workload", "_slot"], "left")
    lapse = F.when(~late, F.col("_here") + F.coalesce("_before", F.lit(0)) + 1)
    return x.select(*names, F.least("next_pos", lapse).alias("death_pos"))


def live(linked: DataFrame) -> DataFrame:
    """(workload, key, size, t_from, t_to): an object's stretches in the cache; empty ones are left out."""
    end = F.least(F.coalesce("next_t", "evict_at"), "evict_at")
    return linked.select("workload", "key", "size", F.col("t").alias("t_from"), end.alias("t_to")).where("t_to > t_from")
