"""Exact stack distances under LRU, with lifetimes taken into account or not.

Distances are inclusive and from 1: the least cache, in objects or bytes, in which the access hits.  Null
stands for no hit at any size: a first access or, with lifetimes, one of a lapsed object.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import dominance, ordered
from . import intervals


def prepared(tr: DataFrame, ttl_aware: bool) -> DataFrame:
    d = intervals.death(intervals.links(tr), ttl_aware)
    hit = F.col("prev_pos").isNotNull()
    return d.withColumn("hit", hit & (F.col("prev_evict_at") > F.col("t")) if ttl_aware else hit)


BLOCK = 256


def stack_distances(tr: DataFrame, ttl_aware: bool = True, method: str = "rank", weight: str | None = None, least: int = dominance.LEAST) -> DataFrame:
    """(workload, pos, distance).  ``pairs`` looks at all accesses inside each reuse window, met by blocks of
    ``BLOCK`` positions, which suits traces of short windows; ``rank`` counts by ranges of ``least`` positions or more.  With ``weight`` (a size
    column) distances are in bytes."""
    d = ordered.kept(prepared(tr, ttl_aware).select("workload", "pos", "prev_pos", "death_pos", "hit", F.col(weight or "size").cast("long").alias("size")))
    if method == "pairs":
        block = lambda c: F.floor(F.col(c) / F.lit(BLOCK))
        q = d.where("hit").select("workload", "pos", "prev_pos", F.col("size").alias("own"), F.explode(F.sequence(block("prev_pos"), block("pos"))).alias("_blk"))
        j = d.select(F.col("workload").alias("_w"), F.col("pos").alias("j"), "death_pos", "size", block("pos").alias("_b"))
        inside = q.join(j, F.expr("workload <=> _w AND _blk = _b AND j > prev_pos AND j < pos AND coalesce(death_pos, 4611686018427387904) > pos"), "left")
        above = F.coalesce(F.sum("size"), F.lit(0)) if weight else F.count("j")
        dist = inside.groupBy("workload", "pos").agg((above + (F.max("own") if weight else F.lit(1))).alias("distance"))
    else:
        after = F.when(F.col("death_pos") <= F.col("pos"), F.col("pos") + 1).otherwise(F.col("death_pos"))  # dead at once: from the next access on
        points = d.withColumn("death_pos", after).withColumn("weight", F.col("size") if weight else F.lit(1))
        x, span = dominance.later_and_dead(points, least), F.col("pos") - F.col("prev_pos")
        if weight:
            upto = ordered.running_sums(d.select("workload", "pos", "size"), ["workload"], "pos", ["pos"], {"upto": F.col("size")}).select("workload", "pos", "upto")
            x = ordered.meet(ordered.meet(x, upto, ["workload", "pos"]), upto.toDF("workload", "prev_pos", "before"), ["workload", "prev_pos"], "left")
            span = F.col("upto") - F.col("before")
        return x.select("workload", "pos", (span - F.col("dead")).cast("long").alias("distance"))
    return ordered.meet(d.select("workload", "pos"), dist, ["workload", "pos"], "left").withColumn("distance", F.col("distance").cast("long"))


def peak_distances(tr: DataFrame, method: str = "pairs") -> DataFrame:
    """(workload, pos, distance): one more than the most other live objects that were above the target at an
    access of its reuse window.  A cache of that size keeps the object, so the curve is that of a replay.  ``pairs``
    is cubic, for tiny traces; ``kernel`` scans a workload once."""
    d = prepared(tr, True).select("workload", "pos", "prev_pos", "death_pos", "hit")
    if method == "kernel":
        return _peaks(d)
    q = d.where("hit").select("workload", "pos", "prev_pos")
    at = d.select("workload", F.col("pos").alias("k"))
    j = d.select("workload", F.col("pos").alias("j"), "death_pos")
    w = q.join(at, "workload").where("k > prev_pos AND k <= pos")
    above = w.join(j, "workload").where("j > prev_pos AND j < pos AND ((j < k AND coalesce(death_pos, 4611686018427387904) > k) OR (j = k AND k < pos AND coalesce(death_pos, 4611686018427387904) > k))")
    most = above.groupBy("workload", "pos", "k").agg(F.count("*").alias("n")).groupBy("workload", "pos").agg(F.max("n").alias("n"))
    out = q.join(most, ["workload", "pos"], "left").select("workload", "pos", (F.coalesce("n", F.lit(0)) + 1).alias("distance"))
    return d.select("workload", "pos").join(out, ["workload", "pos"], "left").withColumn("distance", F.col("distance").cast("long"))


def _peaks(d: DataFrame) -> DataFrame:
    """The most live objects of a window are the slots that its accesses need when each takes over the slot of the
    last-used object that died, if any.  Slots are handed over in one scan of a workload, which holds its dead and live
    objects; an access opens a slot of the window after p unless it took over one that was itself used after p, so
    what is left is a count of such pairs, by ranges of positions."""
    over = d.select("workload", "pos", "death_pos").repartition("workload").sortWithinPartitions("workload", "pos").mapInArrow(_taken_over, "workload string, pos long, taken long")
    points = ordered.meet(d.select("workload", "pos", "prev_pos", "hit"), over, ["workload", "pos"], "left")
    x = dominance.later_and_dead(ordered.kept(points.withColumnRenamed("taken", "death_pos").withColumn("weight", F.lit(1))))
    return x.select("workload", "pos", (F.col("pos") - F.col("prev_pos") - F.col("dead")).cast("long").alias("distance"))


def _taken_over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(workload, pos, taken): by when, one past the access that takes it over, the slot of the object accessed at
    ``pos`` is used again; an object dead at once uses none."""
    now, dying, free = None, [], []
    for b in batches:
        out: list[tuple[int, int, int]] = []
        for i, (w, pos, death) in enumerate(zip(*(b.column(c).to_pylist() for c in ("workload", "pos", "death_pos")), strict=True)):
            if (w,) != now:
                now, dying, free = (w,), [], []
            while dying and dying[0][0] <= pos:
                heapq.heappush(free, -heapq.heappop(dying)[1])
            if death is not None and death <= pos:
                out.append((i, pos, pos + 1))
                continue
            if free:
                out.append((i, -heapq.heappop(free), pos + 1))
            if death is not None:
                heapq.heappush(dying, (death, pos))
        if out:
            row, pos, taken = zip(*out, strict=True)
            yield pa.RecordBatch.from_arrays([b.column("workload").take(pa.array(row)), pa.array(pos, pa.int64()), pa.array(taken, pa.int64())], names=["workload", "pos", "taken"])
