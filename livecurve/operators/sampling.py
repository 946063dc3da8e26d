"""Curves from a sample of keys: fixed rate and fixed size, with or without lifetimes and bias correction."""

from __future__ import annotations

import bisect
import heapq

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import FACTORS
from ..plans import ordered
from . import exact, intervals
from .trace import NEVER

#: Rates and sizes in use.
PROFILES = {"rates": (0.001, 0.1), "sizes": (1024, 2048, 8192, 65536)}
GRID = 96


def filter_rate(tr: DataFrame, rate: float) -> DataFrame:
    """Accesses of the keys whose factor lies below the rate; a plain comparison, so it reaches the scan
    where the factor is stored."""
    return tr.where(F.col("factor") < int(rate * FACTORS))


def resequenced(tr: DataFrame) -> DataFrame:
    """Dense positions of a sample, in its order."""
    return ordered.positions(tr.withColumnRenamed("pos", "_pos"), ["workload"], "_pos", ["_pos"]).drop("_pos").transform(ordered.kept)


def scaled_histogram(dist: DataFrame, rate) -> DataFrame:
    """Distances of the sample stretched by 1/rate (a number or a column of ``dist``)."""
    r = F.col(rate) if isinstance(rate, str) else F.lit(rate)
    return dist.groupBy("workload", F.ceil(F.col("distance") / r).cast("long").alias("bucket")).agg(F.count("*").cast("double").alias("n"))


def adjust(hist: DataFrame, full: DataFrame, rates: DataFrame, clamp: bool = False) -> DataFrame:
    """Adds the accesses that the sample lacks or has too many (expected minus sampled) to the first bucket.
    ``rates``: (workload, rate)."""
    expected = full.groupBy("workload").agg(F.count("*").alias("n_all")).join(rates, "workload").select("workload", (F.col("n_all") * F.col("rate")).alias("expected"))
    got = hist.groupBy("workload").agg(F.sum("n").alias("got"))
    lack = expected.join(got, "workload", "left").select("workload", F.lit(1).cast("long").alias("bucket"), (F.col("expected") - F.coalesce("got", F.lit(0.0))).alias("n"))
    if clamp:
        lack = lack.withColumn("n", F.greatest("n", F.lit(0.0)))
    return hist.union(lack).groupBy("workload", "bucket").agg(F.sum("n").alias("n"))


def fixed_rate(tr: DataFrame, rate: float, ttl_aware: bool = True, adjusted: bool = False, clamp: bool = False, weight: str | None = None) -> DataFrame:
    """The histogram of a sample of keys, distances stretched."""
    dist = exact.stack_distances(resequenced(filter_rate(tr, rate)), ttl_aware, "rank", weight)
    hist = scaled_histogram(dist, rate)
    rates = tr.select("workload").distinct().withColumn("rate", F.lit(rate))
    return adjust(hist, tr, rates, clamp) if adjusted else hist


def final_thresholds(tr: DataFrame, s_max: int, ttl_aware: bool = True) -> DataFrame:
    """(workload, threshold) for which the sample just fits: without lifetimes the (s_max + 1)-th least
    factor, with them the largest of a geometric grid whose peak of live sampled keys fits."""
    if not ttl_aware:
        keys = tr.select("workload", "factor", "key").distinct()
        place = F.row_number().over(Window.partitionBy("workload").orderBy("factor", "key"))
        last = keys.withColumn("place", place).where(F.col("place") == s_max + 1).select("workload", F.col("factor").cast("long").alias("threshold"))
        return tr.select("workload").distinct().join(last, "workload", "left").select("workload", F.coalesce("threshold", F.lit(FACTORS).cast("long")).alias("threshold"))
    own = tr.select("workload", "key", "factor").distinct()
    live = intervals.live(intervals.links(tr)).join(own, ["workload", "key"])
    below = F.floor(4 * F.log2(F.lit(float(FACTORS)) / F.greatest("factor", F.lit(1)))).cast("int") + 1  # levels that the key can be in; 6 on average
    grid = F.explode(F.sequence(F.lit(0), F.least(below, F.lit(GRID - 1)))).alias("g")
    level = F.floor(F.lit(FACTORS) * F.pow(F.lit(2.0), -F.col("g") / 4)).cast("long")
    x = live.select("workload", "factor", "t_from", "t_to", grid).withColumn("threshold", level).where("factor < threshold")
    marks = x.select("workload", "threshold", F.col("t_from").alias("at"), F.lit(1).alias("d")).union(x.select("workload", "threshold", "t_to", F.lit(-1)))
    marks = marks.groupBy("workload", "threshold", "at").agg(F.sum("d").alias("d"))  # who leaves at an instant makes room for who comes
    peak = ordered.running_sums(marks, ["workload", "threshold"], "at", ["at"], {"n": F.col("d")}).groupBy("workload", "threshold").agg(F.max("n").alias("peak"))
    return ordered.kept(peak.where(F.col("peak") <= s_max).groupBy("workload").agg(F.max("threshold").alias("threshold")))


def fixed_size(tr: DataFrame, s_max: int, ttl_aware: bool = True, adjusted: bool = False, mode: str = "two_pass", rate0: float = 0.1, shards: int = 1) -> DataFrame:
    """``two_pass`` chooses one threshold and samples with it; ``online`` lowers it as the sample overflows,
    in one pass of bounded state, split over ``shards`` disjoint parts of the keys."""
    if mode == "two_pass":
        t = final_thresholds(tr, s_max, ttl_aware)
        sample = resequenced(tr.join(t, "workload").where("factor < threshold").drop("threshold"))
        rates = t.select("workload", (F.col("threshold") / F.lit(float(FACTORS))).alias("rate"))
        dist = exact.stack_distances(sample, ttl_aware, "rank").join(rates, "workload")
        hist = scaled_histogram(dist, "rate")
        return adjust(hist, tr, rates) if adjusted else hist
    x = filter_rate(tr, rate0).withColumn("shard", F.pmod(F.col("h"), F.lit(shards)))
    rows = x.select("workload", "shard", "pos", "t", "key", "factor", F.col("evict_at") if ttl_aware else F.lit(NEVER).alias("evict_at"))
    rows = rows.repartition("workload", "shard").sortWithinPartitions("workload", "shard", "pos")
    got = rows.mapInArrow(lambda b: _online(b, max(1, s_max // shards), int(rate0 * FACTORS), shards), "workload string, bucket long, n double")
    hist = got.groupBy("workload", "bucket").agg(F.sum("n").alias("n"))
    if adjusted:  # counts are already stretched, so all accesses are expected
        hist = adjust(hist, tr, tr.select("workload").distinct().withColumn("rate", F.lit(1.0)))
    return hist


class Sampler:
    """One stream's fixed-size sample: last positions in order, a queue of factors and one of expiries."""

    def __init__(self, s_max: int, threshold: int, shards: int = 1):
        self.s_max, self.threshold, self.shards = s_max, threshold, shards
        self.last: dict[str, tuple[int, int, int]] = {}  # key -> (position, expiry, factor)
        self.order: list[int] = []
        self.by_factor: list[tuple[int, str]] = []
        self.by_expiry: list[tuple[int, str]] = []
        self.hist: dict[int | None, float] = {}

    def _drop(self, key: str) -> None:
        pos, _, _ = self.last.pop(key)
        del self.order[bisect.bisect_left(self.order, pos)]

    def access(self, pos: int, t: int, key: str, factor: int, evict_at: int) -> None:
        while self.by_expiry and self.by_expiry[0][0] <= t:
            end, k = heapq.heappop(self.by_expiry)
            if k in self.last and self.last[k][1] == end:
                self._drop(k)
        if factor >= self.threshold:
            return
        rate = self.threshold / FACTORS
        bucket = None
        if key in self.last:
            above = len(self.order) - bisect.bisect_right(self.order, self.last[key][0])
            bucket = -(-(above + 1) * FACTORS * self.shards // self.threshold)
            self._drop(key)
        else:
            heapq.heappush(self.by_factor, (-factor, key))
        self.hist[bucket] = self.hist.get(bucket, 0.0) + 1 / rate
        if evict_at > t:
            self.last[key] = (pos, evict_at, factor)
            self.order.append(pos)
            if evict_at != NEVER:
                heapq.heappush(self.by_expiry, (evict_at, key))
        while len(self.last) > self.s_max:
            factor, k = heapq.heappop(self.by_factor)
            if k not in self.last:
                continue
            self.threshold = -factor
            self._drop(k)
            for k in [k for k, v in self.last.items() if v[2] >= self.threshold]:
                self._drop(k)
        if len(self.by_factor) > 4 * self.s_max + 64:  # forget lapsed entries
            self.by_factor = [(-v[2], k) for k, v in self.last.items()]
            heapq.heapify(self.by_factor)


def _online(batches, s_max: int, threshold: int, shards: int):
    now, s = None, None

    def out():
        return pa.RecordBatch.from_arrays([pa.array([now[0]] * len(s.hist)), pa.array(list(s.hist), pa.int64()), pa.array(list(s.hist.values()), pa.float64())], names=["workload", "bucket", "n"])

    for b in batches:
        for w, g, pos, t, key, factor, end in zip(*(b.column(c).to_pylist() for c in ("workload", "shard", "pos", "t", "key", "factor", "evict_at")), strict=True):
            if (w, g) != now:
                if now is not None:
                    yield out()
                now, s = (w, g), Sampler(s_max, threshold, shards)
            s.access(pos, t, key, factor, end)
    if now is not None:
        yield out()
