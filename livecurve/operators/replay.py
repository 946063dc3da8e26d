"""Replays of real caches, size by size."""

from __future__ import annotations

import heapq
import random
from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .trace import SECOND


class Cache:
    """LRU of ``size`` objects.  ``expiry``: eager (lapsed objects leave at once) or lazy (they hold room until
    touched or evicted); ``evict``: lru, or the least recent of ``k`` at random; ``promote_us``: an object moves
    up at most so often."""

    def __init__(self, size: int, expiry: str = "eager", evict: str = "lru", k: int = 5, promote_us: int = 0, seed: int = 1):
        self.size, self.expiry, self.evict, self.k, self.promote_us = size, expiry, evict, k, promote_us
        self.objects: OrderedDict[str, list[int]] = OrderedDict()  # key -> [expiry, last promotion, last access]
        self.queue: list[tuple[int, str]] = []
        self.pool: list[str] = []
        self.random = random.Random(seed)
        self.hits = self.accesses = 0

    def access(self, t: int, key: str, evict_at: int) -> bool:
        self.accesses += 1
        if self.expiry == "eager":
            while self.queue and self.queue[0][0] <= t:
                end, k = heapq.heappop(self.queue)
                if k in self.objects and self.objects[k][0] == end:
                    del self.objects[k]
        o = self.objects.get(key)
        hit = o is not None and o[0] > t
        if o is not None and not hit:
            del self.objects[key]
            o = None
        if o is not None:
            o[0], o[2] = evict_at, t
            if t - o[1] >= self.promote_us:
                self.objects.move_to_end(key)
                o[1] = t
        elif evict_at > t and self.size > 0:
            while len(self.objects) >= self.size:
                self._evict()
            self.objects[key] = [evict_at, t, t]
            self.pool.append(key)
        if self.expiry == "eager" and key in self.objects:
            if evict_at <= t:
                del self.objects[key]
            else:
                heapq.heappush(self.queue, (evict_at, key))
        self.hits += hit
        return hit

    def _evict(self) -> None:
        if self.evict == "lru":
            self.objects.popitem(last=False)
            return
        best = None
        for _ in range(self.k):
            while True:
                i = self.random.randrange(len(self.pool))
                if self.pool[i] in self.objects:
                    break
                self.pool[i] = self.pool[-1]
                self.pool.pop()
            if best is None or self.objects[self.pool[i]][2] < self.objects[best][2]:
                best = self.pool[i]
        del self.objects[best]


def lru(tr: DataFrame, sizes: DataFrame, **how) -> DataFrame:
    """(workload, cache_size, accesses, hits, miss_ratio): each size is a group of its own, streamed in order."""
    if "promote_every" in how:
        how["promote_us"] = how.pop("promote_every") * SECOND
    x = tr.select("workload", "pos", "t", "key", "evict_at").crossJoin(F.broadcast(sizes.select(F.col("cache_size").cast("long").alias("cache_size")).distinct()))
    x = x.repartition("workload", "cache_size").sortWithinPartitions("workload", "cache_size", "pos")

    def run(batches):
        now, cache, out = None, None, []
        for b in batches:
            for w, c, t, key, end in zip(*(b.column(n).to_pylist() for n in ("workload", "cache_size", "t", "key", "evict_at")), strict=True):
                if (w, c) != now:
                    if now:
                        out.append((*now, cache.accesses, cache.hits))
                    now, cache = (w, c), Cache(c, **how)
                cache.access(t, key, end)
        if now:
            out.append((*now, cache.accesses, cache.hits))
        if out:
            cols = list(zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), *[pa.array(c, pa.int64()) for c in cols[1:]]], names=["workload", "cache_size", "accesses", "hits"])

    got = x.mapInArrow(run, "workload string, cache_size long, accesses long, hits long")
    return got.withColumn("miss_ratio", 1 - F.col("hits") / F.col("accesses"))


def curve(tr: DataFrame, sizes: DataFrame, **how) -> DataFrame:
    return lru(tr, sizes, **how).select("workload", "cache_size", "miss_ratio")
