"""Objects of different sizes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans import dominance, ordered
from . import sketch


def size_group(size):
    return F.floor(F.log2(F.greatest(size, F.lit(1)))).cast("int")


def grouped_footprint(tr: DataFrame, at: int, b: int = 10) -> DataFrame:
    """(workload, size_group, estimate, mean_size, bytes): a sketch for each power of two."""
    g = tr.withColumn("size_group", size_group(F.col("size")))
    by = ["workload", "size_group"]
    n = sketch.count(sketch.build(g, b, by), b, at, by)
    return n.join(g.groupBy(*by).agg(F.avg("size").alias("mean_size")), by).withColumn("bytes", F.col("estimate") * F.col("mean_size"))


def mean_size(tr: DataFrame) -> DataFrame:
    """A mean and a count are all the state."""
    return tr.groupBy("workload").agg(F.avg("size").alias("mean_size"), F.count("*").alias("n"))


def grouped_ladder(batched: DataFrame, b: int = 10, ttl_aware: bool = True) -> DataFrame:
    """The value stream of batched accesses with a ladder for each power of two of the size: ``pre`` and ``post``
    count objects, ``bytes`` adds up each group's objects times its mean size.  Counters are not pruned, so that
    all groups keep the same ones.

    A task counts ``PART`` batches of a workload: for each, one pass over the live cells of it and all earlier
    batches gives the values of all counters."""
    g = batched.withColumn("size_group", size_group(F.col("size")))
    means = g.groupBy("workload", "size_group").agg(F.avg("size").alias("mean"))
    cells = sketch.build(g if ttl_aware else g.withColumn("evict_at", F.lit(9223372036854775807)), b, ["workload", "size_group", "batch"])
    ends = batched.groupBy("workload", "batch").agg(F.max("t").alias("t_end"), F.count("*").alias("n"))
    place = F.row_number().over(Window.partitionBy("workload").orderBy("batch"))
    ends = ordered.kept(ends.withColumn("own", F.floor((place - 1) / F.lit(PART)).cast("long")))
    last = ends.groupBy("workload").agg(F.max("own").alias("_last"))
    cells = ordered.meet(ordered.meet(cells, means, ["workload", "size_group"]), ends.select("workload", "batch", "own"), ["workload", "batch"])
    rows = ordered.meet(cells.unionByName(ends, allowMissingColumns=True), last, ["workload"]).withColumn("part", F.explode(F.sequence("own", "_last")))
    rows = rows.select("workload", "part", "own", "batch", "t_end", "n", "size_group", "mean", "reg", "rank", "evict_at")
    return rows.repartition("workload", "part").sortWithinPartitions("workload", "part").mapInArrow(lambda it: _counted(it, b), _VALUES)


PART = 64
_VALUES = "workload string, batch long, t_end long, n long, counter long, pre double, post double, bytes double"


def _counted(batches: Iterator[pa.RecordBatch], b: int) -> Iterator[pa.RecordBatch]:
    names, m = [x.split()[0] for x in _VALUES.split(", ")], 1 << b
    power = np.concatenate([[0.0], np.power(2.0, -np.arange(1.0, 65 - b))])

    def estimate(n, inverse):
        raw = sketch.alpha(b) * m * m / (inverse + (m - n))
        linear = m * np.log(m / np.maximum(m - n, 1))
        return np.where(n > 0, np.where((raw <= 2.5 * m) & (n < m), linear, raw), 0.0)

    for (workload, part), t in dominance.grouped(batches, ["workload", "part"]):
        e, c = t.filter(pc.is_null(t.column("reg"))).sort_by("batch"), t.filter(pc.is_valid(t.column("reg")))
        ids, t_end, size, own = (e.column(x).to_numpy() for x in ("batch", "t_end", "n", "own"))
        batch, group, reg, rank, end = (c.column(x).to_numpy() for x in ("batch", "size_group", "reg", "rank", "evict_at"))
        groups, first, group = np.unique(group, return_index=True, return_inverse=True)
        mean = c.column("mean").to_numpy().astype(float)[first]  # not a number where all sizes are null
        at, line = np.searchsorted(ids, batch), group * m + reg
        order = np.lexsort((-at, line))  # along a register from the latest batch on
        at, line, group, rank, end = at[order], line[order], group[order], rank[order].astype(np.int64), end[order]

        def series(live, k, at=at, line=line, group=group, rank=rank, many=len(groups)):
            """Used registers and sums of 2^-rank by group and counter: each rise of a register's highest rank adds
            to the counters up to its batch."""
            x = line[live] * 64
            high = np.maximum.accumulate(x + rank[live]) - x
            before = np.concatenate([[0], np.where(x[1:] == x[:-1], high[:-1], 0)])[: len(x)]
            up = high > before
            where = group[live][up] * k + at[live][up]
            used = np.bincount(where, before[up] == 0, many * k).reshape(many, k)
            inverse = np.bincount(where, power[high[up]] - power[before[up]], many * k).reshape(many, k)
            return tuple(np.cumsum(v[:, ::-1], axis=1)[:, ::-1] for v in (used, inverse))

        for i in np.flatnonzero(own == part):
            live = np.flatnonzero((end > t_end[i]) & (at <= i))
            n1, i1 = series(live, i + 1)
            pre, post = estimate(*series(live[at[live] < i], i + 1)), estimate(n1, i1)
            sized = (n1 > 0) & ~np.isnan(mean)[:, None]
            total, any_ = np.where(sized, post * mean[:, None], 0.0).sum(axis=0), (n1 > 0).any(axis=0)
            k = int(any_.sum())
            fixed = [pa.array([workload] * k, pa.string()), *(pa.array(np.full(k, x, np.int64)) for x in (ids[i], t_end[i], size[i]))]
            found = [pa.array(x[any_]) for x in (pre.sum(axis=0), post.sum(axis=0))]
            yield pa.RecordBatch.from_arrays([*fixed, pa.array(ids[: i + 1][any_]), *found, pa.array(total[any_], mask=~sized.any(axis=0)[any_])], names=names)
