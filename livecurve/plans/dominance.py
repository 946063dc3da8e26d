"""Counting, for many pairs (p, i) at once, the points after p that are dead by i.

Positions are cut into ranges of ``LEAST`` or more, at most ``RANGES`` a workload.  For a query whose p lies
in range q and whose i lies in range r, the points after p and dead by i are

* those of q itself, counted among the points of q alone,
* those of later ranges that die inside r, counted among the points that die there, and
* those of later ranges that die before r, which a table with a row per pair of ranges tells.

A query and a point each go to two ranges; one shuffle takes them there and no task sees more than a range and,
where many points lapse at one access, a row for each range that they come from.  Inside a range, counts come
from a wavelet matrix over numpy arrays: a stable partition by one bit of the death a level.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import ordered

LEAST, RANGES = 1 << 16, 4096


def sums_below(values: np.ndarray, weights: np.ndarray | None, lo: np.ndarray, limit: np.ndarray) -> np.ndarray:
    """For each query, the weight of the entries from index ``lo`` on whose value is at most ``limit``."""
    n = len(values)
    if not n or not len(lo):
        return np.zeros(len(lo), np.int64)
    order = np.argsort(values, kind="stable")
    a = np.empty(n, np.int64)
    a[order] = np.arange(n)
    v = np.searchsorted(values[order], limit, side="right")
    lo, hi, out = lo.copy(), np.full(len(lo), n), np.zeros(len(lo), np.int64)
    w = weights
    for bit in range(n.bit_length() - 1, -1, -1):
        zero = (a >> bit) & 1 == 0
        rank = np.concatenate([[0], np.cumsum(zero)])
        total = rank if w is None else np.concatenate([[0], np.cumsum(np.where(zero, w, 0))])
        one = (v >> bit) & 1 == 1
        out += np.where(one, total[hi] - total[lo], 0)
        lo, hi = (np.where(one, rank[n] + z - rank[z], rank[z]) for z in (lo, hi))
        a = np.concatenate([a[zero], a[~zero]])
        w = None if w is None else np.concatenate([w[zero], w[~zero]])
    return out


def grouped(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[tuple[tuple, pa.Table]]:
    """Whole groups from batches sorted by ``keys``."""
    now, held = None, []
    for b in batches:
        if not b.num_rows:
            continue
        edge = np.zeros(b.num_rows, bool)
        for k in keys:
            c = b.column(k)
            c = c.dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False) if pa.types.is_string(c.type) else c.fill_null(-1).to_numpy()
            edge[1:] |= c[1:] != c[:-1]
        cuts = [0, *np.flatnonzero(edge).tolist(), b.num_rows]
        for a, z in zip(cuts[:-1], cuts[1:], strict=True):
            key = tuple(b.column(k)[a].as_py() for k in keys)
            if key != now and held:
                yield now, pa.Table.from_batches(held)
                held = []
            now = key
            held.append(b.slice(a, z - a))
    if held:
        yield now, pa.Table.from_batches(held)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(workload, kind, rng, id, part, a, b) for the queries of each (workload, kind, rng): the weight of points
    with x beyond the query's and y up to the query's; a and b are the query's x and w.  Rows of role 2 pass
    without a count."""
    for (workload, kind, rng), t in grouped(batches, ["workload", "kind", "rng"]):
        role, x, y, w, ident = (t.column(c).fill_null(0).to_numpy() for c in ("role", "x", "y", "w", "id"))
        p, q, z = (np.flatnonzero(role == i) for i in range(3))
        p = p[np.argsort(x[p], kind="stable")]
        part = sums_below(y[p], None if (w[p] == 1).all() else w[p], np.searchsorted(x[p], x[q], side="right"), y[q])
        k, n = len(q) + len(z), len(q)
        if k:
            some = lambda v, m=np.arange(k) >= n: pa.array(np.concatenate([v, np.zeros(k - n, np.int64)]).astype(np.int64), mask=m)
            cols = [pa.array([workload] * k, pa.string()), pa.array([kind] * k, pa.int32()), pa.array([rng] * k, pa.int64()), pa.array(ident[np.concatenate([q, z])], pa.int64()), some(part), some(x[q]), some(w[q])]
            yield pa.RecordBatch.from_arrays(cols, names=[n.split()[0] for n in _PARTS.split(", ")])


_PARTS = "workload string, kind int, rng long, id long, part long, a long, b long"


def later_and_dead(d: DataFrame, least: int = LEAST, ranges: int = RANGES) -> DataFrame:
    """d (workload, pos, prev_pos, death_pos, hit, weight), a row per access with dense positions; points are all
    its rows with a death, queries (prev_pos, pos) those with ``hit`` -> (workload, pos, prev_pos, dead), a row per
    access, with nulls where there is no query."""
    width = d.groupBy("workload").agg(F.greatest(F.lit(least), F.ceil(F.count("*") / F.lit(ranges))).cast("long").alias("_s"))
    x = ordered.meet(d, width, ["workload"])
    at = lambda c: F.expr(f"({c} - 1) div _s")
    x = x.select("workload", "pos", "prev_pos", "death_pos", "hit", F.col("weight").cast("long").alias("w"), at("pos").alias("here"), at("prev_pos").alias("from"), at("death_pos").alias("gone"))
    c, none, zero = F.col, F.lit(None).cast("long"), F.lit(0).cast("long")
    dies, hit, far = c("death_pos").isNotNull(), c("hit"), c("hit") & (c("here") > c("from"))

    def row(when, kind, rng, role, a, b, w, ident):
        return F.when(when, F.struct(F.lit(kind).alias("kind"), rng.alias("rng"), F.lit(role).alias("role"), a.alias("x"), b.alias("y"), w.alias("w"), ident.alias("id")))

    def dealt(rows):
        x2 = x.select("workload", F.explode(F.filter(F.array(*rows), lambda r: r.isNotNull())).alias("r")).select("workload", "r.*")
        by = ["workload", "kind", "rng"]
        # equal points (many lapse at one access) become one before they reach Python
        return x2.repartition(*by).groupBy(*by, "role", "x", "y", "id").agg(F.sum("w").alias("w")).sortWithinPartitions(*by).mapInArrow(_count, _PARTS)

    near = dealt([
        row(dies, 0, c("here"), 0, c("pos"), c("death_pos"), c("w"), none), row(hit, 0, c("from"), 1, c("prev_pos"), c("pos"), c("here"), c("pos")), row(~hit, 0, c("here"), 2, zero, zero, zero, c("pos")),
        row(dies, 1, c("gone"), 0, c("here"), c("death_pos"), c("w"), none), row(far, 1, c("here"), 1, c("from"), c("pos"), zero, c("pos"))])
    table = x.select("workload", F.explode(F.filter(F.array(row(dies, 0, zero, 0, c("here"), c("gone"), c("w"), none), row(far, 0, zero, 1, c("from"), c("here") - 1, zero, none)), lambda r: r.isNotNull())).alias("r")).select("workload", "r.*")
    table = table.groupBy("workload", "kind", "rng", "role", "x", "y").agg(F.sum("w").alias("w")).withColumn("id", F.when(c("role") == 1, c("y") + 1))
    table = table.repartition("workload").sortWithinPartitions("workload", "kind", "rng").mapInArrow(_count, _PARTS)
    table = table.select("workload", c("a").alias("from"), c("id").alias("here"), c("part").alias("earlier"))
    own = near.withColumn("query", (c("kind") == 0) & c("a").isNotNull())
    own = own.select("workload", c("id").alias("pos"), "part", *[F.when(c("query"), c(k)).alias(n) for k, n in (("a", "prev_pos"), ("rng", "from"), ("b", "here"))])
    own = own.withColumn("from", F.coalesce("from", F.lit(-1)))  # only queries meet the table
    out = ordered.meet(own, table, ["workload", "from", "here"], "left")
    return out.groupBy("workload", "pos").agg(F.max("prev_pos").alias("prev_pos"), (F.sum("part") + F.coalesce(F.sum("earlier"), F.lit(0))).alias("dead"))
