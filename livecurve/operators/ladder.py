"""Counter ladders: counters started at successive batches, whose growth tells how long ago an object was
last seen.

A batch's objects are sketched once, in parallel for all batches.  The fold, the only sequential part, holds
at most ``max_counters`` sketches of a workload: it counts each before and after merging the batch.  The two
series of values are the stream; curves for any interval come from their differences.
"""

from __future__ import annotations

import bisect
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans import dominance, ordered
from . import curve, sketch
from .trace import NEVER, SECOND

#: Profiles.
PROFILES = {"hifi": {"prune": 0.02, "d": 1_000_000, "max_gap_s": 60, "round_s": 30}, "lofi": {"prune": 0.1, "d": 1_000_000, "max_gap_s": 3600, "round_s": 60}}
HORIZON = 8192
VALUES = "workload string, batch long, t_end long, n long, counter long, pre double, post double"


def exact_table(tr: DataFrame) -> DataFrame:
    """(workload, counter, pos, value): one exact counter per access; for tiny traces."""
    a, b = tr.select("workload", F.col("pos").alias("counter")), tr.select("workload", "pos")
    pairs = a.join(b, "workload").where("pos >= counter")
    seen = tr.select("workload", F.col("pos").alias("at"), "key")
    x = pairs.join(seen, "workload").where("at BETWEEN counter AND pos")
    return x.groupBy("workload", "counter", "pos").agg(F.countDistinct("key").alias("value"))


def batches(tr: DataFrame, d: int = 1_000_000, max_gap_s: int = 60, round_s: int = 30, early_end: bool = True) -> DataFrame:
    """Adds ``batch`` from 1: a new one begins every ``d`` accesses, in every ``max_gap_s`` of time, and, with
    ``early_end``, whenever a rounded expiry has passed: an object renewed just before its expiry must be counted
    while its old cell still lives.  ``hard`` tells the batches that time or an expiry begins.

    None of the three depends on earlier boundaries and all grow with the position, so a batch is a distinct
    triple, and only triples are numbered in order."""
    if early_end:
        f = round_s * SECOND
        ends = tr.where(F.col("evict_at") != NEVER).select("workload", ((F.floor((F.col("evict_at") + f // 2) / F.lit(f))) * f).cast("long").alias("t")).distinct()
        last = tr.groupBy("workload").agg(F.max("t").alias("_last"))
        ends = ordered.meet(ends, last, ["workload"]).where("t <= _last").drop("_last")
        both = tr.withColumn("_kind", F.lit(1)).unionByName(ends.withColumn("_kind", F.lit(0)), allowMissingColumns=True)
        x = ordered.running_sums(both, ["workload"], "t", ["t", "_kind", "pos"], {"_ends": F.lit(1).cast("long") - F.col("_kind")}).where("_kind = 1").drop("_kind")
    else:
        x = tr.withColumn("_ends", F.lit(0).cast("long"))
    marks = ["_block", "_gap", "_ends"]
    x = x.withColumn("_block", F.expr(f"(pos - 1) div {d}")).withColumn("_gap", F.floor(F.col("t") / F.lit(max_gap_s * SECOND)))
    own = Window.partitionBy("workload").orderBy(*marks)
    each = x.select("workload", *marks).distinct()
    hard = ~(F.lag("_gap").over(own).eqNullSafe(F.col("_gap")) & F.lag("_ends").over(own).eqNullSafe(F.col("_ends")))
    each = each.select("workload", *marks, F.row_number().over(own).cast("long").alias("batch"), hard.alias("hard"))
    return ordered.meet(x, each, ["workload", *marks]).drop(*marks)


def batches_resetting(tr: DataFrame, d: int = 1_000_000, max_gap_s: int = 60, round_s: int = 30, horizon: int = HORIZON) -> DataFrame:
    """(workload, pos, batch): boundaries that each start anew what is counted towards the next, as a scan of a
    workload in order.  Only the earliest ``horizon`` rounded expiries to come are held."""
    f, gap = round_s * SECOND, max_gap_s * SECOND

    def run(rows):
        for (workload,), g in dominance.grouped(rows, ["workload"]):
            coming: list[int] = []
            out, batch, n, start = np.zeros(g.num_rows, np.int64), 0, 0, 0
            for i, (t, end) in enumerate(zip(g.column("t").to_pylist(), g.column("evict_at").to_pylist(), strict=True)):
                due = bisect.bisect_right(coming, t)
                if batch == 0 or due or n >= d or t - start >= gap:
                    batch, n, start = batch + 1, 0, t
                del coming[:due]
                n += 1
                out[i] = batch
                end = (end + f // 2) // f * f if end != NEVER else None
                if end is not None and end > t:
                    at = bisect.bisect_left(coming, end)
                    if at < horizon and (at == len(coming) or coming[at] != end):
                        coming.insert(at, end)
                        del coming[horizon:]
            yield pa.RecordBatch.from_arrays([pa.array([workload] * len(out), pa.string()), g.column("pos").combine_chunks(), pa.array(out)], names=["workload", "pos", "batch"])

    x = tr.select("workload", "pos", "t", "evict_at").repartition("workload").sortWithinPartitions("workload", "pos")
    return x.mapInArrow(run, "workload string, pos long, batch long")


def batch_sketches(batched: DataFrame, b: int = 10, ttl_aware: bool = True) -> DataFrame:
    """(workload, batch, reg, rank, evict_at); without lifetimes the expiry is the largest long."""
    x = batched if ttl_aware else batched.withColumn("evict_at", F.lit(NEVER))
    return sketch.build(x, b, ["workload", "batch"])


class Fold:
    """The counters of one workload, oldest first, over registers [lo, hi).  What is pruned follows from the
    registers below ``lead`` alone, which every range holds besides its own, so all ranges keep the same counters.

    A counter has a place in the arrays: its cells and, of each register, the highest live rank and until when that
    lives.  A batch changes only the registers that it meets, and time those whose highest cell has lapsed."""

    def __init__(self, b: int, prune: float | None = None, max_counters: int | None = 50, lo: int = 0, hi: int | None = None, lead: int | None = None):
        self.b, self.prune, self.max_counters = b, prune, max_counters
        self.lo, self.hi = lo, hi or 1 << b
        self.lead = min(lead or 1 << b, 1 << b)
        self.width = hashing.WIDTH + 1 - b
        self.rows = max(self.hi, self.lead) if lo == 0 else self.lead + self.hi - self.lo
        self.own = slice(0, self.hi) if lo == 0 else slice(self.lead, self.rows)
        self.starts: list[int] = []
        self.places: list[int] = []
        self.free: list[int] = []
        self.cells = np.zeros((0, self.rows * self.width), np.int64)
        self.top = np.zeros((0, self.rows), np.int64)
        self.until = np.zeros((0, self.rows), np.int64)
        self.power = np.concatenate([[0.0], np.power(2.0, -np.arange(1.0, self.width + 1))])
        self.oldest = 0.0

    def value(self, n, inverse):
        m = self.lead
        raw = sketch.alpha(m.bit_length() - 1) * m * m / (inverse + (m - n))
        linear = m * np.log(m / np.maximum(m - n, 1))
        return np.where((raw <= 2.5 * m) & (n < m), linear, raw) * ((1 << self.b) // m)

    def count(self, cells: np.ndarray, at: int) -> float:
        """The estimate by the leading registers of cells given as an array of registers and ranks."""
        top = self._highest(cells > at)[: self.lead]
        return float(self.value((top > 0).sum(), self.power[top].sum()))

    def _highest(self, live: np.ndarray) -> np.ndarray:
        return np.where(live.any(axis=-1), self.width - np.argmax(live[..., ::-1], axis=-1), 0)

    def sums(self, places: np.ndarray) -> tuple[np.ndarray, ...]:
        """Used registers and the sum of 2^-rank of each counter, over the own and over the leading registers."""
        top = self.top[places]
        inverse = self.power[top]
        return tuple(f(x[:, part], axis=1) for part in (self.own, slice(0, self.lead)) for f, x in ((np.count_nonzero, top), (np.sum, inverse)))

    def at(self, reg: np.ndarray) -> np.ndarray:
        return reg if self.lo == 0 else np.where(reg < self.lead, reg, reg - self.lo + self.lead)

    def _place(self) -> int:
        if not self.free:
            have = len(self.cells)
            more = max(4, have // 2)
            self.cells, self.top, self.until = (np.concatenate([x, np.zeros((more, x.shape[1]), np.int64)]) for x in (self.cells, self.top, self.until))
            self.free = list(range(have + more - 1, have - 1, -1))
        return self.free.pop()

    def _lapse(self, places: np.ndarray, at: int) -> None:
        who, reg = np.nonzero((self.top[places] > 0) & (self.until[places] <= at))
        for i in range(0, len(who), 1 << 14):
            k, r = places[who[i : i + (1 << 14)]], reg[i : i + (1 << 14)]
            cells = self.cells.reshape(len(self.cells), self.rows, self.width)[k, r]
            top = self._highest(cells > at)
            self.top[k, r], self.until[k, r] = top, cells[np.arange(len(r)), np.maximum(top - 1, 0)]

    def step(self, batch: int, t_end: int, reg: np.ndarray, rank: np.ndarray, end: np.ndarray, merge: bool = True) -> list[tuple]:
        """(counter, used before, sum before, used after, sum after) for each counter, the batch's own last.
        Without ``merge`` the elements go into every counter one by one, as the plain method has it."""
        old = np.array(self.places, np.int64)
        self._lapse(old, t_end)
        before = self.sums(old)
        row, rank, end = self.at(reg).astype(np.int64), rank.astype(np.int64), end.astype(np.int64)
        place = self._place()
        self.cells[place], self.top[place], self.until[place] = 0, 0, 0
        self.starts.append(batch)
        self.places.append(place)
        all_ = np.array(self.places, np.int64)
        if merge and len(row):
            at = row * self.width + rank - 1
            order = np.argsort(at, kind="stable")
            at = at[order]
            first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
            at, latest = at[first], np.maximum.reduceat(end[order], first)
            self.cells[all_[:, None], at] = np.maximum(self.cells[all_[:, None], at], latest)
        elif len(row):
            for k in self.places:
                cells = self.cells[k]
                for c, e in zip((row * self.width + rank - 1).tolist(), end.tolist(), strict=True):
                    if e > cells[c]:
                        cells[c] = e
        live = end > t_end
        if live.any():
            order = np.lexsort((-rank[live], row[live]))  # the highest live rank of the batch's registers
            r, high = row[live][order], rank[live][order]
            first = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]]))
            r, high = r[first], high[first]
            who, i = np.nonzero(high >= self.top[all_[:, None], r])
            k, r, high = all_[who], r[i], high[i]
            self.top[k, r], self.until[k, r] = high, self.cells[k, r * self.width + high - 1]
        after = self.sums(all_)
        zero = np.zeros(1, np.int64)
        cols = (np.append(before[0], zero), np.append(before[1], 0.0), after[0], after[1])
        out = list(zip(self.starts, *(c.tolist() for c in cols), strict=True))
        values = self.value(after[2], after[3]).tolist()
        self.oldest = values[0]
        self._thin(values)
        return out

    def _thin(self, values: list[float]) -> None:
        if self.prune is not None:
            keep, at = [0], 0
            for i in range(1, len(values)):
                if i == len(values) - 1 or values[i] < (1 - self.prune) * values[at]:
                    keep.append(i)
                    at = i
            self.free += [p for i, p in enumerate(self.places) if i not in set(keep)]
            self.starts, self.places, values = ([x[i] for i in keep] for x in (self.starts, self.places, values))
        while self.max_counters and len(self.places) >= max(3, self.max_counters):  # room for the next batch's
            ratio = [values[i + 1] / max(values[i], 1e-9) for i in range(len(values) - 2)]  # the newest stays
            i = int(np.argmax(ratio)) + 1
            self.free.append(self.places[i])
            del self.starts[i], self.places[i], values[i]


def run(
    batched: DataFrame, b: int = 10, prune: float | None = None, max_counters: int | None = 50, ttl_aware: bool = True, ranges: int = 1, object_bytes: int | None = None,
    merge_count: bool = True, fast_rank: bool = True,
) -> DataFrame:
    """The value stream of batched accesses.

    ``ranges`` splits the registers of a workload among so many tasks, whose partial sums are added.  With
    ``object_bytes`` batches are dynamic: as long as nothing forces an end, those of ``batched`` are joined up to
    the size that the oldest counter asks for.  ``merge_count`` and ``fast_rank`` off give the plain method: every
    access is ranked by shifting and put into every counter."""
    return fold_cells(*_cells(batched, b, ttl_aware, merge_count and fast_rank), b, prune, max_counters, ranges, object_bytes, merge_count, None if merge_count and fast_rank else fast_rank)


def _cells(batched: DataFrame, b: int, ttl_aware: bool = True, sketched: bool = True) -> tuple[DataFrame, DataFrame]:
    """What ``fold_cells`` takes: the cells of each batch, or its accesses, and the batches."""
    forced = F.max("hard") if "hard" in batched.columns else F.lit(False)
    info = batched.groupBy("workload", "batch").agg(F.max("t").alias("t_end"), F.count("*").alias("n"), forced.alias("hard"))
    if sketched:
        return batch_sketches(batched, b, ttl_aware).withColumn("h", F.lit(None).cast("long")), info
    end = F.col("evict_at") if ttl_aware else F.lit(NEVER)
    return batched.select("workload", "batch", hashing.register(F.col("h"), b).alias("reg"), F.lit(0).alias("rank"), end.alias("evict_at"), "h"), info


def fold_cells(cells: DataFrame, info: DataFrame, b: int, prune: float | None = None, max_counters: int | None = 50, ranges: int = 1, object_bytes: int | None = None, merge: bool = True, fast: bool | None = None) -> DataFrame:
    """The value stream of stored or combined batch sketches (workload, batch, reg, rank, evict_at, h) with their
    batches (workload, batch, t_end, n, hard)."""
    if ranges & (ranges - 1) or ranges > 1 << b:
        raise ValueError("ranges must be a power of two, at most the number of registers")
    size = (1 << b) // ranges
    lead = 1 << b if ranges == 1 else max(min(64, size), size // ranges)
    own = F.floor(F.col("reg") / F.lit(size)).cast("int")
    rows = cells.select("workload", "batch", "reg", "rank", "evict_at", "h").withColumn("rng", F.explode(F.when(F.col("reg") < lead, F.sequence(F.lit(0), F.lit(ranges - 1))).otherwise(F.array(own))))
    rows = ordered.meet(rows, info, ["workload", "batch"])
    every = info.withColumn("rng", F.explode(F.sequence(F.lit(0), F.lit(ranges - 1))))  # a range sees batches that leave it empty too
    rows = rows.unionByName(every, allowMissingColumns=True).select("workload", "rng", "batch", "t_end", "n", "hard", "reg", "rank", "evict_at", "h")
    rows = rows.repartition("workload", "rng").sortWithinPartitions("workload", "rng", "batch")
    make = lambda rng: Fold(b, prune, max_counters, rng * size, (rng + 1) * size, lead)
    parts = rows.mapInArrow(lambda it: _folded(it, make, object_bytes, merge, fast), _SUMS)
    g = parts.groupBy("workload", "batch", "t_end", "n", "counter").agg(*[F.sum(c).alias(c) for c in ("n_pre", "i_pre", "n_post", "i_post")])
    value = lambda k: F.when(F.col(f"n_{k}") > 0, sketch.estimate(F.col(f"n_{k}"), F.col(f"i_{k}"), b)).otherwise(F.lit(0.0)).alias(k)
    return ordered.kept(g.select("workload", "batch", "t_end", "n", "counter", value("pre"), value("post")))


_SUMS = "workload string, batch long, t_end long, n long, counter long, n_pre long, i_pre double, n_post long, i_post double"


def _rank(h: np.ndarray, b: int, fast: bool) -> np.ndarray:
    top = hashing.WIDTH - b
    rest = h & ((1 << top) - 1)
    if fast:
        return np.array([top + 1 - int(x).bit_length() for x in rest], np.int64)
    out = []
    for x in rest.tolist():
        k = 1
        while k <= top and not x >> (top - k) & 1:
            k += 1
        out.append(k)
    return np.array(out, np.int64)


def _folded(batches, make, object_bytes, merge, fast):
    """``fast``: None if rows are cells, else how the ranks of accesses are found."""
    names = [x.split()[0] for x in _SUMS.split(", ")]
    for (workload, rng), g in _runs(batches):
        fold, held, n, now = make(rng), [], 0, None

        def close(fold=fold, workload=workload):
            reg, rank, end = (np.concatenate([h[i] for h in held]) for i in range(3))
            got = fold.step(now[0], now[1], reg, rank, end, merge)
            k = len(got)
            cols = [pa.array([workload] * k, pa.string())] + [pa.array([v] * k, pa.int64()) for v in (now[0], now[1], n)]
            kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.float64())
            return pa.RecordBatch.from_arrays([*cols, *(pa.array([x[i] for x in got], t) for i, t in enumerate(kinds))], names=names)

        for key, cells in g:
            batch, t_end, size, hard = key
            if held and (object_bytes is None or hard or n >= dynamic_batch(fold.oldest * object_bytes)):
                yield close()
                held, n = [], 0
            reg, rank, end, h = cells
            held.append((reg, rank if fast is None else _rank(h, fold.b, fast), end))
            n, now = n + size, (batch, t_end)
        if held:
            yield close()


def _runs(batches):
    """((workload, rng), its batches in order), each batch (batch, t_end, n, hard) with its columns; one batch in
    memory at a time."""
    from itertools import groupby

    def each():
        keys = ["workload", "rng", "batch", "t_end", "n"]
        for key, t in dominance.grouped(batches, keys):
            hard = bool(t.column("hard")[0].as_py())
            full = t.filter(pc.is_valid(t.column("reg")))
            yield key, hard, tuple(full.column(c).fill_null(0).to_numpy() for c in ("reg", "rank", "evict_at", "h"))

    for who, part in groupby(each(), key=lambda x: x[0][:2]):
        yield who, (((*key[2:], hard), cells) for key, hard, cells in part)


def profile(tr: DataFrame, name: str = "hifi", b: int = 12, max_counters: int | None = 50, ttl_aware: bool = True, **change) -> DataFrame:
    """The value stream under a published profile; ``change`` replaces its values (d, max_gap_s, round_s, prune)."""
    p = PROFILES[name] | change
    return run(batches(tr, p["d"], p["max_gap_s"], p["round_s"], early_end=ttl_aware), b, p["prune"], max_counters, ttl_aware)


def profiles(tr: DataFrame, runs: dict[str, tuple[str, int | None]], b: int = 12, ttl_aware: bool = True, **change) -> dict[str, DataFrame]:
    """The value streams of several runs (profile, max_counters) by name.  Runs of the same batches share their
    sketches; their folds run side by side."""
    made, todo = {}, {}
    for label, (name, k) in runs.items():
        p = PROFILES[name] | change
        at = (p["d"], p["max_gap_s"], p["round_s"])
        if at not in made:
            x = ordered.kept(batches(tr, *at, early_end=ttl_aware))
            made[at] = [ordered.kept(y) for y in _cells(x, b, ttl_aware)]
        todo[label] = (*made[at], b, p["prune"], k)
    with ThreadPoolExecutor(4) as pool:
        return dict(zip(todo, pool.map(lambda a: fold_cells(*a), todo.values()), strict=True))


def finite_diff(values: DataFrame, clamp: bool = True, size: str = "post") -> DataFrame:
    """(workload, batch, size, n), null size for no hit: objects that a counter lacked and the next younger one
    also lacked were last seen between the two.  ``clamp`` cuts sketch noise off at 0 and rescales a batch to
    its number of accesses.  ``size``: the column that tells a counter's size."""
    by = Window.partitionBy("workload", "batch").orderBy("counter")
    x = values.withColumn("delta", F.col("post") - F.col("pre"))
    x = x.withColumn("younger", F.lead("delta").over(by)).withColumn("older", F.lag("counter").over(by))
    hit = x.select("workload", "batch", "n", F.col(size).alias("size"), (F.coalesce("younger", F.col("n").cast("double")) - F.col("delta")).alias("k"))
    miss = x.where("older IS NULL").select("workload", "batch", "n", F.lit(None).cast("double").alias("size"), F.col("delta").alias("k"))
    out = hit.union(miss)
    if clamp:
        out = out.withColumn("k", F.greatest("k", F.lit(0.0)))
        out = out.withColumn("k", F.col("k") * F.col("n") / F.sum("k").over(Window.partitionBy("workload", "batch")))
    return out.select("workload", "batch", "size", F.col("k").alias("n"))


def curve_from_values(values: DataFrame, t_from: int | None = None, t_to: int | None = None, series: str = "both", clamp: bool = True, size: str = "post") -> DataFrame:
    """The curve of batches that end in (t_from, t_to].  ``post_only`` takes the growth of a counter's after
    value since the batch before, which lapses spoil; ``both`` is right with lifetimes too."""
    v = values
    if series == "post_only":
        own = Window.partitionBy("workload", "counter").orderBy("batch")
        v = v.withColumn("pre", F.coalesce(F.lag("post").over(own), F.lit(0.0)))
    if t_from is not None:
        v = v.where(F.col("t_end") > t_from)
    if t_to is not None:
        v = v.where(F.col("t_end") <= t_to)
    h = finite_diff(v, clamp, size).groupBy("workload", F.ceil("size").cast("long").alias("bucket")).agg(F.sum("n").alias("n"))
    return curve.from_histogram(h)


def stats(values: DataFrame) -> DataFrame:
    n = values.groupBy("workload", "batch").agg(F.count("*").alias("k"))
    return n.groupBy("workload").agg(F.max("k").alias("most"), F.avg("k").alias("mean"))


def combine_sketches(cells: DataFrame) -> DataFrame:
    """Batch sketches of several workloads over common batches, as one workload; common keys count once."""
    one = cells.groupBy(F.lit("all").alias("workload"), "batch", "reg", "rank").agg(F.max("evict_at").alias("evict_at"))
    return one.withColumn("h", F.lit(None).cast("long"))


def recount(cells: DataFrame, at: int, b: int, counters: DataFrame | None = None) -> DataFrame:
    """(workload, counter, estimate) at any instant, from stored batch sketches (workload, batch, reg, rank,
    evict_at): a counter holds its batch and all later ones.  ``counters`` (workload, counter): few of the batches.

    Along a register, only cells that outrank all later batches can be a counter's highest, so a running maximum
    replaces the merges."""
    later = Window.partitionBy("workload", "reg").orderBy(F.desc("batch")).rowsBetween(Window.unboundedPreceding, 0)
    top = cells.where(F.col("evict_at") > at).groupBy("workload", "batch", "reg").agg(F.max("rank").alias("rank"))
    top = top.withColumn("rank", F.max("rank").over(later))
    older = Window.partitionBy("workload", "reg").orderBy("batch")
    top = top.withColumn("since", F.coalesce(F.lag("batch").over(older), F.lit(-(2**62))))  # a counter in (since, batch] sees this rank
    ask = cells.select("workload", F.col("batch").alias("counter")) if counters is None else counters.select("workload", "counter")
    ask = ask.distinct()
    x = top.select(F.col("workload").alias("_w"), "since", F.col("batch").alias("upto"), "reg", "rank")
    x = ask.join(x, F.expr("workload <=> _w AND counter > since AND counter <= upto"))
    g = x.groupBy("workload", "counter").agg(F.count("*").alias("k"), F.sum(F.pow(F.lit(2.0), -F.col("rank"))).alias("i"))
    return g.select("workload", "counter", sketch.estimate(F.col("k"), F.col("i"), b).alias("estimate"))


def snapshot(batched: DataFrame, path: str, b: int = 12, mode: str = "append") -> None:
    """Stores the batch sketches, from which any counter can be counted later and workloads can be merged."""
    from ..sources import io

    last = batched.groupBy("workload", "batch").agg(F.max("t").alias("t_end"))
    io.write_snapshots(ordered.meet(batch_sketches(batched, b), last, ["workload", "batch"]), path, mode=mode)


def combine_values(values: DataFrame, tr: DataFrame | None = None) -> DataFrame:
    """Value streams with common batches and counters, added; right only for disjoint keys, which is checked if
    the trace is given."""
    if tr is not None:
        shared = tr.select("workload", "key").distinct().groupBy("key").count().where("count > 1")
        if not shared.isEmpty():
            raise ValueError("workloads share keys")
    g = values.groupBy("batch", "counter").agg(F.max("t_end").alias("t_end"), F.sum("n").alias("n"), F.sum("pre").alias("pre"), F.sum("post").alias("post"))
    return g.select(F.lit("all").alias("workload"), "batch", "t_end", "n", "counter", "pre", "post")


def dynamic_batch(footprint_bytes: float) -> int:
    """A batch's accesses by the footprint: 10,000 a gigabyte, at most a million."""
    return int(min(1_000_000, max(1, footprint_bytes / 1e9 * 10_000)))
