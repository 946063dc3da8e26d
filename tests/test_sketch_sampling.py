"""Sketches, layouts, samples, ladders and streams."""

import math
import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from livecurve.functions.hashing import FACTORS, with_hash
from livecurve.operators import curve, exact, footprint, intervals, ladder, layouts, sampling, sketch, trace
from livecurve.sources import io, workloads
from livecurve.streaming import folds
from livecurve.streaming import footprint as stream

SF = "/root/testdata/sf0.001"
from tests.test_exact import make, randoms  # noqa: E402


def test_count_error_and_merge(spark):
    df = with_hash(spark.range(20000).select(F.lit("w").alias("workload"), F.col("id").cast("string").alias("key"), F.lit(0).cast("long").alias("t"))).withColumn("evict_at", F.pmod("h", F.lit(100)))
    for b in (8, 10, 12):
        n = sketch.count(sketch.build(df, b), b).first()["estimate"]
        assert abs(n - 20000) / 20000 < 4 * sketch.sigma(b)
    halves = sketch.merge(sketch.build(df.where("h % 2 = 0"), 8), sketch.build(df.where("h % 2 = 1"), 8))
    cells = lambda x: {tuple(r) for r in x.select("reg", "rank", "evict_at").collect()}
    whole = sketch.build(df, 8)
    assert cells(halves) == cells(whole) == cells(sketch.merge(whole, whole))
    assert sketch.count(whole, 8, 99).count() == 0  # all lapsed
    linked = layouts.to_linked(whole)
    assert linked.count() < whole.count()
    for at in (0, 30, 77, 98):
        assert sketch.count(linked, 8, at).first()["estimate"] == sketch.count(whole, 8, at).first()["estimate"]
        assert sketch.count(layouts.parse(layouts.serialise(linked, 8)), 8, at).first()["estimate"] == sketch.count(linked, 8, at).first()["estimate"]
    dense = layouts.to_dense(whole, 8).first()["dense"]
    assert len(dense) == 256 * 53 * 4
    small, big = layouts.promote(layouts.direct(df), 8)
    assert small.count() == 0 and cells(big) == cells(whole)


def test_ladder_count_equals_relation(spark):
    tr = workloads.load(spark, SF, "events_user_k")
    cells = sketch.build(tr, 8)
    fold = ladder.Fold(8)
    rows = cells.collect()
    m = np.zeros((256, fold.width), np.int64)
    for r in rows:
        m[r["reg"], r["rank"] - 1] = r["evict_at"]
    at = tr.agg(F.max("t")).first()[0]
    assert fold.count(m, at) == pytest.approx(sketch.count(cells, 8, at).first()["estimate"])


def test_full_rate_is_exact_and_correction_vanishes(spark):
    tr = make(spark, randoms(4, 120))
    want = {r["bucket"]: r["n"] for r in curve.histogram(exact.stack_distances(tr)).collect()}
    for adjusted in (False, True):
        got = {r["bucket"]: r["n"] for r in sampling.fixed_rate(tr, 1.0, adjusted=adjusted).collect() if r["n"]}
        assert got == want
    for aware in (True, False):
        want = {r["bucket"]: r["n"] for r in curve.histogram(exact.stack_distances(tr, aware)).collect()}
        for mode in ("two_pass", "online"):
            got = {r["bucket"]: r["n"] for r in sampling.fixed_size(tr, 100, aware, mode=mode, rate0=1.0).collect() if r["n"]}
            assert got == want, (mode, aware)


def test_sampler_is_bounded():
    s = sampling.Sampler(16, FACTORS)
    for i in range(5000):
        k = (i * 7919) % 400
        s.access(i, i, str(k), (k * 104729 * 31) % FACTORS, i + (k % 50) * 20)
        assert len(s.last) <= 16 and len(s.order) == len(s.last)
    assert s.threshold < FACTORS


def test_correction_helps_with_popular_objects(spark):
    from livecurve.queries import _sampled_error

    r = _sampled_error(workloads.load(spark, "/root/testdata/sf0.01", "events_hot3"), 0.1).first()
    assert r["adjusted"] < r["unadjusted"]


def test_ladder_batches_and_totals(spark):
    tr = workloads.load(spark, SF, "events_user")
    b = ladder.batches(tr, 100, 86400, 3600)
    v = ladder.run(b, 8, max_counters=10)
    assert ladder.stats(v).first()["most"] <= 10
    got = ladder.finite_diff(v).groupBy("batch").agg(F.sum("n").alias("n")).join(v.select("batch", F.col("n").alias("want")).distinct(), "batch").collect()
    assert all(math.isclose(r["n"], r["want"]) for r in got) and got
    assert ladder.batches(tr, 100, 86400, 3600, early_end=False).agg(F.max("batch")).first()[0] < b.agg(F.max("batch")).first()[0]


def test_late_batch_end_turns_a_hit_into_a_miss(spark):
    sec = trace.SECOND
    tr = make(spark, [("q", 0, None), ("a", 0, 10 * sec), ("a", 9 * sec, 100 * sec), ("b", 15 * sec, None)])
    hits = {}
    for early in (True, False):
        v = ladder.run(ladder.batches(tr, 2, 3600, 1, early_end=early), 8)
        h = ladder.finite_diff(v, clamp=False)
        hits[early] = h.where("size IS NOT NULL").agg(F.round(F.sum("n"))).first()[0]
    assert hits == {True: 1, False: 0}


def test_footprint_forms_agree(spark):
    tr = workloads.load(spark, SF, "events_user")
    peak = footprint.peak(tr).first()["objects"]
    assert footprint.high_water(footprint.exact(tr, 3_600_000_000)).first()["peak"] <= peak
    assert footprint.from_curve(curve.from_histogram(curve.histogram(exact.stack_distances(tr)))).first()["cache_size"] <= peak
    assert intervals.live(intervals.links(tr)).where("t_to <= t_from").count() == 0


def test_positions_by_ranges(spark):
    a = workloads.load(spark, SF, "lineitem_flags", how="window").select("workload", "pos", "key")
    b = workloads.load(spark, SF, "lineitem_flags", how="range").select("workload", "pos", "key")
    assert a.exceptAll(b).count() == 0 and a.count() == b.count()


def test_stream_of_sketches_is_the_batch(spark, tmp_path):
    tr = workloads.load(spark, SF, "events_user").withColumn("ts", F.timestamp_micros("t"))
    path = str(tmp_path / "in")
    tr.select("workload", "ts", "t", "pos", "key", "h", "factor", "evict_at").repartition(3).write.parquet(path)
    s = io.stream_trace(spark, path, spark.read.parquet(path).schema)
    q = stream.cells(s, "ts", "1 day", "40 days", 8).writeStream.outputMode("complete").format("memory").queryName("lc_cells").start()
    q.processAllAvailable()
    q.stop()
    got = {(r["reg"], r["rank"]): r["e"] for r in spark.table("lc_cells").groupBy("reg", "rank").agg(F.max("evict_at").alias("e")).collect()}
    assert got == {(r["reg"], r["rank"]): r["evict_at"] for r in sketch.build(tr, 8).collect()}
    q = stream.snapshots(stream.cells(s, "ts", "1 day", "1 minute", 8), str(tmp_path / "snap"), str(tmp_path / "cp"))
    q.awaitTermination(120)
    stored = spark.read.parquet(str(tmp_path / "snap"))
    assert stored.select("t_end").distinct().count() > 1
    ends = sorted(r["t_end"] for r in stored.select("t_end").distinct().collect())
    want = sketch.count(sketch.merge(stored.where(F.col("t_end") > ends[0]).select("workload", "reg", "rank", "evict_at")), 8, ends[-1]).collect()
    got = stream.interval(stored, ends[0], ends[-1], 8).collect()
    assert got == want and got and got[0]["estimate"] > 0


def test_stream_folds(spark, tmp_path):
    tr = workloads.load(spark, SF, "events_user")
    path = str(tmp_path / "in")
    tr.select("workload", "pos", "t", "key", "h", "factor", "evict_at").coalesce(1).write.parquet(path)
    s = io.stream_trace(spark, path, spark.read.parquet(path).schema)
    q = folds.ladder_values(s, d=100, b=6).writeStream.outputMode("append").format("memory").queryName("lc_values").start()
    q.processAllAvailable()
    q.stop()
    batched = tr.withColumn("batch", F.floor((F.col("pos") - 1) / 100) + 1).where(F.col("batch") <= F.lit(tr.count() // 100))
    want = {(r["batch"], r["counter"]): (round(r["pre"], 6), round(r["post"], 6)) for r in ladder.run(batched, 6).collect()}
    assert {(r["batch"], r["counter"]): (round(r["pre"], 6), round(r["post"], 6)) for r in spark.table("lc_values").collect()} == want


def test_packed_source(spark, tmp_path):
    p = tmp_path / "log.bin"
    p.write_bytes(b"".join(io.RECORD.pack(i, i * 3, -1 if i % 2 else 50, 7) for i in range(10)))
    io.register_binary(spark)
    rows = spark.read.format("packed_trace").option("path", str(p)).option("recordsPerSplit", 4).load().orderBy("t").collect()
    assert [(r["t"], r["h"], r["ttl_us"], r["size"]) for r in rows] == [(i, i * 3, None if i % 2 else 50, 7) for i in range(10)]
    assert os.path.getsize(p) == 10 * io.RECORD.size


def test_ladder_by_ranges_and_plain(spark):
    """Ranges and the plain method give the same values; with a budget, ranges keep the same counters."""
    tr = workloads.load(spark, SF, "events_user")
    b = ladder.batches(tr, 50, 86400, 36000)
    rows = lambda v: {(r["batch"], r["counter"]): (round(r["pre"], 6), round(r["post"], 6)) for r in v.collect()}
    want = rows(ladder.run(b, 6, max_counters=None))
    assert rows(ladder.run(b, 6, max_counters=None, ranges=4)) == want == rows(ladder.run(b, 6, max_counters=None, merge_count=False, fast_rank=False))
    few = ladder.run(b, 8, prune=0.02, max_counters=10, ranges=4)
    assert ladder.stats(few).first()["most"] <= 10
    assert b.where("pos = 1").first()["hard"]


def test_batches_are_dense_and_break_where_they_must(spark):
    rows = ladder.batches(workloads.load(spark, SF, "events_user"), 50, 86400, 3600).orderBy("pos").collect()
    day, block, ends = 86_400_000_000, 50, sorted({(r["evict_at"] + 1_800_000_000) // 3_600_000_000 * 3_600_000_000 for r in rows})
    batch = 0
    for i, r in enumerate(rows):
        last = rows[i - 1] if i else None
        new = last is None or (r["pos"] - 1) // block != (last["pos"] - 1) // block or r["t"] // day != last["t"] // day or any(last["t"] < e <= r["t"] for e in ends)
        batch += new
        assert r["batch"] == batch


def test_resetting_batches_by_a_plain_scan(spark):
    tr = workloads.load(spark, SF, "events_user")
    got = {r["pos"]: r["batch"] for r in ladder.batches_resetting(tr, 40, 86400, 3600, horizon=5).collect()}
    f, coming, batch, n, start, want = 3_600_000_000, set(), 0, 0, 0, {}
    for r in tr.orderBy("pos").collect():
        due = {e for e in coming if e <= r["t"]}
        if batch == 0 or due or n >= 40 or r["t"] - start >= 86_400_000_000:
            batch, n, start = batch + 1, 0, r["t"]
        coming -= due
        n += 1
        want[r["pos"]] = batch
        end = (r["evict_at"] + f // 2) // f * f
        if end > r["t"]:
            coming = set(sorted(coming | {end})[:5])
    assert got == want


def test_dynamic_batches_grow_with_the_footprint(spark):
    tr = workloads.load(spark, SF, "events_user", None)
    small = ladder.batches(tr, 10, 10**9, 3600, early_end=False)
    sizes = {k: {r["batch"]: r["n"] for r in ladder.run(small, 8, object_bytes=k).select("batch", "n").distinct().collect()} for k in (1, 1 << 20)}
    assert sum(sizes[1].values()) == sum(sizes[1 << 20].values()) == tr.count()
    assert len(sizes[1 << 20]) < len(sizes[1])


def test_snapshots_recount_and_profiles(spark, tmp_path):
    tr = workloads.load(spark, SF, "events_user")
    b = ladder.batches(tr, 100, 86400, 36000)
    ladder.snapshot(b, str(tmp_path / "s"), 8)
    stored = spark.read.parquet(str(tmp_path / "s"))
    at = tr.agg(F.max("t")).first()[0]
    got = {r["counter"]: r["estimate"] for r in ladder.recount(stored, at, 8).collect()}
    for c, n in list(got.items())[::7]:
        assert n == pytest.approx(sketch.count(sketch.build(b.where(F.col("batch") >= c), 8), 8, at).first()["estimate"])
    hi, lo = (ladder.stats(ladder.profile(tr, name, 8, None, d=100, max_gap_s=86400, round_s=36000)).first()["mean"] for name in ("hifi", "lofi"))
    assert hi > lo


def test_online_sampler_against_a_plain_one(spark):
    """Below rate 1 and in shards, against a direct simulation of the same rules."""
    tr = workloads.load(spark, SF, "events_user_k")
    for shards in (1, 3):
        hist = {}
        for g in range(shards):
            limit, size, live, n = FACTORS // 2, max(1, 24 // shards), {}, 0
            for r in tr.where((F.col("factor") < limit) & (F.pmod("h", F.lit(shards)) == g)).orderBy("pos").collect():
                live = {k: v for k, v in live.items() if v[1] > r["t"]}
                if r["factor"] >= limit:
                    continue
                bucket = None
                if r["key"] in live:
                    above = sum(v[0] > live[r["key"]][0] for v in live.values())
                    bucket = -(-(above + 1) * FACTORS * shards // limit)
                hist[bucket] = hist.get(bucket, 0.0) + FACTORS / limit
                live.pop(r["key"], None)
                if r["evict_at"] > r["t"]:
                    live[r["key"]] = (r["pos"], r["evict_at"], r["factor"])
                while len(live) > size:
                    limit = max(v[2] for v in live.values())
                    live = {k: v for k, v in live.items() if v[2] < limit}
        got = {r["bucket"]: r["n"] for r in sampling.fixed_size(tr, 24, mode="online", rate0=0.5, shards=shards).collect()}
        assert {k: round(v, 6) for k, v in got.items()} == {k: round(v, 6) for k, v in hist.items()}


def test_curve_distance_without_a_row_for_every_size(spark):
    from livecurve.operators import measures

    make_curve = lambda pts: spark.createDataFrame([("w", *p) for p in pts], "workload string, cache_size long, miss_ratio double")
    a, b = [(0, 1.0), (3, 0.5), (20, 0.25)], [(0, 1.0), (7, 0.75), (11, 0.25)]
    at = lambda c, x: [v for k, v in c if k <= x][-1]
    for step in (1, 4):
        grid = range(0, -(-20 // step) * step + 1, step)
        gaps = [abs(at(a, x) - at(b, x)) for x in grid]
        r = measures.curve_distance(make_curve(a), make_curve(b), step).first()
        assert (r["mean_deviation"], r["worst_deviation"]) == (pytest.approx(sum(gaps) / len(gaps)), max(gaps))
    far = measures.curve_distance(make_curve([(0, 1.0), (10**15, 0.0)]), make_curve([(0, 0.5)])).first()
    assert far["mean_deviation"] == pytest.approx(0.5)


def test_profiles_share_sketches_and_equal_single_runs(spark):
    tr = workloads.load(spark, SF, "events_user")
    how = {"d": 100, "max_gap_s": 86400, "round_s": 36000}
    got = ladder.profiles(tr, {"a": ("hifi", 5), "b": ("lofi", None)}, 8, **how)
    for label, (name, k) in {"a": ("hifi", 5), "b": ("lofi", None)}.items():
        want = ladder.profile(tr, name, 8, k, **how)
        assert sorted(map(tuple, got[label].collect())) == sorted(map(tuple, want.collect()))


def test_fold_equals_whole_counters(spark):
    """Kept highest ranks against counters counted anew, with lapses and pruning."""
    rng, b = np.random.default_rng(3), 5
    fold, whole = ladder.Fold(b, 0.1, 4), {}
    for batch in range(1, 60):
        n, t = 30, batch * 10
        reg, rank, end = rng.integers(0, 1 << b, n), rng.geometric(0.5, n), t + rng.integers(-5, 60, n)
        whole[batch] = np.zeros((1 << b, fold.width), np.int64)
        kept = [*fold.starts, batch]
        before = {c: fold.count(whole[c], t) for c in kept}
        for c in kept:
            np.maximum.at(whole[c], (reg, rank - 1), end)
        for c, k0, i0, k1, i1 in fold.step(batch, t, reg, rank, end):
            assert float(fold.value(k0, i0)) == pytest.approx(before[c]) and float(fold.value(k1, i1)) == pytest.approx(fold.count(whole[c], t))


def test_grouped_ladder_counts_in_tasks(spark):
    """More batches than one task counts, against sketches counted one by one."""
    from livecurve.operators import sizes

    tr = workloads.load(spark, SF, "events_user").where("pos <= 280").withColumn("size", F.pmod("h", F.lit(9)) + 1)
    x = tr.withColumn("batch", F.expr("(pos - 1) div 4"))
    got = sizes.grouped_ladder(x, 6)
    assert "MapInArrow" in got._jdf.queryExecution().toString()
    got = {(r["batch"], r["counter"]): r for r in got.collect()}
    g = x.withColumn("size_group", sizes.size_group(F.col("size")))
    for at, c in ((69, 69), (69, 3), (66, 0), (12, 5)):
        end = x.where(f"batch = {at}").agg(F.max("t")).first()[0]
        for name, upto in (("pre", at - 1), ("post", at)):
            n = sketch.count(sketch.build(g.where(F.col("batch").between(c, upto)), 6, ["size_group"]), 6, end, ["size_group"]).agg(F.sum("estimate")).first()[0]
            assert got[at, c][name] == pytest.approx(n or 0.0)
