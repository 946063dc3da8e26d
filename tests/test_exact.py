"""Distances, curves and replays against direct simulation."""

import random

import pytest

from livecurve.functions.hashing import with_hash
from livecurve.operators import curve, exact, intervals, ladder, replay, trace

NEVER = trace.NEVER


def make(spark, rows):
    """rows: (key, t, ttl or None)."""
    data = [("w", i + 1, t, k, "get", 1, NEVER if ttl is None else t + ttl, ttl) for i, (k, t, ttl) in enumerate(rows)]
    return with_hash(spark.createDataFrame(data, "workload string, pos long, t long, key string, op string, size long, evict_at long, ttl_us long"))


def stack(rows, aware):
    """Direct expiring recency stack."""
    order, end, out = [], {}, []
    for k, t, ttl in rows:
        if k in order and (not aware or end[k] > t):
            above = order[order.index(k) + 1 :]
            out.append(1 + sum(1 for x in above if not aware or end[x] > t))
        else:
            out.append(None)
        if k in order:
            order.remove(k)
        order.append(k)
        end[k] = NEVER if ttl is None else t + ttl
    return out


def randoms(seed, n=60):
    r, t, rows = random.Random(seed), 0, []
    for _ in range(n):
        t += r.choice([0, 0, 1, 3])
        rows.append((r.choice("abcdefg"), t, r.choice([None, 0, 2, 5, 20])))
    return rows


def distances(df):
    return [r["distance"] for r in df.orderBy("pos").collect()]


def test_worked_example(spark):
    rows = [(k, i, None) for i, k in enumerate("abbcba")]
    assert distances(exact.stack_distances(make(spark, rows))) == [None, None, 1, None, 2, 3]
    table = {(r["counter"], r["pos"]): r["value"] for r in ladder.exact_table(make(spark, rows)).collect()}
    assert [table[1, p] for p in range(1, 7)] == [1, 2, 2, 3, 3, 3]
    assert [table[3, p] for p in range(3, 7)] == [1, 2, 2, 3]


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("aware", [False, True])
def test_methods_agree_with_a_stack(spark, seed, aware):
    rows = randoms(seed)
    tr, want = make(spark, rows), stack(rows, aware)
    for least in (1, 7, 1 << 16):
        assert distances(exact.stack_distances(tr, aware, "rank", least=least)) == want
    assert distances(exact.stack_distances(tr, aware, "rank", "size", least=5)) == want
    assert distances(exact.stack_distances(tr, aware, "pairs")) == want
    assert distances(exact.stack_distances(tr, aware, "rank", "size")) == want


@pytest.mark.parametrize("seed", range(3))
def test_peak_distance_is_a_replay(spark, seed):
    tr = make(spark, randoms(seed))
    a, b = exact.peak_distances(tr), exact.peak_distances(tr, "kernel")
    assert distances(a) == distances(b)
    c = {r["cache_size"]: r["miss_ratio"] for r in curve.on_grid(curve.from_histogram(curve.histogram(a)), spark.range(1, 8).toDF("cache_size")).collect()}
    real = {r["cache_size"]: r["miss_ratio"] for r in replay.curve(tr, spark.range(1, 8).toDF("cache_size")).collect()}
    assert c == pytest.approx(real)


def test_lapsed_neighbour(spark):
    rows = [("b", 0, 100), ("a", 1, 4), ("c", 2, 100), ("b", 6, 100)]
    tr = make(spark, rows)
    assert distances(exact.stack_distances(tr)) == [None, None, None, 2]
    assert replay.lru(tr, spark.createDataFrame([(2,)], "cache_size long")).first()["hits"] == 0


def test_zero_and_no_lifetime(spark):
    rows = [("a", i, 0) for i in range(4)]
    assert distances(exact.stack_distances(make(spark, rows))) == [None] * 4
    rows = [("a", i, None) for i in range(4)]
    assert distances(exact.stack_distances(make(spark, rows))) == [None, 1, 1, 1]


def test_empty_trace(spark):
    tr = make(spark, [("a", 0, None)]).where("pos > 5")
    assert exact.stack_distances(tr).count() == 0
    assert curve.from_histogram(curve.histogram(exact.stack_distances(tr))).count() == 0
    assert intervals.live(intervals.links(tr)).count() == 0


def test_on_insert_keeps_the_first_lifetime(spark):
    tr = make(spark, [("a", 0, 10), ("a", 5, 10), ("a", 12, 10)])
    got = trace.evict_at(tr.drop("evict_at"), "on_insert").orderBy("pos").collect()
    assert [r["evict_at"] for r in got] == [10, 10, 22]


def test_lazy_and_sampled_replays_are_bounded(spark):
    tr, sizes = make(spark, randoms(9, 200)), spark.range(1, 8).toDF("cache_size")
    eager = {r["cache_size"]: r["hits"] for r in replay.lru(tr, sizes).collect()}
    for how in ({"expiry": "lazy"}, {"evict": "sample", "k": 3}, {"promote_every": 0}):
        got = {r["cache_size"]: r["hits"] for r in replay.lru(tr, sizes, **how).collect()}
        assert got[7] == eager[7] if how != {"evict": "sample", "k": 3} else got[7] <= 200
    assert {r["cache_size"]: r["hits"] for r in replay.lru(tr, sizes, promote_every=0).collect()} == eager


@pytest.mark.parametrize("seed", range(4))
def test_peaks_of_one_scan(spark, seed):
    """Slots handed over in one scan: no group of a workload in one frame, and the same as direct counting."""
    rows = randoms(20 + seed, 150)
    got = exact.peak_distances(make(spark, rows), "kernel")
    assert "FlatMapGroupsInPandas" not in got._jdf.queryExecution().toString()
    last, ends, want = {}, {}, []
    for i, (k, t, ttl) in enumerate(rows):
        p = last.get(k)
        hit = p is not None and ends[p] > t
        most = 0
        if hit:
            for at in range(p + 1, i + 1):
                inside = range(p + 1, min(at, i - 1) + 1)
                gone = lambda j, at=at: any(rows[x][0] == rows[j][0] for x in range(j + 1, at + 1)) or ends[j] <= rows[at][1]
                most = max(most, sum(not gone(j) for j in inside))
        want.append(most + 1 if hit else None)
        last[k], ends[i] = i, NEVER if ttl is None else t + ttl
    assert distances(got) == want
