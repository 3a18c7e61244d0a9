"""Pairs of trips, copies among them."""

import random

from conftest import units_of

from trajengine.query.executors import join

S = 1_000_000


def dist2(a, b):
    """Least squared distance of two trips [(t, x, y), ...] while both are under way, by many instants."""
    def at(trip, t):
        for (t0, x0, y0), (t1, x1, y1) in zip(trip, trip[1:]):
            if t0 <= t <= t1:
                return x0 + (x1 - x0) * (t - t0) / (t1 - t0), y0 + (y1 - y0) * (t - t0) / (t1 - t0)

    lo, hi = max(a[0][0], b[0][0]), min(a[-1][0], b[-1][0])
    both = [(at(a, t), at(b, t)) for t in (lo + (hi - lo) * k / 4000 for k in range(4001))] if lo <= hi else []
    return min(((p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2 for p, q in both), default=float("inf"))


def test_trips_near_each_other_with_copies(spark):
    rnd = random.Random(3)
    base = {}
    for i in range(16):
        x, y, t = rnd.randrange(-60, 60), rnd.randrange(-60, 60), rnd.randrange(0, 40)
        base[i] = [(t + 10 * k, x := x + rnd.randrange(-20, 21), y := y + rnd.randrange(-20, 21)) for k in range(5)]
    base[16] = [(5, 0, 0)]  # one point: never under way
    trips = {i + 100 * k: p for i, p in base.items() for k in range(3)}
    df = join.trip_trip_join(units_of(spark, trips), 20.0, 50.0, 30 * S)
    got = [(r.a, r.b) for r in df.collect()]
    near = {(i, j): 0.0 if i == j else dist2(base[i], base[j]) for i in range(16) for j in range(16)}
    assert not [d for d in near.values() if 399 < d < 401]
    want = {(a, b) for a in trips for b in trips if a < b and near.get((a % 100, b % 100), 1e9) <= 400}
    assert len(got) == len(set(got)) and set(got) == want and 0 < len([d for d in near.values() if d > 401]) < 240
    plan = df._jdf.queryExecution().executedPlan().toString()
    # The distance is not part of a join's condition, where its terms are evaluated again and again.
    assert max(len(x) for x in plan.splitlines() if "Join" in x) < 2000


def shuffled(spark):
    """Records that all stages so far have written for shuffles."""
    none = spark._jvm.java.util.ArrayList()
    stages = spark._jsc.sc().statusStore().stageList(none, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), none)
    return sum(stages.apply(i).shuffleWriteRecords() for i in range(stages.size()))


def test_pairs_of_many_different_trips_are_not_shuffled(spark):
    rnd = random.Random(5)
    n = 300
    trips = {i: [(t, rnd.randrange(-9, 10), rnd.randrange(-9, 10)) for t in range(0, 50, 10)] for i in range(n)}
    before = shuffled(spark)
    df = join.trip_trip_join(units_of(spark, trips), 20.0, 100.0, 30 * S)
    got = [(r.a, r.b) for r in df.collect()]
    assert len(got) == len(set(got))
    # All are near each other: nearly n * n / 2 pairs, and a few rows of each unit.
    assert 40_000 < len(got) <= n * (n - 1) // 2 and shuffled(spark) - before < 10 * 5 * n


def test_trips_over_cells_blocks_and_parts_of_classes(spark, monkeypatch):
    from trajengine.query.executors import pairs

    for module, name, value in ((join, "BLOCK_UNITS", 20), (join, "CLASS_IDS", 2), (pairs, "TILE", 8), (pairs, "OUT", 3)):
        monkeypatch.setattr(module, name, value)
    rnd = random.Random(7)
    base = {}
    for i in range(14):
        x, y, t, far = rnd.randrange(-45, 45), rnd.randrange(-45, 45), rnd.randrange(0, 40), 12 if i % 3 else 60
        base[i] = [(t + 9 * k, x := x + rnd.randrange(-far, far + 1), y := y + rnd.randrange(-far, far + 1)) for k in range(2 if i % 4 == 0 else 9)]
    base[14] = [(t, x + 500, y) for t, x, y in base[1]]
    base[15] = [(t + 1000, x, y) for t, x, y in base[1]]
    base[16] = [(0, -70, 0), (900, -70, 3)]  # rests through all the others' times
    trips = {i + 100 * k: p for i, p in base.items() for k in range(1 + 2 * (i % 2))}
    near = {(i, j): 0.0 if i == j else dist2(base[i], base[j]) for i in base for j in base}
    assert not [d for d in near.values() if 398 < d < 402]
    want = {(a, b) for a in trips for b in trips if a < b and near[a % 100, b % 100] <= 400}
    got = [(r.a, r.b) for r in join.trip_trip_join(units_of(spark, trips), 20.0, 50.0, 30 * S).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert 0 < len([d for d in near.values() if d > 402]) < len(near) - 40


def test_no_trips_that_move(spark):
    assert join.trip_trip_join(units_of(spark, {1: [(0, 0, 0)], 2: [(0, 0, 0)]}), 20.0, 50.0, 30 * S).collect() == []
