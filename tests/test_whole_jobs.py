"""Registered queries over all their input, against brute force."""

import numpy as np
from pyspark.sql import functions as F

from conftest import units_of
from trajengine import queries
from trajengine.query.executors import knn
from trajengine.storage import write_layout

SF = "/root/testdata/sf0.01"


def test_trip_trip_join_takes_every_trip(spark):
    u = queries.week(spark, SF).where("t1 > t0").select("trip_id", "t0", "t1", "x0", "y0", "x1", "y1").toPandas().to_numpy(float)
    trip, t0, t1, x0, y0, x1, y1 = u.T
    want = set()
    for i in range(len(u)):
        k = np.flatnonzero((trip > trip[i]) & (t0 <= t1[i]) & (t1 >= t0[i]))
        lo, hi = np.maximum(t0[i], t0[k]), np.minimum(t1[i], t1[k])
        at = lambda j, p, q, t: p[j] + (q[j] - p[j]) * ((t - t0[j]) / (t1[j] - t0[j]))
        px, py, ex, ey = (at(i, p, q, t) - at(k, p, q, t) for t in (lo, hi) for p, q in ((x0, x1), (y0, y1)))
        dx, dy = ex - px, ey - py
        d2 = dx * dx + dy * dy
        s = np.clip(np.where(d2 > 0, -(px * dx + py * dy) / np.where(d2 > 0, d2, 1), 0), 0, 1)
        near = (px + s * dx) ** 2 + (py + s * dy) ** 2 <= 200.0**2
        want |= {(int(trip[i]), int(trip[j])) for j in k[near]}
    got = [(r.a, r.b) for r in queries.QUERIES["trip_trip_join"](spark, SF).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert {a % 8 for a, _ in got} >= {0, 1, 2, 3}


def test_nearest_trip_meets_only_the_last_units_of_a_long_query(spark, tmp_path):
    n, second = 100_200, 1_000_000
    late = n - 100
    trips = {i: [(0, 50 + i, 0), (10, 50 + i, 0)] for i in range(1, 5)} | {i: [(late, i, 0), (late + 10, i, 0)] for i in range(5, 9)}
    table = write_layout(spark, units_of(spark, trips), "hash_id", 8, f"file://{tmp_path}/t")
    at = F.col("id") * second
    query = spark.range(0, n, 1, 1).select(F.lit(99).cast("long").alias("trip_id"), (F.col("id") + 1).cast("int").alias("seq"), at.alias("t0"), F.lit(0.0).alias("x0"), F.lit(0.0).alias("y0"), (at + second).alias("t1"), F.lit(0.0).alias("x1"), F.lit(0.0).alias("y1"), F.lit(False).alias("degenerate"))
    boxes = knn.query_boxes(query)
    assert len(boxes) <= knn.QUERY_BOXES and min(b["t"][0] for b in boxes) == 0 and max(b["t"][1] for b in boxes) == n * second
    assert [(r.trip_id, round(r.dist, 6)) for r in knn.knn_query(table, query, 4).collect()] == [(i, float(i)) for i in range(5, 9)]
    assert knn.query_boxes(query.limit(0)) == []
